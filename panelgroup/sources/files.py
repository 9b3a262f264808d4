"""Readers of the tables in other file formats, with declared schemas: nothing is inferred, so no extra pass over the data."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from .tables import COLUMNS

#: Options under which a table that write_partitioned() or DataFrameWriter wrote in the format reads back as it was.
OPTIONS = {"csv": {"header": "true", "mode": "FAILFAST"}, "json": {"mode": "FAILFAST"}, "orc": {}, "parquet": {}}


def read_files(spark: SparkSession, path: str, kind: str, schema: str) -> DataFrame:
    """A folder of csv, json, orc or parquet files; a row that doesn't fit the schema is an error."""
    if kind not in OPTIONS:
        raise ValueError(f"no reader for {kind}")
    return spark.read.schema(schema).options(**OPTIONS[kind]).format(kind).load(path)


def read_table_as(spark: SparkSession, path: str, name: str, kind: str) -> DataFrame:
    """One of the known tables, stored in the format."""
    return read_files(spark, path, kind, COLUMNS[name])


def read_partitions(spark: SparkSession, path: str, kind: str, schema: str, **equal) -> DataFrame:
    """The partitions of a folder by values of their columns: others aren't listed into the scan."""
    df = read_files(spark, path, kind, schema)
    for column, value in equal.items():
        df = df.where(df[column] == value)
    return df
