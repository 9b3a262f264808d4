"""Writers: partitioned and bucketed tables, other formats, and a sink that only runs the plan."""

from __future__ import annotations

from pyspark.sql import DataFrame


def write_partitioned(df: DataFrame, path: str, by: list[str], *, mode: str = "overwrite", kind: str = "parquet") -> None:
    """One folder per value of `by`; with mode 'overwrite' only the partitions that df holds are replaced."""
    df.repartition(*by).write.mode(mode).option("partitionOverwriteMode", "dynamic").options(**({"header": "true"} if kind == "csv" else {})).partitionBy(*by).format(kind).save(path)


def write_bucketed(df: DataFrame, table: str, by: str, buckets: int) -> None:
    """Co-located by item: later joins and windows on it add no exchange."""
    df.write.mode("overwrite").bucketBy(buckets, by).sortBy(by).saveAsTable(table)


def run_only(df: DataFrame) -> None:
    df.write.format("noop").mode("overwrite").save()
