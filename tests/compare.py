"""Runs queries next to their SQL: python tests/compare.py SF_DIR [NAME...]"""

from __future__ import annotations

import glob
import os
import sys
import time

import duckdb
import pandas as pd

VIEWS = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def connect(sf_dir: str):
    con = duckdb.connect()
    for name in VIEWS:
        f = f"{sf_dir}/{name}.parquet"
        if glob.glob(f):
            con.execute(f"CREATE VIEW {name} AS SELECT * FROM '{f if os.path.isfile(f) else f + '/*.parquet'}'")
    return con


def rows_of(frame, columns):
    import math

    def plain(x):
        if x is None or x is pd.NA or x is pd.NaT or (isinstance(x, float) and math.isnan(x)):
            return None
        return round(float(x), 6) + 0.0 if isinstance(x, float) or type(x).__name__.startswith("float") else x

    return sorted((tuple(plain(x) for x in r) for r in frame[columns].astype(object).itertuples(index=False, name=None)), key=str)


def differences(query, sql: str, spark, sf_dir: str, con=None) -> list:
    """Empty if both give the same rows under the same column names."""
    ours = query(spark, sf_dir).toPandas()
    theirs = (con or connect(sf_dir)).execute(sql).fetchdf()
    columns = sorted(ours.columns)
    if columns != sorted(theirs.columns):
        return [("columns", columns, sorted(theirs.columns))]
    a, b = rows_of(ours, columns), rows_of(theirs, columns)
    return ([("rows", len(a), len(b))] if len(a) != len(b) else []) + [(columns, x, y) for x, y in zip(a, b, strict=False) if x != y][:3]


if __name__ == "__main__":
    sys.path.insert(0, os.path.dirname(os.path.dirname(os.path.abspath(__file__))))
    from pyspark.sql import SparkSession

    import __spark_entry__ as entry

    spark = SparkSession.builder.master("local[8]").config("spark.sql.shuffle.partitions", "8").config("spark.ui.enabled", "false").config("spark.driver.memory", "6g").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    queries, sql = entry.queries(), entry.oracle_sql()
    con = connect(sys.argv[1])
    names = sys.argv[2:] or [n for n in queries if not n.startswith("op") and n != "pipeline"]
    for n in names:
        began = time.time()
        try:
            if n in sql:
                bad = differences(queries[n], sql[n], spark, sys.argv[1], con)
                print(n, "ok" if not bad else f"DIFFERS {bad}"[:700], round(time.time() - began, 1), flush=True)
            else:
                print(n, "rows", queries[n](spark, sys.argv[1]).count(), round(time.time() - began, 1), flush=True)
        except Exception as error:
            print(n, "FAILED", str(error)[:500].replace("\n", " "), flush=True)
