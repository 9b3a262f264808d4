"""Registration of queries with their DuckDB text, and the relations that many of them start from, in both forms."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import features as fe
from ..operators import similarity as si
from ..sources import tables as tb

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLE_SQL: dict[str, str] = {}

#: Common table expressions; values are the text after the name.
CTE = {
    "sw": "SELECT l_suppkey AS item_id, CAST(floor(date_diff('day', DATE '1995-01-02', CAST(l_shipdate AS DATE)) / 7) AS INT) AS period, sum(l_quantity) AS value FROM lineitem GROUP BY 1, 2",
    "sm": "SELECT l_suppkey AS item_id, CAST((year(l_shipdate) - 1995) * 12 + month(l_shipdate) - 1 AS INT) AS period, sum(l_quantity) AS value FROM lineitem GROUP BY 1, 2",
    "pm": "SELECT l_partkey AS item_id, CAST((year(l_shipdate) - 1995) * 12 + month(l_shipdate) - 1 AS INT) AS period, sum(l_quantity) AS value FROM lineitem GROUP BY 1, 2",
    "ranked": "SELECT item_id, period, (rank() OVER (PARTITION BY item_id ORDER BY value)) + (count(*) OVER (PARTITION BY item_id, value) - 1) / 2.0 AS value FROM sm",
    "pairs": "SELECT a.item_id AS p, b.item_id AS q, a.value AS x, b.value AS y FROM sm a JOIN sm b ON a.period = b.period AND a.item_id < b.item_id",
    "sim": "SELECT p, q, CASE WHEN min(x) < max(x) AND min(y) < max(y) THEN corr(x, y) END AS r, count(*) AS overlap FROM pairs GROUP BY p, q HAVING count(*) >= 3",
    "dist": "SELECT p, q, CASE WHEN r IS NULL THEN 1e0 ELSE 1e0 - r END AS d FROM sim",
    "sym": "SELECT p, q, d FROM dist UNION ALL SELECT q AS p, p AS q, d FROM dist",
    "mem": "SELECT DISTINCT item_id, CAST(item_id % 4 AS INT) AS group_id FROM sm",
    "mem2": "SELECT item_id, group_id FROM mem UNION ALL SELECT item_id, CAST((item_id + 1) % 4 AS INT) AS group_id FROM mem WHERE item_id % 7 = 0",
    "sums": "SELECT b.p AS item_id, m.group_id, sum(b.d) AS total FROM sym b JOIN mem m ON b.q = m.item_id GROUP BY 1, 2",
    "nouns": "SELECT p_partkey AS item_id, string_split(p_name, ' ')[2] AS noun FROM part",
    "nrank": "SELECT a.noun, count(*) AS noun_rank FROM (SELECT DISTINCT noun FROM nouns) a JOIN (SELECT DISTINCT noun FROM nouns) b ON a.noun >= b.noun GROUP BY 1",
    "planted": "SELECT pm.item_id, period, round((10e0 + 0.5e0 * value) * (1e0 + 0.8e0 * cos(2e0 * pi() * ((period % 12 + 1) / 12e0 - noun_rank / 8e0))), 6) AS value FROM pm JOIN nouns USING (item_id) JOIN nrank USING (noun)",
    "words": "SELECT p_partkey AS item_id, list_filter(regexp_split_to_array(lower(p_name), '[^a-z0-9]+'), lambda w: w <> '') AS w FROM part",
    "grams": "SELECT item_id, unnest(w) AS token FROM words UNION ALL SELECT item_id, unnest(list_transform(range(1, len(w)), lambda i: w[i] || ' ' || w[i + 1])) AS token FROM words",
    "attrs": "SELECT p_partkey AS item_id, unnest(['p_brand=' || p_brand, 'p_type=' || p_type, 'size=' || CAST(CAST(floor(p_size / 10.0) AS INT) AS VARCHAR), 'price=' || CAST(CAST(floor(p_retailprice / 20) AS INT) AS VARCHAR)]) AS token FROM part",
    "toks": "SELECT * FROM grams UNION ALL SELECT * FROM attrs",
    "tf": "SELECT item_id, token, CAST(count(*) AS DOUBLE) AS tf FROM toks GROUP BY 1, 2",
    "tfidf": "SELECT item_id, token, tf * ln((n + 1e0) / (df + 1e0)) AS weight FROM tf JOIN (SELECT token, count(*) AS df FROM tf GROUP BY 1) USING (token), (SELECT count(DISTINCT item_id) AS n FROM toks)",
    "small": "SELECT p_partkey AS item_id FROM part WHERE p_partkey <= 400",
    "cent": "SELECT item_id, period, value - avg(value) OVER (PARTITION BY item_id) AS value FROM sm",
    "vec": "SELECT vec_id AS item_id, embedding, CAST(vec_id % 10 AS INT) AS group_id FROM embeddings",
    "dims": "SELECT item_id, group_id, unnest(range(0, 64)) AS dim, CAST(unnest(embedding) AS DOUBLE) AS x FROM vec",
    "events_day": "SELECT user_id AS item_id, CAST(date_diff('day', DATE '1995-01-02', CAST(ts AS DATE)) AS INT) AS period, sum(value) AS value FROM events GROUP BY 1, 2",
    "train": "SELECT * FROM planted WHERE period < (SELECT max(period) - 5 FROM planted)",
    "actual": "SELECT item_id, CAST(period - (SELECT max(period) - 5 FROM planted) + 1 AS INT) AS step, value AS y FROM planted WHERE period >= (SELECT max(period) - 5 FROM planted)",
    "pmem": "SELECT DISTINCT item_id, item_id % 8 AS group_id FROM planted",
    "prows": "SELECT group_id, item_id, period, value, period % 12 AS slot, avg(value) OVER (PARTITION BY group_id, item_id) AS m FROM train JOIN pmem USING (item_id)",
    "idx": "SELECT group_id, slot, avg(value / m) AS idx FROM prows WHERE m > 0 GROUP BY 1, 2",
    "lev": "SELECT group_id, item_id, avg(value / CASE WHEN idx > 0.05 THEN idx ELSE 1e0 END) AS level FROM (SELECT *, row_number() OVER (PARTITION BY group_id, item_id ORDER BY period DESC) AS r FROM prows LEFT JOIN idx USING (group_id, slot)) WHERE r <= 6 GROUP BY 1, 2",
    "fc": "SELECT lev.group_id, item_id, CAST(s.step AS INT) AS step, greatest(0e0, level * coalesce(idx, 1e0)) AS yhat FROM lev CROSS JOIN (SELECT unnest(range(1, 7)) AS step) s LEFT JOIN idx ON idx.group_id = lev.group_id AND idx.slot = ((SELECT max(period) - 5 FROM planted) + s.step - 1) % 12",
    "fco": "SELECT item_id, step, avg(yhat) AS yhat FROM fc GROUP BY 1, 2",
    "cells": "SELECT actual.item_id, step, y, yhat FROM actual LEFT JOIN fco USING (item_id, step)",
    "ierr": "SELECT item_id, CASE WHEN sum(y) <> 0 THEN sum(abs(yhat - y)) / sum(y) END AS error FROM cells WHERE yhat IS NOT NULL GROUP BY 1",
}
NEEDS = {
    "ranked": ["sm"], "pairs": ["sm"], "sim": ["pairs"], "dist": ["sim"], "sym": ["dist"], "mem": ["sm"], "mem2": ["mem"], "sums": ["sym", "mem"], "nrank": ["nouns"], "planted": ["pm", "nouns", "nrank"], "grams": ["words"], "toks": ["grams", "attrs"], "tf": ["toks"],
    "tfidf": ["tf", "toks"], "cent": ["sm"], "dims": ["vec"], "train": ["planted"], "actual": ["planted"], "pmem": ["planted"], "prows": ["train", "pmem"], "idx": ["prows"], "lev": ["prows", "idx"], "fc": ["lev", "idx", "planted"], "fco": ["fc"], "cells": ["actual", "fco"], "ierr": ["cells"],
}


def with_ctes(sql: str, *names: str) -> str:
    """WITH clause of the named expressions and what they need, in order."""
    order: list[str] = []

    def add(name: str) -> None:
        for x in NEEDS.get(name, []):
            add(x)
        if name not in order:
            order.append(name)

    for n in names:
        add(n)
    return ("WITH " + ", ".join(f"{n} AS ({CTE[n]})" for n in order) + " " if order else "") + sql.lstrip() if not sql.startswith(",") else "WITH " + ", ".join(f"{n} AS ({CTE[n]})" for n in order) + sql


def query(name: str, sql: str | None = None, *ctes: str):
    def register(f):
        QUERIES[name] = f
        if sql is not None:
            ORACLE_SQL[name] = with_ctes(sql, *ctes)
        return f

    return register


def r6(*columns: str, rounded: Callable = F.round) -> list[F.Column]:
    return [rounded(c, 6).alias(c) for c in columns]


# the same relations as DataFrames
def sm(spark: SparkSession, sf: str) -> DataFrame:
    return tb.supplier_weeks(spark, sf, "month")


def sim(spark: SparkSession, sf: str) -> DataFrame:
    return si.pair_blocks(sm(spark, sf))


def dist(spark: SparkSession, sf: str) -> DataFrame:
    return si.to_distance(sim(spark, sf))


def mem(spark: SparkSession, sf: str, k: int = 4) -> DataFrame:
    return tb.suppliers_with_sales(spark, sf).select("item_id", (F.col("item_id") % k).cast("int").alias("group_id"))


def mem2(spark: SparkSession, sf: str) -> DataFrame:
    m = mem(spark, sf)
    return m.unionByName(m.where("item_id % 7 = 0").select("item_id", ((F.col("item_id") + 1) % 4).cast("int").alias("group_id")))


def toks(spark: SparkSession, sf: str) -> DataFrame:
    return fe.part_tokens(tb.read_table(spark, sf, "part"))


def vec(spark: SparkSession, sf: str) -> DataFrame:
    return tb.read_table(spark, sf, "embeddings").select(F.col("vec_id").alias("item_id"), F.col("embedding").cast("array<double>").alias("t"), (F.col("vec_id") % 10).cast("int").alias("group_id"))
