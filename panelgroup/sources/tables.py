"""Given tables with declared schemas, and the derived views that the experiments use."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: Column types of the tables.
COLUMNS = {
    "region": "r_regionkey int, r_name string",
    "nation": "n_nationkey int, n_name string, n_regionkey int",
    "customer": "c_custkey bigint, c_name string, c_nationkey int, c_acctbal double, c_mktsegment string",
    "supplier": "s_suppkey bigint, s_name string, s_nationkey int, s_acctbal double",
    "part": "p_partkey bigint, p_name string, p_brand string, p_type string, p_size int, p_retailprice double",
    "orders": "o_orderkey bigint, o_custkey bigint, o_orderstatus string, o_totalprice double, o_orderdate timestamp_ntz, o_orderpriority string",
    "lineitem": "l_orderkey bigint, l_partkey bigint, l_suppkey bigint, l_linenumber int, l_quantity double, l_extendedprice double, l_discount double, l_tax double, l_returnflag string, l_linestatus string, l_shipdate timestamp_ntz",
    "events": "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string",
    "embeddings": "vec_id bigint, embedding array<float>, label int",
    "documents": "doc_id bigint, text string, lang string, source string, n_chars bigint",
    "labels": "doc_id bigint, quality int, toxic int",
    "pages": "page_id bigint, url string, html string",
    "benchmark": "item_id bigint, text string",
    "conversations": "conv_id bigint, turn bigint, role string, text string",
}
ORIGIN = "1995-01-02"
SERIES = "item_id bigint, period int, value double"


def read_table(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    """Schema-checked scan: the declared types are what the reader is told, so no file is opened for inference."""
    df = spark.read.schema(COLUMNS[name]).parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def check_schema(df: DataFrame, ddl: str) -> DataFrame:
    """df if it has the named columns with these types, else an error that names the difference."""
    wanted = {f.name: f.dataType for f in T.StructType.fromDDL(ddl)}
    own = {f.name: f.dataType for f in df.schema}
    wrong = {c: (own.get(c), t) for c, t in wanted.items() if own.get(c) != t}
    if wrong:
        raise TypeError(f"columns differ: {wrong}")
    return df


def period_of(ts: str, grain: str) -> F.Column:
    """Weeks from Monday 1995-01-02, months from January 1995, or days."""
    day = F.to_date(ts)
    if grain == "week":
        return F.floor(F.date_diff(day, F.lit(ORIGIN).cast("date")) / 7).cast("int")
    if grain == "month":
        return ((F.year(day) - 1995) * 12 + F.month(day) - 1).cast("int")
    return F.date_diff(day, F.lit(ORIGIN).cast("date")).cast("int")


def supplier_weeks(spark: SparkSession, sf_dir: str, grain: str = "week") -> DataFrame:
    from ..operators.series import build_series

    return build_series(read_table(spark, sf_dir, "lineitem", "l_suppkey", "l_shipdate", "l_quantity"), "l_suppkey", "l_shipdate", "l_quantity", grain)


def suppliers_with_sales(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The item_id of supplier_weeks(), without summing up sales."""
    rows = read_table(spark, sf_dir, "lineitem", "l_suppkey", "l_shipdate", "l_quantity")
    return rows.where("l_suppkey is not null and l_shipdate is not null and l_quantity is not null").select(F.col("l_suppkey").alias("item_id")).distinct()


def part_months(spark: SparkSession, sf_dir: str) -> DataFrame:
    from ..operators.series import build_series

    return build_series(read_table(spark, sf_dir, "lineitem", "l_partkey", "l_shipdate", "l_quantity"), "l_partkey", "l_shipdate", "l_quantity", "month")


def planted_months(spark: SparkSession, sf_dir: str) -> DataFrame:
    """part x month where the noun of the name sets the phase of a season (see FIXTURES.md, F9)."""
    part = read_table(spark, sf_dir, "part", "p_partkey", "p_name").select(F.col("p_partkey").alias("item_id"), F.split("p_name", " ")[1].alias("noun"))
    nouns = part.select("noun").distinct()
    smaller = nouns.alias("a").join(F.broadcast(nouns.alias("b")), F.col("a.noun") >= F.col("b.noun")).groupBy("a.noun").agg(F.count(F.lit(1)).alias("noun_rank"))  # eight nouns
    phase = part.join(F.broadcast(smaller), "noun").select("item_id", "noun_rank")
    month = F.col("period") % 12 + 1
    wave = F.lit(1e0) + F.lit(0.8e0) * F.cos(F.lit(2e0) * F.pi() * (month / F.lit(12e0) - F.col("noun_rank") / F.lit(8e0)))
    return part_months(spark, sf_dir).join(phase, "item_id").select("item_id", "period", F.round((F.lit(10e0) + F.lit(0.5e0) * F.col("value")) * wave, 6).alias("value"))


def spiked(series: DataFrame, factor: float = 50.0, share: int = 20) -> DataFrame:
    """One period of each item whose md5 number is divisible by `share`, times `factor`."""
    number = lambda c: F.conv(F.substring(F.md5(c), 1, 8), 16, 10).cast("long")
    picked = series.where(number(F.col("item_id").cast("string")) % share == 0).groupBy("item_id").agg(F.min_by("period", F.md5(F.concat_ws(":", F.col("item_id").cast("string"), F.col("period").cast("string")))).alias("spike"))
    return series.join(picked, "item_id", "left").select("item_id", "period", F.when(F.col("period") == F.col("spike"), F.col("value") * factor).otherwise(F.col("value")).alias("value"))
