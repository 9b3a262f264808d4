"""Scans, joins, aggregations, windows, sets, functions: each with its SQL."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..operators import relational as rl
from ..sources.tables import read_table
from .base import query, r6


def t(name, *columns):
    return lambda spark, sf: read_table(spark, sf, name, *columns)


@query("scan_parquet", "SELECT n_nationkey, n_name, n_regionkey FROM nation")
def _(spark, sf):
    return read_table(spark, sf, "nation")


@query("scan_pruned", "SELECT l_orderkey, l_quantity FROM lineitem WHERE l_quantity > 45")
def _(spark, sf):
    return read_table(spark, sf, "lineitem").where("l_quantity > 45").select("l_orderkey", "l_quantity")


@query("roundtrip_parquet", "SELECT r_regionkey, r_name FROM region")
def _(spark, sf):
    from ..sources.scratch import checkpointed

    return checkpointed(read_table(spark, sf, "region"))


@query("project_revenue", "SELECT l_orderkey, l_linenumber, round(l_extendedprice * (1 - l_discount), 4) AS revenue FROM lineitem")
def _(spark, sf):
    return read_table(spark, sf, "lineitem").select("l_orderkey", "l_linenumber", F.round(F.col("l_extendedprice") * (F.lit(1.0) - F.col("l_discount")), 4).alias("revenue"))


@query("pivot_status", "SELECT l_returnflag, count(*) FILTER (l_linestatus = 'F') AS f, count(*) FILTER (l_linestatus = 'O') AS o FROM lineitem GROUP BY 1")
def _(spark, sf):
    return read_table(spark, sf, "lineitem").groupBy("l_returnflag").pivot("l_linestatus", ["F", "O"]).agg(F.count(F.lit(1))).select("l_returnflag", F.coalesce("F", F.lit(0)).alias("f"), F.coalesce("O", F.lit(0)).alias("o"))


@query("unpivot_part", "SELECT p_partkey, 'p_brand' AS name, p_brand AS value FROM part UNION ALL SELECT p_partkey, 'p_type', p_type FROM part")
def _(spark, sf):
    return read_table(spark, sf, "part").unpivot("p_partkey", ["p_brand", "p_type"], "name", "value")


@query("filter_dates", "SELECT o_orderkey FROM orders WHERE o_orderdate >= TIMESTAMP '1997-01-01' AND o_orderdate < TIMESTAMP '1997-02-01'")
def _(spark, sf):
    return read_table(spark, sf, "orders").where("o_orderdate >= timestamp_ntz'1997-01-01' and o_orderdate < timestamp_ntz'1997-02-01'").select("o_orderkey")


@query("filter_like", "SELECT p_partkey, p_name FROM part WHERE p_name LIKE '%ring%' AND p_size BETWEEN 10 AND 20 AND p_type IN ('MEDIUM', 'SMALL')")
def _(spark, sf):
    return read_table(spark, sf, "part").where(F.col("p_name").like("%ring%") & F.col("p_size").between(10, 20) & F.col("p_type").isin("MEDIUM", "SMALL")).select("p_partkey", "p_name")


@query("null_safe_eq", "SELECT count(*) AS n FROM (SELECT nullif(o_orderstatus, 'O') AS s FROM orders) WHERE s IS NOT DISTINCT FROM NULL")
def _(spark, sf):
    return read_table(spark, sf, "orders").where(F.nullif("o_orderstatus", F.lit("O")).eqNullSafe(F.lit(None))).agg(F.count(F.lit(1)).alias("n"))


JOIN = "SELECT n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY 1"


def _join(hint):
    return lambda spark, sf: read_table(spark, sf, "customer").join(read_table(spark, sf, "nation").hint(hint), F.col("c_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(F.count(F.lit(1)).alias("n"))


query("join_broadcast", JOIN)(_join("broadcast"))
query("join_merge", JOIN)(_join("merge"))
query("join_shuffle_hash", JOIN)(_join("shuffle_hash"))


@query("join_full", "SELECT c_custkey, o_orderkey FROM customer FULL JOIN (SELECT * FROM orders WHERE o_orderkey % 7 = 0) ON c_custkey = o_custkey")
def _(spark, sf):
    return read_table(spark, sf, "customer").join(read_table(spark, sf, "orders").where("o_orderkey % 7 = 0"), F.col("c_custkey") == F.col("o_custkey"), "full").select("c_custkey", "o_orderkey")


@query("semi_join", "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 300000)")
def _(spark, sf):
    return read_table(spark, sf, "customer", "c_custkey").join(read_table(spark, sf, "orders").where("o_totalprice > 300000"), F.col("c_custkey") == F.col("o_custkey"), "left_semi")


@query("anti_join", "SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)")
def _(spark, sf):
    return read_table(spark, sf, "customer", "c_custkey").join(read_table(spark, sf, "orders"), F.col("c_custkey") == F.col("o_custkey"), "left_anti")


@query("theta_pairs", "SELECT a.s_suppkey AS p, b.s_suppkey AS q FROM supplier a JOIN supplier b ON a.s_nationkey = b.s_nationkey AND a.s_suppkey < b.s_suppkey")
def _(spark, sf):
    s = read_table(spark, sf, "supplier")
    a, b = s.alias("a"), s.alias("b")
    return a.join(b, (F.col("a.s_nationkey") == F.col("b.s_nationkey")) & (F.col("a.s_suppkey") < F.col("b.s_suppkey"))).select(F.col("a.s_suppkey").alias("p"), F.col("b.s_suppkey").alias("q"))


@query("range_join_bins", "SELECT s_suppkey, b.lo FROM supplier JOIN (SELECT unnest(range(-1000, 10000, 700)) AS lo) b ON s_acctbal >= b.lo AND s_acctbal < b.lo + 900")
def _(spark, sf):
    bands = spark.range(-1000, 10000, 700).select(F.col("id").alias("lo"), (F.col("id") + 900).alias("hi"))
    return rl.range_join(read_table(spark, sf, "supplier", "s_suppkey", "s_acctbal"), bands, "s_acctbal", "lo", "hi", 450.0).select("s_suppkey", "lo")


@query("asof_last_order", "SELECT c.o_orderkey, max_by(p.v, p.o_orderdate) AS asof_value FROM (SELECT * FROM orders WHERE o_orderkey % 5 = 0) c LEFT JOIN (SELECT o_custkey, o_orderdate, max(o_totalprice) AS v FROM orders WHERE o_orderkey % 5 = 1 GROUP BY 1, 2) p ON c.o_custkey = p.o_custkey AND p.o_orderdate <= c.o_orderdate GROUP BY 1")
def _(spark, sf):
    o = read_table(spark, sf, "orders", "o_orderkey", "o_custkey", "o_orderdate", "o_totalprice")
    past = o.where("o_orderkey % 5 = 1").groupBy("o_custkey", "o_orderdate").agg(F.max("o_totalprice").alias("v"))
    return rl.asof(o.where("o_orderkey % 5 = 0").select("o_orderkey", "o_custkey", "o_orderdate"), past, "o_custkey", "o_orderdate", "v").select("o_orderkey", "asof_value")


@query("copurchase_pairs", "SELECT a.l_partkey AS p, b.l_partkey AS q, count(DISTINCT a.l_orderkey) AS n FROM lineitem a JOIN lineitem b ON a.l_orderkey = b.l_orderkey AND a.l_partkey < b.l_partkey GROUP BY 1, 2 HAVING count(DISTINCT a.l_orderkey) > 1")
def _(spark, sf):
    x = read_table(spark, sf, "lineitem", "l_orderkey", "l_partkey").distinct()
    a, b = x.alias("a"), x.alias("b")
    return a.join(b, (F.col("a.l_orderkey") == F.col("b.l_orderkey")) & (F.col("a.l_partkey") < F.col("b.l_partkey"))).groupBy(F.col("a.l_partkey").alias("p"), F.col("b.l_partkey").alias("q")).agg(F.count(F.lit(1)).alias("n")).where("n > 1")


@query("lateral_top3", "SELECT s_suppkey, l_orderkey, l_linenumber FROM (SELECT s_suppkey, l_orderkey, l_linenumber, row_number() OVER (PARTITION BY s_suppkey ORDER BY l_extendedprice DESC, l_orderkey, l_linenumber) AS r FROM supplier JOIN lineitem ON l_suppkey = s_suppkey) WHERE r <= 3")
def _(spark, sf):
    w = Window.partitionBy("s_suppkey").orderBy(F.desc("l_extendedprice"), "l_orderkey", "l_linenumber")
    rows = read_table(spark, sf, "supplier", "s_suppkey").join(read_table(spark, sf, "lineitem"), F.col("s_suppkey") == F.col("l_suppkey"))
    return rows.withColumn("r", F.row_number().over(w)).where("r <= 3").select("s_suppkey", "l_orderkey", "l_linenumber")


@query("scalar_subquery", "SELECT o_orderkey FROM orders WHERE o_totalprice > 2 * (SELECT avg(o_totalprice) FROM orders)")
def _(spark, sf):
    read_table(spark, sf, "orders").createOrReplaceTempView("orders_view")
    return spark.sql("SELECT o_orderkey FROM orders_view WHERE o_totalprice > 2 * (SELECT avg(o_totalprice) FROM orders_view)")


@query("agg_basic", "SELECT l_returnflag, l_linestatus, sum(l_quantity) AS q, round(avg(l_extendedprice), 4) AS p, min(l_tax) AS lo, max(l_tax) AS hi, count(*) AS n FROM lineitem GROUP BY 1, 2")
def _(spark, sf):
    return read_table(spark, sf, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.sum("l_quantity").alias("q"), F.round(F.avg("l_extendedprice"), 4).alias("p"), F.min("l_tax").alias("lo"), F.max("l_tax").alias("hi"), F.count(F.lit(1)).alias("n"))


@query("agg_distinct", "SELECT l_suppkey, count(DISTINCT l_partkey) AS parts, count(DISTINCT l_orderkey) AS orders FROM lineitem GROUP BY 1")
def _(spark, sf):
    return read_table(spark, sf, "lineitem").groupBy("l_suppkey").agg(F.countDistinct("l_partkey").alias("parts"), F.countDistinct("l_orderkey").alias("orders"))


@query("agg_stats", "SELECT l_returnflag, round(stddev_samp(l_quantity), 6) AS sd, round(var_pop(l_quantity), 6) AS v, round(corr(l_quantity, l_extendedprice), 6) AS c, round(covar_samp(l_quantity, l_discount), 6) AS cv, round(regr_slope(l_extendedprice, l_quantity), 5) AS slope, median(l_quantity) AS med FROM lineitem GROUP BY 1")
def _(spark, sf):
    return read_table(spark, sf, "lineitem").groupBy("l_returnflag").agg(F.round(F.stddev_samp("l_quantity"), 6).alias("sd"), F.round(F.var_pop("l_quantity"), 6).alias("v"), F.round(F.corr("l_quantity", "l_extendedprice"), 6).alias("c"), F.round(F.covar_samp("l_quantity", "l_discount"), 6).alias("cv"), F.round(F.regr_slope("l_extendedprice", "l_quantity"), 5).alias("slope"), F.median("l_quantity").alias("med"))


@query("agg_filter", "SELECT o_orderpriority, count(*) FILTER (o_orderstatus = 'F') AS f, bool_and(o_totalprice > 0) AS positive, max_by(o_orderkey, (o_totalprice, o_orderkey)) AS top FROM orders GROUP BY 1")
def _(spark, sf):
    return read_table(spark, sf, "orders").groupBy("o_orderpriority").agg(F.count_if(F.col("o_orderstatus") == "F").alias("f"), F.bool_and(F.col("o_totalprice") > 0).alias("positive"), F.max_by("o_orderkey", F.struct("o_totalprice", "o_orderkey")).alias("top"))


GS = "SELECT n_name, c_mktsegment, count(*) AS n, CAST(grouping(n_name) * 2 + grouping(c_mktsegment) AS BIGINT) AS g FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY {}"


def _customers(spark, sf):
    return read_table(spark, sf, "customer").join(F.broadcast(read_table(spark, sf, "nation")), F.col("c_nationkey") == F.col("n_nationkey"))


COUNTS = lambda: [F.count(F.lit(1)).alias("n"), F.grouping_id().alias("g")]


@query("rollup_customers", GS.format("ROLLUP (n_name, c_mktsegment)"))
def _(spark, sf):
    return _customers(spark, sf).rollup("n_name", "c_mktsegment").agg(*COUNTS())


@query("cube_customers", GS.format("CUBE (n_name, c_mktsegment)"))
def _(spark, sf):
    return _customers(spark, sf).cube("n_name", "c_mktsegment").agg(*COUNTS())


@query("grouping_sets_customers", GS.format("GROUPING SETS ((n_name), (c_mktsegment))"))
def _(spark, sf):
    return _customers(spark, sf).groupingSets([["n_name"], ["c_mktsegment"]], "n_name", "c_mktsegment").agg(*COUNTS())


@query("approx_distinct")
def _(spark, sf):
    return read_table(spark, sf, "lineitem").agg(F.approx_count_distinct("l_partkey", 0.02).alias("parts"), F.percentile_approx("l_extendedprice", 0.5, 10000).alias("median_price"))


@query("win_rank", "SELECT o_orderkey, rank() OVER w AS r, dense_rank() OVER w AS d, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate)")
def _(spark, sf):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate")
    return read_table(spark, sf, "orders").select("o_orderkey", F.rank().over(w).cast("long").alias("r"), F.dense_rank().over(w).cast("long").alias("d"), F.round(F.percent_rank().over(w), 6).alias("pr"), F.round(F.cume_dist().over(w), 6).alias("cd"))


@query("win_lag", "SELECT o_orderkey, lag(o_totalprice) OVER w AS before, lead(o_totalprice, 2) OVER w AS after, first_value(o_orderkey) OVER w AS first FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)")
def _(spark, sf):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    return read_table(spark, sf, "orders").select("o_orderkey", F.lag("o_totalprice").over(w).alias("before"), F.lead("o_totalprice", 2).over(w).alias("after"), F.first("o_orderkey").over(w).alias("first"))


@query("win_moving_avg", "SELECT item_id, period, round(avg(value) OVER (PARTITION BY item_id ORDER BY period ROWS BETWEEN 3 PRECEDING AND CURRENT ROW), 6) AS m, sum(value) OVER (PARTITION BY item_id ORDER BY period RANGE BETWEEN 3 PRECEDING AND CURRENT ROW) AS s FROM sm", "sm")
def _(spark, sf):
    from .base import sm

    w = Window.partitionBy("item_id").orderBy("period")
    return sm(spark, sf).select("item_id", "period", F.round(F.avg("value").over(w.rowsBetween(-3, 0)), 6).alias("m"), F.sum("value").over(w.rangeBetween(-3, 0)).alias("s"))


@query("win_running", "SELECT item_id, period, sum(value) OVER (PARTITION BY item_id ORDER BY period) AS total FROM sm", "sm")
def _(spark, sf):
    from .base import sm

    return sm(spark, sf).select("item_id", "period", F.sum("value").over(Window.partitionBy("item_id").orderBy("period").rowsBetween(Window.unboundedPreceding, 0)).alias("total"))


@query("win_ntile", "SELECT s_suppkey, ntile(4) OVER (PARTITION BY s_nationkey ORDER BY s_acctbal, s_suppkey) AS tile FROM supplier")
def _(spark, sf):
    return read_table(spark, sf, "supplier").select("s_suppkey", F.ntile(4).over(Window.partitionBy("s_nationkey").orderBy("s_acctbal", "s_suppkey")).cast("long").alias("tile"))


@query("topk_global", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 25")
def _(spark, sf):
    return read_table(spark, sf, "orders").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(25).select("o_orderkey", "o_totalprice")


@query("topk_group", "SELECT o_custkey, o_orderkey FROM (SELECT o_custkey, o_orderkey, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS r FROM orders) WHERE r <= 2")
def _(spark, sf):
    w = Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey")
    return read_table(spark, sf, "orders").withColumn("r", F.row_number().over(w)).where("r <= 2").select("o_custkey", "o_orderkey")


KEYS = ("SELECT s_nationkey AS k FROM supplier", "SELECT c_nationkey AS k FROM customer")


def _keys(spark, sf):
    return read_table(spark, sf, "supplier").select(F.col("s_nationkey").alias("k")), read_table(spark, sf, "customer").select(F.col("c_nationkey").alias("k"))


@query("set_union", f"{KEYS[0]} UNION {KEYS[1]}")
def _(spark, sf):
    a, b = _keys(spark, sf)
    return a.unionByName(b).distinct()


@query("set_intersect", f"{KEYS[0]} INTERSECT ALL {KEYS[1]}")
def _(spark, sf):
    a, b = _keys(spark, sf)
    return a.intersectAll(b)


@query("set_except", f"{KEYS[1]} EXCEPT ALL {KEYS[0]}")
def _(spark, sf):
    a, b = _keys(spark, sf)
    return b.exceptAll(a)


@query("string_funcs", "SELECT p_partkey, upper(p_name) AS up, length(p_name) AS n, regexp_extract(p_brand, '[0-9]+') AS num, regexp_replace(p_name, ' ', '_', 'g') AS snake, substr(p_type, 1, 3) AS s3, concat_ws('-', p_brand, p_type) AS both_names, md5(p_name) AS h, CAST(instr(p_name, ' ') AS INT) AS at, CAST(levenshtein(p_brand, p_type) AS INT) AS lev, trim('  ' || p_type || ' ') AS tr FROM part")
def _(spark, sf):
    n = F.col("p_name")
    return read_table(spark, sf, "part").select("p_partkey", F.upper(n).alias("up"), F.length(n).cast("long").alias("n"), F.regexp_extract("p_brand", "[0-9]+", 0).alias("num"), F.regexp_replace(n, " ", "_").alias("snake"), F.substring("p_type", 1, 3).alias("s3"), F.concat_ws("-", "p_brand", "p_type").alias("both_names"), F.md5(n).alias("h"), F.instr(n, " ").alias("at"), F.levenshtein("p_brand", "p_type").alias("lev"), F.trim(F.concat(F.lit("  "), "p_type", F.lit(" "))).alias("tr"))


@query("date_funcs", "SELECT o_orderkey, CAST(date_trunc('month', o_orderdate) AS TIMESTAMP) AS m, year(o_orderdate) AS y, week(o_orderdate) AS w, dayofyear(o_orderdate) AS doy, date_diff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE)) AS days, strftime(CAST(o_orderdate AS DATE) + INTERVAL 2 MONTH, '%Y-%m-%d') AS later FROM orders")
def _(spark, sf):
    d = F.to_date("o_orderdate")
    return read_table(spark, sf, "orders").select("o_orderkey", F.date_trunc("month", "o_orderdate").cast("timestamp_ntz").alias("m"), F.year(d).cast("long").alias("y"), F.weekofyear(d).cast("long").alias("w"), F.dayofyear(d).cast("long").alias("doy"), F.date_diff(d, F.lit("1995-01-01").cast("date")).cast("long").alias("days"), F.date_format(F.add_months(d, 2), "yyyy-MM-dd").alias("later"))


@query("math_funcs", "SELECT s_suppkey, round(ln(abs(s_acctbal) + 1), 6) AS l, round(sqrt(abs(s_acctbal)), 6) AS r, floor(s_acctbal) AS f, ceil(s_acctbal) AS c, greatest(s_acctbal, 0) AS g, CAST(sign(s_acctbal) AS DOUBLE) AS s, s_suppkey % 7 AS m, round(power(s_acctbal / 1000, 3), 4) AS p FROM supplier")
def _(spark, sf):
    b = F.col("s_acctbal")
    return read_table(spark, sf, "supplier").select("s_suppkey", F.round(F.log(F.abs(b) + 1), 6).alias("l"), F.round(F.sqrt(F.abs(b)), 6).alias("r"), F.floor(b).cast("double").alias("f"), F.ceil(b).cast("double").alias("c"), F.greatest(b, F.lit(0.0)).alias("g"), F.signum(b).alias("s"), F.pmod("s_suppkey", F.lit(7)).alias("m"), F.round(F.pow(b / 1000, F.lit(3)), 4).alias("p"))


@query("array_dot", "SELECT vec_id, round(list_sum(list_transform(embedding, lambda x: CAST(x AS DOUBLE) * CAST(x AS DOUBLE))), 6) AS dot FROM embeddings")
def _(spark, sf):
    v = read_table(spark, sf, "embeddings").withColumn("v", F.col("embedding").cast("array<double>"))
    return v.select("vec_id", F.round(rl.array_dot("v", "v"), 6).alias("dot"))


@query("array_topk", "SELECT vec_id, CAST(list_sort(embedding, 'DESC')[1] AS DOUBLE) AS top, CAST(len(list_filter(embedding, lambda x: x > 0)) AS BIGINT) AS positive FROM embeddings")
def _(spark, sf):
    return read_table(spark, sf, "embeddings").select("vec_id", F.sort_array("embedding", asc=False)[0].cast("double").alias("top"), F.size(F.filter("embedding", lambda x: x > 0)).cast("long").alias("positive"))


@query("map_tokens", "SELECT item_id, token, tf AS weight FROM tf", "tf")
def _(spark, sf):
    from .base import toks

    packed = toks(spark, sf).groupBy("item_id", "token").agg(F.count(F.lit(1)).cast("double").alias("c")).groupBy("item_id").agg(F.map_from_entries(F.collect_list(F.struct("token", "c"))).alias("m"))
    return packed.select("item_id", F.explode("m").alias("token", "weight"))


@query("json_props", "SELECT event_id, json_valid(props) AS valid FROM events")
def _(spark, sf):
    return read_table(spark, sf, "events").select("event_id", F.try_parse_json("props").isNotNull().alias("valid"))


@query("decimal_revenue", "SELECT l_returnflag, CAST(sum(CAST(l_extendedprice AS DECIMAL(18, 2))) AS VARCHAR) AS total FROM lineitem GROUP BY 1")
def _(spark, sf):
    return read_table(spark, sf, "lineitem").groupBy("l_returnflag").agg(F.sum(F.col("l_extendedprice").cast("decimal(18,2)")).cast("string").alias("total"))


CALENDAR = "WITH RECURSIVE e AS (SELECT CAST(max((year({ts}) - 1995) * 12 + month({ts})) AS INT) AS last FROM {orders}), c(n, last) AS (SELECT 1, last FROM e WHERE last >= 1 UNION ALL SELECT n + 1, last FROM c WHERE n < last) SELECT n FROM c"


@query("recursive_calendar", CALENDAR.format(ts="o_orderdate", orders="orders"))
def _(spark, sf):
    """The months of the orders, counted from January 1995, as a recursion that starts from the table's last one."""
    last = read_table(spark, sf, "orders", "o_orderdate").agg(F.max((F.year("o_orderdate") - 1995) * 12 + F.month("o_orderdate")).cast("int").alias("last"))
    return spark.sql("WITH RECURSIVE c(n, last) AS (SELECT 1, last FROM {e} WHERE last >= 1 UNION ALL SELECT n + 1, last FROM c WHERE n < last) SELECT n FROM c", e=last)


@query("sql_params", "SELECT s_suppkey FROM supplier WHERE s_acctbal > 5000 AND s_nationkey = 3")
def _(spark, sf):
    return spark.sql("SELECT s_suppkey FROM {s} WHERE s_acctbal > :least AND s_nationkey = :nation", args={"least": 5000, "nation": 3}, s=read_table(spark, sf, "supplier"))


@query("stream_tumbling_batch", "SELECT event_type, date_trunc('hour', ts) AS start, count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY 1, 2")
def _(spark, sf):
    """The batch twin of the tumbling stream: the same aggregation over a table."""
    from ..streaming.events import as_events, tumbling

    return tumbling(as_events(read_table(spark, sf, "events")), "1 hour").select("event_type", F.col("start").cast("timestamp_ntz").alias("start"), "n", F.round("total", 4).alias("total"))


@query("stream_session_batch")
def _(spark, sf):
    from ..streaming.events import as_events, sessions

    return sessions(as_events(read_table(spark, sf, "events")), "2 hours")


@query("salted_sum", "SELECT l_returnflag, sum(l_quantity) AS total FROM lineitem GROUP BY 1")
def _(spark, sf):
    return rl.salted_sum(read_table(spark, sf, "lineitem", "l_returnflag", "l_quantity"), "l_returnflag", "l_quantity").select("l_returnflag", *r6("total"))


# functions of one's own, sketches, cogroups
@query("udf_student_cdf")
def _(spark, sf):
    """Share of Student's t below each supplier pair's statistic: its one-sided significance is one less that."""
    from ..functions.udfs import student_cdf
    from .base import sim

    n = F.col("overlap") - 2
    t = F.col("r") * F.sqrt(n / F.greatest(F.lit(1e-12), 1 - F.col("r") * F.col("r")))
    return sim(spark, sf).where("r is not null and overlap > 2").select("p", "q", F.round(student_cdf(t, n.cast("double")), 6).alias("below"))


@query("udaf_weighted_median", "SELECT l_suppkey, min(l_discount) AS median FROM (SELECT l_suppkey, l_discount, sum(w) OVER (PARTITION BY l_suppkey ORDER BY l_discount) AS reached, sum(w) OVER (PARTITION BY l_suppkey) AS total FROM (SELECT l_suppkey, l_discount, sum(l_quantity) AS w FROM lineitem GROUP BY 1, 2)) WHERE reached >= total / 2 GROUP BY 1")
def _(spark, sf):
    from ..functions.udfs import weighted_median

    own = read_table(spark, sf, "lineitem", "l_suppkey", "l_discount", "l_quantity").groupBy("l_suppkey", "l_discount").agg(F.sum("l_quantity").alias("w"))
    return own.groupBy("l_suppkey").agg(weighted_median("l_discount", "w").alias("median"))


@query("udtf_ngrams", "SELECT item_id, token, count(*) AS n FROM grams GROUP BY 1, 2", "grams")
def _(spark, sf):
    from ..functions.udfs import WordGrams

    part = read_table(spark, sf, "part", "p_partkey", "p_name")
    return part.lateralJoin(WordGrams(F.col("p_name").outer())).groupBy(F.col("p_partkey").alias("item_id"), "token").agg(F.count(F.lit(1)).alias("n"))


@query("approx_sketches")
def _(spark, sf):
    """Distinct parts of each return flag by two sketches beside the exact count, and the median quantity by a third."""
    rows = read_table(spark, sf, "lineitem", "l_returnflag", "l_partkey", "l_quantity")
    return rows.groupBy("l_returnflag").agg(
        F.hll_sketch_estimate(F.hll_sketch_agg("l_partkey", 14)).alias("hll"),
        F.theta_sketch_estimate(F.theta_sketch_agg("l_partkey")).alias("theta"),
        F.kll_sketch_get_quantile_double(F.kll_sketch_agg_double("l_quantity"), F.lit(0.5)).alias("median"),
        F.countDistinct("l_partkey").alias("exact"),
    )


@query("sample_by_flag")
def _(spark, sf):
    """A tenth of the orders' lines that came back, a hundredth of the others."""
    rows = read_table(spark, sf, "lineitem", "l_orderkey", "l_linenumber", "l_returnflag")
    return rows.sampleBy("l_returnflag", {"R": 0.1, "A": 0.01, "N": 0.01}, seed=7)


@query("cogroup_naive_error", "SELECT item_id, round(sum(abs(value - m)) / sum(value), 6) AS error FROM sm JOIN (SELECT item_id, avg(value) AS m FROM sm WHERE period < 60 GROUP BY 1) USING (item_id) WHERE period >= 60 GROUP BY 1 HAVING sum(value) <> 0", "sm")
def _(spark, sf):
    """The error of each supplier's own mean: training months and actuals meet in one task per supplier."""
    import pandas as pd

    from .base import sm

    s = sm(spark, sf)

    def run(key: tuple, train: pd.DataFrame, actual: pd.DataFrame) -> pd.DataFrame:
        total = actual["y"].sum() if len(train) and len(actual) else 0
        return pd.DataFrame({"item_id": [key[0]], "error": [(actual["y"] - train["value"].mean()).abs().sum() / total]}) if total != 0 else pd.DataFrame({"item_id": pd.Series(dtype="int64"), "error": pd.Series(dtype=float)})

    done = s.where("period < 60").groupBy("item_id").cogroup(s.where("period >= 60").select(F.col("item_id").alias("of"), F.col("value").alias("y")).groupBy("of")).applyInPandas(run, "item_id long, error double")
    return done.select("item_id", *r6("error"))
