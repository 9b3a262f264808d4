"""Semantic features in long form (item_id, token, weight), and similarities of their rows."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def ngrams(df: DataFrame, item: str, text: str, n: tuple[int, ...] = (1, 2)) -> DataFrame:
    """(item_id, token): lower-case word n-grams of a text, repeats included."""
    words = F.filter(F.split(F.lower(F.col(text)), r"[^\p{L}\p{N}]+"), lambda w: w != "")
    rows = df.select(F.col(item).alias("item_id"), words.alias("w")).where("w is not null")

    def of(k: int) -> F.Column:
        return F.when(F.size("w") >= k, F.transform(F.sequence(F.lit(1), F.size("w") - (k - 1)), lambda i: F.array_join(F.slice("w", i, k), " "))).otherwise(F.array().cast("array<string>"))

    grams = [of(k) for k in n]
    return rows.select("item_id", F.explode(F.concat(*grams)).alias("token"))


def indicators(df: DataFrame, item: str, columns: list[str]) -> DataFrame:
    """(item_id, token): one token 'column=value' per attribute."""
    return df.select(F.col(item).alias("item_id"), F.explode(F.array(*[F.concat_ws("=", F.lit(c), F.col(c).cast("string")) for c in columns])).alias("token"))


def part_tokens(part: DataFrame) -> DataFrame:
    bucketed = part.withColumn("size", F.floor(F.col("p_size") / 10).cast("int")).withColumn("price", F.floor(F.col("p_retailprice") / 20).cast("int"))
    return ngrams(part, "p_partkey", "p_name").unionByName(indicators(bucketed, "p_partkey", ["p_brand", "p_type", "size", "price"]))


def tfidf(tokens: DataFrame, mode: str = "tfidf") -> DataFrame:
    """(item_id, token, weight). Document frequencies stay distributed: they join by token, broadcast only if Spark finds them small."""
    tf = tokens.groupBy("item_id", "token").agg(F.count(F.lit(1)).cast("double").alias("tf"))
    if mode in ("tf", "binary"):
        return tf.select("item_id", "token", (F.col("tf") if mode == "tf" else F.lit(1.0)).alias("weight"))
    n = tokens.agg(F.countDistinct("item_id").alias("n"))
    df = tf.groupBy("token").agg(F.count(F.lit(1)).alias("df"))
    idf = F.log((F.col("n") + F.lit(1.0)) / (F.col("df") + F.lit(1.0)))
    return tf.join(df, "token").crossJoin(F.broadcast(n)).select("item_id", "token", (idf if mode == "idf" else F.col("tf") * idf).alias("weight"))


def hashed(tokens: DataFrame, buckets: int) -> DataFrame:
    """Tokens folded into a fixed number of buckets, for vocabularies that grow with the data."""
    number = F.conv(F.substring(F.md5("token"), 1, 8), 16, 10).cast("long")
    return tokens.groupBy("item_id", (number % buckets).cast("string").alias("token")).agg(F.count(F.lit(1)).cast("double").alias("weight"))


def cosine(features: DataFrame, max_df: int | None = None) -> DataFrame:
    """(p, q, r) for pairs that share a token. Tokens of over max_df items say little and are left out if the caller sets a limit."""
    if max_df is not None:
        rare = features.groupBy("token").agg(F.count(F.lit(1)).alias("df")).where(F.col("df") <= max_df).select("token")
        features = features.join(rare, "token")
    norms = features.groupBy("item_id").agg(F.sqrt(F.sum(F.col("weight") * F.col("weight"))).alias("norm")).where("norm > 0")
    unit = features.join(norms, "item_id").select("item_id", "token", (F.col("weight") / F.col("norm")).alias("u"))
    a, b = unit.alias("a"), unit.alias("b")
    return a.join(b, (F.col("a.token") == F.col("b.token")) & (F.col("a.item_id") < F.col("b.item_id"))).groupBy(F.col("a.item_id").alias("p"), F.col("b.item_id").alias("q")).agg(F.sum(F.col("a.u") * F.col("b.u")).alias("r"))


def cosine_tiles(features: DataFrame, k: int | None = None, tile: int = 2048) -> DataFrame:
    """The pairs of cosine(), as (p, q, r), by tiles of items: a pair of tiles is one group with matrix products over slices of its tokens, so no token,
    however frequent, is one task, and rows move once per tile and not once per shared token. With k: (item_id, rank, other_id, d = 1 - r), of
    which only the k best of each side leave a group."""
    weighed = features.groupBy("item_id").agg(F.sort_array(F.collect_list(F.struct("token", "weight"))).alias("c"), F.sqrt(F.sum(F.col("weight") * F.col("weight"))).alias("norm")).where("norm > 0")
    packed = weighed.select("item_id", F.col("c.token").alias("tokens"), F.transform("c.weight", lambda w: w / F.col("norm")).alias("u"))
    tiles = max(1, -(-features.select("item_id").distinct().count() // tile))
    pair = F.transform(F.sequence(F.lit(0), F.lit(tiles - 1)), lambda t: F.struct(F.least("tile", t).alias("a"), F.greatest("tile", t).alias("b")))
    dealt = packed.withColumn("tile", F.pmod(F.xxhash64("item_id"), F.lit(tiles)).cast("int")).withColumn("pair", F.explode(pair)).select("pair.*", "tile", "item_id", "tokens", "u")

    def pairs(key: tuple, group: pd.DataFrame):
        for p, q, r in shared_tokens(group, key):
            yield np.minimum(p, q), np.maximum(p, q), r

    def all_pairs(key: tuple, group: pd.DataFrame) -> pd.DataFrame:
        out = [pd.DataFrame({"p": p, "q": q, "r": r}) for p, q, r in pairs(key, group)]
        return pd.concat(out) if out else pd.DataFrame({"p": np.zeros(0, np.int64), "q": np.zeros(0, np.int64), "r": np.zeros(0)})

    def best(key: tuple, group: pd.DataFrame) -> pd.DataFrame:
        kept = pd.DataFrame({"item_id": np.zeros(0, np.int64), "other_id": np.zeros(0, np.int64), "d": np.zeros(0)})
        for p, q, r in pairs(key, group):
            i, j, d = np.concatenate((kept.item_id, p, q)), np.concatenate((kept.other_id, q, p)), np.concatenate((kept.d, 1 - r, 1 - r))
            order = np.lexsort((j, np.round(d, 9), i))
            i, j, d = i[order], j[order], d[order]
            first = np.arange(len(i)) - np.searchsorted(i, i) < k
            kept = pd.DataFrame({"item_id": i[first], "other_id": j[first], "d": d[first]})
        return kept

    if k is None:
        return dealt.groupBy("a", "b").applyInPandas(all_pairs, "p long, q long, r double")
    w = Window.partitionBy("item_id").orderBy(F.round("d", 9), "other_id")
    return dealt.groupBy("a", "b").applyInPandas(best, "item_id long, other_id long, d double").withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k).select("item_id", "rank", "other_id", "d")


def shared_tokens(group: pd.DataFrame, key: tuple, rows: int = 256, columns: int = 4096):
    """(p, q, r) of the pairs of two tiles, or of one with itself, that share a token; `rows` of the first tile at a time."""
    a, b = key
    x, y = group[group.tile == a], group[group.tile == b]
    if not len(x) or not len(y):
        return
    code, _ = pd.factorize(np.concatenate([*x.tokens, *y.tokens]))
    split = int(x.tokens.map(len).sum())
    sides = []
    for own, codes in ((x, code[:split]), (y, code[split:])):
        sides.append((own.item_id.to_numpy(), np.repeat(np.arange(len(own)), own.tokens.map(len)), codes, np.concatenate(own.u.to_numpy())))
    positive = all((s[3] > 0).all() for s in sides)
    (p, ri, ci, ui), (q, rj, cj, uj) = sides

    def dense(r, c, u, lo, n, at):
        m = np.zeros((n, columns))
        m[r, c - lo] = u if at else 1.0
        return m

    total = int(code.max()) + 1
    for start in range(0, len(p), rows):
        n = min(rows, len(p) - start)
        r, hits = np.zeros((n, len(q))), np.zeros((n, len(q)))
        for lo in range(0, total, columns):
            i = (ri >= start) & (ri < start + n) & (ci >= lo) & (ci < lo + columns)
            j = (cj >= lo) & (cj < lo + columns)
            r += dense(ri[i] - start, ci[i], ui[i], lo, n, True) @ dense(rj[j], cj[j], uj[j], lo, len(q), True).T
            if not positive:
                hits += dense(ri[i] - start, ci[i], ui[i], lo, n, False) @ dense(rj[j], cj[j], uj[j], lo, len(q), False).T
        found = (r if positive else hits) > 0
        if a == b:
            found &= p[start : start + n, None] < q[None]
        u, v = np.nonzero(found)
        yield p[start + u], q[v], r[u, v]


def gram(features: DataFrame) -> DataFrame:
    """(a, b, s): sums of products of two tokens' weights over items, a <= b."""
    x, y = features.alias("x"), features.alias("y")
    return x.join(y, (F.col("x.item_id") == F.col("y.item_id")) & (F.col("x.token") <= F.col("y.token"))).groupBy(F.col("x.token").alias("a"), F.col("y.token").alias("b")).agg(F.sum(F.col("x.weight") * F.col("y.weight")).alias("s"))
