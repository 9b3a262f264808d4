"""SimHash near-duplicates, found with tables of Hamming distances to reference fingerprints (pivots).

1. Fingerprints come from one narrow pass; equal ones collapse before anything is compared.
2. Candidates share a key: of six bit blocks at least three are equal in a pair that differs in three bits at most, so
   each fingerprint goes to the 20 groups named by the values of three blocks (about 32 bits). In terms of pivots: a
   block's value is the vector of distances to the pivots that differ from zero in one bit of the block.
3. Inside a group the table of distances to the pivots does the work: |d(x, p) - d(y, p)| <= d(x, y), so a pair
   whose coordinates differ by more than the threshold in any pivot is no link. The group is sorted by its first coordinate, only rows
   within the threshold of it are looked at, the largest coordinate difference discards most of these, and what survives
   is verified bit by bit. A group yields a spanning forest of its links, never all its pairs.
4. Groups with many fingerprints are first cut into overlapping cells by the distances to three pivots, so they need no single task.
5. Components of the forests are found with star contractions on DataFrames.

Three bits of 64 find copies that share nearly all shingles. Copies by share of shingles (similar_documents(); the pipeline: five words, 0.8)
differ in ten bits on average, which no block key of a 64-bit fingerprint can find. There, candidates share a key of three shingle minima
(BANDS keys a text), the pivot tables and the Hamming distance discard, with the wide radius SIMILAR_BITS, and what survives is verified on
the least shingle of each of 256 slots: all shingles of a short text, a sample with a standard error of 0.025 for a long one.

Defined results: null and empty texts have fingerprint zero, linked like any other; rows with one id are one document; a null id gets a
fingerprint, and the component of its fingerprint's group (null if no other id is in it).
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import LOWER_TABLE, materialize, slices, text_bytes
from .components import components

BLOCKS = (11, 11, 11, 11, 10, 10)
THRESHOLD = 3
#: Reference fingerprints: fixed pseudo-random 64-bit values.
PIVOTS = np.random.default_rng(64064).integers(0, 1 << 63, 24, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
BAND, CELL_PIVOTS, GROUP_MOST = 8, 3, 2048


#: For copies by share of shingles: keys a text of three minima each, and how many bits a pair may differ in (ten are usual at 0.8, half of 64 by chance).
BANDS, SIMILAR_BITS = 10, 24
SLOTS = 256


def shingles(text: bytes | None, width: int = 3) -> np.ndarray:
    """Hashes of all shingles, repeats included; fewer words than `width` are one shingle."""
    import xxhash

    words = text.translate(LOWER_TABLE).split() if text else []
    n = len(words)
    if not n:
        return np.zeros(0, np.uint64)
    joined = b" ".join(words)
    h = xxhash.xxh64_intdigest
    if n <= width:
        values = [h(joined, 42)]
    else:
        ends, at = [], -1
        for w in words:
            at += len(w) + 1
            ends.append(at)
        starts = [0, *[e + 1 for e in ends]]
        values = [h(joined[s:e], 42) for s, e in zip(starts, ends[width - 1 :], strict=False)]
    return np.array(values, np.uint64)


def fingerprint(text: bytes | None, width: int = 3) -> int:
    return majority(shingles(text, width))


def majority(values: np.ndarray) -> int:
    """Bits set in over half of the values; zero without values."""
    counts = np.zeros(64, np.int64)
    for at in range(0, len(values), 8192):
        part = values[at : at + 8192].astype("<u8").view(np.uint8).reshape(-1, 8)
        counts += np.unpackbits(part, axis=1, bitorder="little").sum(0, dtype=np.int64)
    return int(np.packbits(counts * 2 > len(values), bitorder="little").view("<u8")[0])


def fingerprints(docs: DataFrame, *, width: int = 3) -> DataFrame:
    """doc_id and the fingerprint as a signed 64-bit integer."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in slices(whole):
                values = np.array([fingerprint(t, width) for t in batch.column("text").to_pylist()], np.uint64)
                yield pa.RecordBatch.from_pydict({"doc_id": batch.column("doc_id"), "fp": pa.array(values.view(np.int64))})

    schema = T.StructType([T.StructField("doc_id", docs.schema["doc_id"].dataType), T.StructField("fp", T.LongType())])
    return docs.select("doc_id", text_bytes().alias("text")).mapInArrow(run, schema)


def group_keys(fp: np.ndarray) -> np.ndarray:
    """(rows, 20): values of three blocks, with the number of the combination on top."""
    values, low = [], 0
    for bits in BLOCKS:
        values.append((fp >> np.uint64(low)) & np.uint64((1 << bits) - 1))
        low += bits
    keys = [(np.uint64(k) << np.uint64(40)) | (values[a] << np.uint64(22)) | (values[b] << np.uint64(11)) | values[c] for k, (a, b, c) in enumerate(combinations(range(6), 3))]
    return np.stack(keys, 1)


def _keyed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        fp = batch.column("fp").to_numpy(zero_copy_only=False).view(np.uint64)
        keys = group_keys(fp).astype(np.int64)
        yield pa.RecordBatch.from_pydict({"key": pa.array(keys.ravel()), "fp": pa.array(np.repeat(fp.view(np.int64), keys.shape[1]))})


def forest(fp: np.ndarray, threshold: int = THRESHOLD, verify=None) -> list[tuple[int, int]]:
    """Index pairs that span the components of the links among some fingerprints; verify(i, others) tells which survivors are links."""
    n = len(fp)
    tables = np.bitwise_count(fp[:, None] ^ PIVOTS[None, :]).astype(np.int16)
    order = np.argsort(tables[:, 0], kind="stable")
    fp, tables = fp[order], tables[order]
    first = tables[:, 0]
    low = np.searchsorted(first, first - threshold, "left")
    high = np.searchsorted(first, first + threshold, "right")
    left = np.ones(n, bool)
    out: list[tuple[int, int]] = []
    for root in range(n):
        if not left[root]:
            continue
        left[root] = False
        todo = [root]
        while todo:
            i = todo.pop()
            near = np.flatnonzero(left[low[i] : high[i]]) + low[i]
            if not near.size:
                continue
            for p in (1, 2, 3):  # a few coordinates at a time: most rows go at once
                near = near[np.abs(tables[near, p] - tables[i, p]) <= threshold]
            near = near[np.abs(tables[near, 4:] - tables[i, 4:]).max(1) <= threshold] if near.size else near
            near = near[np.bitwise_count(fp[near] ^ fp[i]) <= threshold]
            if verify is not None and near.size:
                near = near[verify(order[i], order[near])]
            left[near] = False
            todo += near.tolist()
            out += [(int(order[i]), int(order[j])) for j in near]
    return out


def _linked(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows come sorted by group; one group at a time is held."""

    def links(fp: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        pairs = np.array(forest(fp.view(np.uint64)), np.int64).reshape(-1, 2)
        return fp[pairs[:, 0]], fp[pairs[:, 1]]

    held_key, held = None, []
    for batch in batches:
        key = batch.column("key").to_numpy(zero_copy_only=False)
        band = batch.column("band").to_numpy(zero_copy_only=False)
        fp = batch.column("fp").to_numpy(zero_copy_only=False)
        if not len(key):
            continue
        cuts = np.flatnonzero((np.diff(key) != 0) | (np.diff(band) != 0)) + 1
        starts, ends = [0, *cuts.tolist()], [*cuts.tolist(), len(key)]
        a, b = [], []
        for s, e in zip(starts, ends, strict=True):
            now = (int(key[s]), int(band[s]))
            if now != held_key:
                if held and sum(map(len, held)) > 1:
                    x, y = links(np.concatenate(held))
                    a.append(x)
                    b.append(y)
                held_key, held = now, []
            held.append(fp[s:e])
        if a:
            yield pa.RecordBatch.from_pydict({"a": pa.array(np.concatenate(a)), "b": pa.array(np.concatenate(b))})
    if held and sum(map(len, held)) > 1:
        x, y = links(np.concatenate(held))
        yield pa.RecordBatch.from_pydict({"a": pa.array(x), "b": pa.array(y)})


def pivot_bands(pivot: int) -> F.Column:
    """The band of a fingerprint's distance to a pivot, and the next one if the threshold reaches into it."""
    d = F.bit_count(F.col("fp").bitwiseXOR(F.lit(int(PIVOTS[pivot : pivot + 1].view(np.int64)[0]))))
    band, upper = F.floor(d / BAND).cast("int"), F.floor((d + THRESHOLD) / BAND).cast("int")
    return F.when(band == upper, F.array(band)).otherwise(F.array(band, upper))


def fingerprint_links(distinct: DataFrame, group_most: int = GROUP_MOST) -> DataFrame:
    """Spanning links (a, b) between distinct fingerprints (fp).

    Groups of over group_most fingerprints are cut into cells of BAND distances to each of CELL_PIVOTS pivots. Of a pair of links, the farther one's
    band of a pivot is a band of the nearer one too, for every pivot by itself, so each pair of a group meets in at least one cell.
    """
    keyed = distinct.mapInArrow(_keyed, "key long, fp long")
    large = keyed.groupBy("key").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > group_most).select("key", F.lit(True).alias("large"))
    marked = keyed.join(large, "key", "left")
    small = marked.where("large is null").select("key", "fp", F.lit(0).alias("band"))
    cells = marked.where("large").select("key", "fp", F.lit(1).alias("band"))
    for pivot in range(CELL_PIVOTS):
        cells = cells.withColumn("next", F.explode(pivot_bands(pivot))).select("key", "fp", (F.col("band") * 16 + F.col("next")).alias("band"))
    return small.unionByName(cells).repartition("key", "band").sortWithinPartitions("key", "band").mapInArrow(_linked, "a long, b long")


def near_duplicates(docs: DataFrame, *, width: int = 3) -> DataFrame:
    """doc_id, fp, component_id (least doc_id reachable over links of at most THRESHOLD bits)."""
    marked = materialize(fingerprints(docs, width=width))
    distinct = marked.groupBy("fp").agg(F.min("doc_id").alias("first"))
    found = components(fingerprint_links(distinct.select("fp")).distinct())
    classes = distinct.join(found.withColumnRenamed("node", "fp"), "fp", "left").select("fp", "first", F.coalesce("component", "fp").alias("component"))
    least = classes.groupBy("component").agg(F.min("first").alias("component_id"))
    named = classes.join(least, "component").select("fp", "component_id")
    return marked.join(named, "fp").select("doc_id", "fp", "component_id")


def minima(values: np.ndarray) -> tuple[np.ndarray, bytes]:
    """Keys of BANDS bands of three minima, and a byte of the least shingle of each slot (zero: the slot is empty), from sorted distinct hashes."""
    slot = lambda bits: np.searchsorted(values, np.arange(1 << bits, dtype=np.uint64) << np.uint64(64 - bits))
    fine = slot(8)
    full = np.diff(np.append(fine, len(values))) > 0
    digest = np.zeros(SLOTS, np.uint8)
    digest[full] = 1 + ((values[fine[full]] * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(40)) % np.uint64(255)
    coarse = slot(5)
    # an empty slot takes the least shingle of the next one that has some
    least = values[np.where(coarse < len(values), coarse, 0)][: 3 * BANDS].reshape(BANDS, 3)
    mixed = (least * np.array([0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9], np.uint64)).sum(1, dtype=np.uint64)
    mixed = (mixed ^ (mixed >> np.uint64(29))) * np.uint64(0xD6E8FEB86659FD93)
    return mixed + np.arange(BANDS, dtype=np.uint64), digest.tobytes()


def sketches(docs: DataFrame, *, width: int = 5) -> DataFrame:
    """doc_id, node (hash of the set of shingles), fp, n (distinct shingles), keys, digest: one narrow pass. No words: node 0 without keys."""
    schema = T.StructType([T.StructField("doc_id", docs.schema["doc_id"].dataType), T.StructField("node", T.LongType()), T.StructField("fp", T.LongType()), T.StructField("n", T.LongType()), T.StructField("keys", T.ArrayType(T.LongType())), T.StructField("digest", T.BinaryType())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import xxhash

        for whole in batches:
            for batch in slices(whole):
                rows = []
                for t in batch.column("text").to_pylist():
                    values = shingles(t, width)
                    fp, own = majority(values), np.unique(values)
                    keys, digest = minima(own) if len(own) else (np.zeros(0, np.uint64), b"")
                    node = np.uint64(xxhash.xxh3_64_intdigest(own.tobytes()) if len(own) else 0)
                    rows.append((int(node.view(np.int64)), int(np.uint64(fp).view(np.int64)), len(own), keys.view(np.int64), digest))
                columns = list(zip(*rows, strict=True)) or [()] * 5
                kinds = (pa.int64(), pa.int64(), pa.int64(), pa.list_(pa.int64()), pa.binary())
                yield pa.RecordBatch.from_arrays([batch.column("doc_id"), *[pa.array(c, k) for c, k in zip(columns, kinds, strict=True)]], names=schema.names)

    return docs.select("doc_id", text_bytes().alias("text")).mapInArrow(run, schema)


def alike(n: np.ndarray, digests: np.ndarray, i: int, others: np.ndarray, similarity: float) -> np.ndarray:
    """Which of the others share `similarity` of their shingles with i: sizes allow it exactly, the slots' minima estimate it."""
    a, b = digests[i], digests[others]
    equal = ((a == b) & (a > 0)).sum(1)
    either = ((a > 0) | (b > 0)).sum(1)
    chance = 1 / 255  # bytes that agree by chance
    share = (equal / np.maximum(either, 1) - chance) / (1 - chance)
    return (share >= similarity) & (np.minimum(n[i], n[others]) >= similarity * np.maximum(n[i], n[others]))


def similar_links(nodes: DataFrame, *, similarity: float = 0.8) -> DataFrame:
    """Spanning links (a, b) of each key's group of nodes (node, fp, n, keys, digest). Only the sketches of keys that two nodes share move."""
    keyed = nodes.select("node", F.explode("keys").alias("key"))
    shared = keyed.groupBy("key").agg(F.min("node").alias("low"), F.max("node").alias("high")).where("low <> high").select("key")
    rows = keyed.join(shared, "key").join(nodes.select("node", "fp", "n", "digest"), "node").select("key", "node", "fp", "n", "digest")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, held = None, []
        for batch in batches:
            key = batch.column("key").to_numpy(zero_copy_only=False)
            edges = [0, *(np.flatnonzero(np.diff(key)) + 1).tolist(), len(key)]
            for s, e in zip(edges, edges[1:], strict=False):
                if s < e:
                    if key[s] != now:
                        yield from done(held)
                        now, held = key[s], []
                    held.append(batch.slice(s, e - s))
        yield from done(held)

    def done(held: list[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        if sum(x.num_rows for x in held) < 2:
            return
        table = pa.Table.from_batches(held)
        node, fp, n = (table.column(c).to_numpy() for c in ("node", "fp", "n"))
        digests = np.frombuffer(b"".join(table.column("digest").to_pylist()), np.uint8).reshape(-1, SLOTS)
        pairs = np.array(forest(fp.view(np.uint64), SIMILAR_BITS, lambda i, others: alike(n, digests, i, others, similarity)), np.int64).reshape(-1, 2)
        yield pa.RecordBatch.from_pydict({"a": pa.array(node[pairs[:, 0]]), "b": pa.array(node[pairs[:, 1]])})

    return rows.repartition("key").sortWithinPartitions("key").mapInArrow(run, "a long, b long")


def similar_documents(docs: DataFrame, *, width: int = 5, similarity: float = 0.8) -> DataFrame:
    """doc_id, fp, component_id (least doc_id reachable over links of texts that share `similarity` of their distinct shingles).

    Equal sets of shingles are one node; texts without words are alike.
    """
    marked = materialize(sketches(docs, width=width))
    nodes = materialize(marked.groupBy("node").agg(F.min("doc_id").alias("first"), *[F.min(c).alias(c) for c in ("fp", "n", "keys", "digest")]))
    found = components(similar_links(nodes, similarity=similarity).distinct())
    classes = nodes.select("node", "first").join(found, "node", "left").select("node", "first", F.coalesce("component", "node").alias("component"))
    least = classes.groupBy("component").agg(F.min("first").alias("component_id"))
    named = classes.join(least, "component").select("node", "component_id")
    return marked.select("doc_id", "node", "fp").join(named, "node").select("doc_id", "fp", "component_id")


def keep_first(docs: DataFrame, *, width: int = 5, similarity: float | None = 0.8) -> DataFrame:
    """Documents of which each near-duplicate group keeps the one with the least doc_id (all its rows, if the id repeats); null ids stay.

    Groups by share of shingles, or, with similarity None, by fingerprints that differ in THRESHOLD bits at most.
    """
    found = near_duplicates(docs, width=width) if similarity is None else similar_documents(docs, width=width, similarity=similarity)
    kept = found.where("doc_id = component_id").select("doc_id").distinct()
    return docs.join(kept, "doc_id", "left_semi").unionByName(docs.where("doc_id is null"))
