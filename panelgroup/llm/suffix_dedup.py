"""Removal of byte strings that an earlier document has already, by a sparse, range-partitioned suffix array.

A position is removed if a string of LENGTH bytes that covers it also starts in a document with a smaller id. Sorting all suffixes would move
fifty times the text. Instead, suffixes start at anchors that content alone decides: of the GRAM-byte grams in every LENGTH-byte
window, the one with the least hash. Equal windows have equal anchors at the same place, so nothing is missed, and one anchor
stands for the run of windows around it (a sixteenth of all positions).

1. Anchors. Blocks of anchor hashes, 8 bytes each, go to shards, which find those that two documents share. Only these matter further.
2. Suffixes. Every bucket of documents sends the suffix material of its shared anchors - the bytes around them - once per
   distinct content with its least document, to the range of its leading bytes; the splitters between ranges are sampled from anchors.
3. Local sort. A range, one task, is sorted by multikey quicksort, eight bytes a level and only where keys still tie; runs of equal suffixes
   and of equal windows stand together and get the least document that has them. Equal leading grams fall between the same two splitters;
   the last suffix of a range is compared with the first of the next one, so a run that crosses a boundary would be found.
4. Removal. Ranges answer the buckets that asked; each bucket walks its texts again and cuts what a smaller document has.

Content that very many documents share is collapsed per bucket before it moves, both ways, so no range gets a row per document of a hot
passage. Exact for every pair: hashes only choose anchors and candidates; windows are compared byte by byte (answers are addressed by a 128-bit
digest of the content). Intermediate tables go to the shared folder.

Defined results: null and empty texts, and those under LENGTH bytes, lose nothing; rows with one id don't remove from each other; a null id
counts as larger than all others; bytes are removed without regard to characters.
"""

from __future__ import annotations

import hashlib
from bisect import bisect_right
from collections.abc import Iterator
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import input_bytes, materialize, packed, release, slices, text_bytes, unpacked

LENGTH, GRAM = 50, 20
SPAN = LENGTH - GRAM + 1
PIECE = 8 << 20
SHARD_BYTES = 16 << 20
NO_ID = (1 << 63) - 1
#: Bucket numbers of parcels that are for no bucket: sampled leading grams, least and largest gram of a range.
SAMPLE, EDGE = -1, -2
_BYTE = np.random.default_rng(5077).integers(0, 1 << 63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_BASE = 0x9E3779B97F4A7C15
_POSITION = np.uint64((1 << 28) - 1)
PARCEL = T.StructType([T.StructField("bucket", T.IntegerType()), T.StructField("kind", T.IntegerType()), T.StructField("payload", T.BinaryType())])


class Runs(NamedTuple):
    """Windows that share an anchor: row of the text, first window, last window, anchor (all in bytes of the buffer), hash of the anchor's gram."""

    row: np.ndarray
    first: np.ndarray
    last: np.ndarray
    anchor: np.ndarray
    hash: np.ndarray
    buffer: bytes
    offset: np.ndarray  # of each row's text in the buffer


def gram_hashes(data: np.ndarray) -> np.ndarray:
    """64-bit hash of the GRAM bytes from each position."""
    h, width, power = _BYTE[data], 1, _BASE
    steps = {1: h}
    while width * 2 <= GRAM:
        h = h[:-width] * np.uint64(power) + h[width:]
        width, power = width * 2, power * power & (1 << 64) - 1
        steps[width] = h
    total, done = None, 0
    for width in sorted(steps, reverse=True):
        if done + width <= GRAM and (GRAM - done) & width:
            part = steps[width][done:]
            total = part if total is None else total[: len(part)] * np.uint64(pow(_BASE, width, 1 << 64)) + part[: len(total)]
            done += width
    n = len(data) - GRAM + 1
    total = total[:n]
    total = (total ^ (total >> np.uint64(32))) * np.uint64(0xD6E8FEB86659FD93)
    return total ^ (total >> np.uint64(29))


def runs_of(texts: list[bytes]) -> Runs:
    sizes = np.array([len(t) for t in texts], np.int64)
    buffer = b"".join(texts)
    offset = np.concatenate(([0], np.cumsum(sizes)[:-1])) if len(texts) else np.zeros(0, np.int64)
    found = []
    whole = np.frombuffer(buffer, np.uint8)
    for at in range(0, max(1, len(buffer) - LENGTH + 1), PIECE):
        data = whole[at : at + PIECE + LENGTH - 1]
        if len(data) < LENGTH:
            break
        h = gram_hashes(data)
        key = (h & ~_POSITION) | np.arange(len(h), dtype=np.uint64)
        width = 1
        while width * 2 <= SPAN:
            key = np.minimum(key[:-width], key[width:])
            width *= 2
        rest = SPAN - width
        key = np.minimum(key[: len(key) - rest], key[rest:])
        anchor = (key & _POSITION).astype(np.int64)
        n = len(data) - LENGTH + 1
        starts = np.arange(n)
        row = np.searchsorted(offset, starts + at, "right") - 1
        inside = starts + at + LENGTH <= offset[row] + sizes[row]
        starts, row, anchor = starts[inside], row[inside], anchor[:n][inside]
        if not len(starts):
            continue
        turn = np.flatnonzero(np.concatenate(([True], (anchor[1:] != anchor[:-1]) | (starts[1:] != starts[:-1] + 1))))
        end = np.append(turn[1:], len(starts)) - 1
        found.append((row[turn], starts[turn] + at, starts[end] + at, anchor[turn] + at, h[anchor[turn]]))
    parts = [np.concatenate(x) for x in zip(*found, strict=True)] if found else [np.zeros(0, np.int64)] * 4 + [np.zeros(0, np.uint64)]
    return Runs(*parts, buffer, offset)


def _parcel(bucket: int, kind: int, payload: bytes) -> pa.RecordBatch:
    return pa.RecordBatch.from_pydict({"bucket": pa.array([bucket], pa.int32()), "kind": pa.array([kind], pa.int32()), "payload": pa.array([payload], pa.binary())})


def _cut(key: np.ndarray) -> Iterator[tuple[int, np.ndarray]]:
    """(value, indices) of each value of key."""
    by = np.argsort(key, kind="stable")
    ordered = key[by]
    starts = np.flatnonzero(np.concatenate(([True], ordered[1:] != ordered[:-1]))) if len(by) else []
    for s, e in zip(starts, [*starts[1:], len(by)], strict=True):
        yield int(ordered[s]), by[s:e]


def anchor_blocks(docs: DataFrame, shards: int, sample_mask: int) -> DataFrame:
    """Parcels by shard: anchor hashes with the buckets of their documents (kind 0); and sampled leading grams (bucket -1)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, total, grams = [], 0, []
        for whole in batches:
            for batch in slices(whole, most_bytes=1 << 20):
                found = runs_of([t or b"" for t in batch.column("text").to_pylist()])
                bucket = batch.column("bucket").to_numpy(zero_copy_only=False).astype(np.int64)
                order = np.lexsort((found.hash, found.row))
                row, h = found.row[order], found.hash[order]
                new = np.ones(len(h), bool)
                new[1:] = (row[1:] != row[:-1]) | (h[1:] != h[:-1])
                held.append((h[new], bucket[row[new]]))
                total += int(new.sum())
                for i in np.flatnonzero((found.hash & np.uint64(sample_mask)) == 0).tolist():
                    grams.append(found.buffer[found.anchor[i] : found.anchor[i] + GRAM])
                if total > 1_500_000:
                    yield from flush(held)
                    held, total = [], 0
        if held:
            yield from flush(held)
        if grams:
            yield _parcel(SAMPLE, 0, b"".join(grams))

    def flush(held: list) -> Iterator[pa.RecordBatch]:
        h, bucket = (np.concatenate(x) for x in zip(*held, strict=True))
        order = np.argsort(bucket, kind="stable")
        h, bucket = h[order], bucket[order]
        for s, at in _cut(((h >> np.uint64(8)) % np.uint64(shards)).astype(np.int64)):
            own, n = np.unique(bucket[at], return_counts=True)
            yield _parcel(s, 0, packed(h[at], own.astype(np.uint32), n.astype(np.uint32)))

    return docs.select("bucket", "text").mapInArrow(run, PARCEL)


def _shared(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Per shard: the hashes that occur twice or more, as parcels to the buckets where they occur."""

    def done(parts: list) -> Iterator[pa.RecordBatch]:
        h, bucket = (np.concatenate(x) for x in zip(*parts, strict=True))
        order = np.lexsort((bucket, h))
        h, bucket = h[order], bucket[order]
        twice = np.zeros(len(h), bool)
        equal = h[1:] == h[:-1]
        twice[1:] |= equal
        twice[:-1] |= equal
        again = np.zeros(len(h), bool)
        again[1:] = equal & (bucket[1:] == bucket[:-1])
        keep = twice & ~again
        h, bucket = h[keep], bucket[keep]
        for b, at in _cut(bucket):
            yield _parcel(b, 0, h[at].tobytes())

    now, held = None, []
    for batch in batches:
        for s, raw in zip(batch.column("bucket").to_pylist(), batch.column("payload").to_pylist(), strict=True):
            if s != now and held:
                yield from done(held)
                held = []
            now = s
            h, own, n = unpacked(raw, np.uint64, np.uint32, np.uint32)
            held.append((h, np.repeat(own, n).astype(np.int64)))
    if held:
        yield from done(held)


def _among(values: np.ndarray, table: np.ndarray) -> np.ndarray:
    if not len(table):
        return np.zeros(len(values), bool)
    return table[np.minimum(np.searchsorted(table, values), len(table) - 1)] == values


def suffix_parcels(together: DataFrame, splitters) -> DataFrame:
    """Per bucket: distinct content around shared anchors, with the least and largest document, to the range of its leading gram."""
    schema = T.StructType([T.StructField("range", T.IntegerType()), T.StructField("bucket", T.IntegerType()), T.StructField("content", T.BinaryType()), T.StructField("lead", T.IntegerType()), T.StructField("least", T.LongType()), T.StructField("most", T.LongType())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bounds = splitters.value
        for bucket, wanted, parts in _by_bucket(batches, lambda raws: np.sort(np.concatenate([np.frombuffer(r, np.uint64) for r in raws]))):
            least: dict[tuple[bytes, int], list[int]] = {}
            for batch in parts:
                texts = [t or b"" for t in batch.column("payload").to_pylist()]
                ids = batch.column("doc_id").fill_null(NO_ID).to_pylist()
                found = runs_of(texts)
                for i in np.flatnonzero(_among(found.hash, wanted)).tolist():
                    p, d = int(found.first[i]), ids[found.row[i]]
                    key = (found.buffer[p : int(found.last[i]) + LENGTH], int(found.anchor[i]) - p)
                    old = least.get(key)
                    if old is None:
                        least[key] = [d, d]
                    elif d < old[0]:
                        old[0] = d
                    elif d > old[1]:
                        old[1] = d
                if len(least) > 150_000:
                    yield made(bucket, least, bounds)
                    least = {}
            if least:
                yield made(bucket, least, bounds)

    def made(bucket: int, least: dict, bounds: list[bytes]) -> pa.RecordBatch:
        keys = list(least)
        spot = [bisect_right(bounds, c[lead : lead + GRAM]) for c, lead in keys]
        return pa.RecordBatch.from_arrays([pa.array(spot, pa.int32()), pa.array([bucket] * len(keys), pa.int32()), pa.array([c for c, _ in keys], pa.binary()), pa.array([x for _, x in keys], pa.int32()), pa.array([v[0] for v in least.values()], pa.int64()), pa.array([v[1] for v in least.values()], pa.int64())], names=schema.names)

    return together.mapInArrow(run, schema)


def _by_bucket(batches: Iterator[pa.RecordBatch], ready) -> Iterator[tuple]:
    """(bucket, what ready() makes of its kind-0 payloads, batches of its texts) from rows sorted by bucket and kind."""
    now, raws, table = None, [], None
    for whole in batches:
        key = whole.column("bucket").to_numpy(zero_copy_only=False).astype(np.int64) * 2 + whole.column("kind").to_numpy(zero_copy_only=False)
        turns = [0, *(np.flatnonzero(np.diff(key)) + 1).tolist(), len(key)]
        for s, e in zip(turns, turns[1:], strict=False):
            if s == e:
                continue
            bucket, kind = divmod(int(key[s]), 2)
            if bucket != now:
                now, raws, table = bucket, [], None
            part = whole.slice(s, e - s)
            if kind == 0:
                raws += part.column("payload").to_pylist()
                continue
            if table is None and raws:
                table = (ready(raws),)
                raws = []
            yield bucket, table[0] if table else ready([b""]), slices(part, "payload", 1 << 20)


def multikey_order(words: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """The order of some keys, given symbol by symbol (eight bytes each), and flags of those that differ from the one before.

    Multikey quicksort: a level sorts by its symbol within each run of keys that tie so far; keys that stand alone are looked at no more.
    """
    n = len(words[0])
    order, new = np.arange(n), np.zeros(n, bool)
    new[:1] = True
    at = order.copy()  # places in runs of two keys or more
    for word in words:
        run = np.cumsum(new)[at]
        own = order[at]
        own = own[np.lexsort((word[own], run))]
        order[at] = own
        new[at[1:]] |= (word[own[1:]] != word[own[:-1]]) & (run[1:] == run[:-1])
        alone = new & np.append(new[1:], True)
        at = np.flatnonzero(~alone)
        if not len(at):
            break
    return order, new


def _ranged(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Per range: the least document of each window; answers to the buckets. Rows come sorted by range."""

    def big_endian(data: np.ndarray, at: np.ndarray, keep: int = 8) -> np.ndarray:
        word = np.zeros(len(at), np.uint64)
        for i in range(keep):
            word = word << np.uint64(8) | data[at + i].astype(np.uint64)
        return word

    def words(data: np.ndarray, at: np.ndarray, length: int) -> list[np.ndarray]:
        return [big_endian(data, at + i, min(8, length - i)) for i in range(0, length, 8)]

    def done(spot: int, rows: list) -> Iterator[pa.RecordBatch]:
        table = pa.Table.from_batches(rows)
        rows.clear()
        asked, bucket, most = (table.column(c).to_pylist() if c == "content" else table.column(c).to_numpy() for c in ("content", "bucket", "most"))
        leads, least = table.column("lead").to_numpy(), table.column("least").to_numpy()
        del table
        # equal content is one suffix, with the least document of all buckets
        number: dict[tuple[bytes, int], int] = {}
        of = np.array([number.setdefault(k, len(number)) for k in zip(asked, leads.tolist(), strict=True)], np.int64)
        content, lead = [c for c, _ in number], np.array([x for _, x in number], np.int64)
        del asked, number
        first = np.full(len(content), NO_ID)
        np.minimum.at(first, of, least)
        sizes = np.array([len(c) for c in content], np.int64)
        offset = np.concatenate(([0], np.cumsum(sizes)[:-1]))
        data = np.frombuffer(b"".join(content) + bytes(8), np.uint8)
        order, new = multikey_order(words(data, offset + lead, GRAM))
        group = np.empty(len(order), np.int64)
        group[order] = np.cumsum(new)
        starts = np.flatnonzero(new)
        edge = [data[p : p + GRAM].tobytes() for p in (offset + lead)[order[[0, -1]]]]
        yield _parcel(EDGE, int(spot), b"".join(edge))
        ends = np.append(starts[1:], len(order))
        # windows matter only where a gram has different surroundings
        varied = np.flatnonzero(ends - starts > 1)
        mixed: dict[int, np.ndarray] = {}
        low = first.copy()
        held, total = [], 0
        for g in varied.tolist():
            held.append(order[starts[g] : ends[g]])
            total += int((sizes[held[-1]] - LENGTH + 1).sum())
            if total > 200_000 or g == varied[-1]:
                some = np.concatenate(held)
                n = (sizes - LENGTH + 1)[some]
                begin = np.concatenate(([0], np.cumsum(n)[:-1]))
                value = window_minima(data, offset[some], lead[some], group[some], n, first[some])
                least_of, most_of = np.minimum.reduceat(value, begin), np.maximum.reduceat(value, begin)
                low[some] = least_of
                for k in np.flatnonzero(least_of < most_of).tolist():
                    mixed[int(some[k])] = value[begin[k] : begin[k] + n[k]].copy()
                held, total = [], 0
        hashes = gram_hashes_at(data, offset + lead)
        digests: dict[int, bytes] = {}
        wanted = np.flatnonzero(low[of] < most)  # else no document of the bucket has a smaller one
        for b, at in _cut(bucket[wanted]):
            own = of[wanted[at]].tolist()
            for i in own:
                if i not in digests:
                    digests[i] = digest(content[i], int(lead[i]))
            mins = [mixed.get(i, low[i : i + 1]) for i in own]
            yield _parcel(b, 0, packed(np.frombuffer(b"".join(digests[i] for i in own), np.uint8), hashes[own], np.array([len(m) for m in mins], np.uint8), np.concatenate(mins)))

    def window_minima(data: np.ndarray, offset: np.ndarray, lead: np.ndarray, group: np.ndarray, n: np.ndarray, first: np.ndarray) -> np.ndarray:
        """Least document of each window of each suffix."""
        each = np.repeat(np.arange(len(n)), n)
        j = np.arange(len(each)) - (np.cumsum(n) - n)[each]
        shift = (group[each] * 64 + lead[each] - j).astype(np.uint64)
        by, new = multikey_order([shift, *words(data, offset[each] + j, LENGTH)])
        cut = np.flatnonzero(new)
        value = np.empty(len(each), np.int64)
        value[by] = np.repeat(np.minimum.reduceat(first[each][by], cut), np.diff(np.append(cut, len(by))))
        return value

    def gram_hashes_at(data: np.ndarray, at: np.ndarray) -> np.ndarray:
        out = np.empty(len(at), np.uint64)
        for s in range(0, len(at), 50_000):
            part = data[at[s : s + 50_000][:, None] + np.arange(GRAM)]
            out[s : s + 50_000] = gram_hashes(part.ravel())[::GRAM]
        return out

    now, held = None, []
    for batch in batches:
        key = batch.column("range").to_numpy(zero_copy_only=False)
        turns = [0, *(np.flatnonzero(np.diff(key)) + 1).tolist(), len(key)]
        for s, e in zip(turns, turns[1:], strict=False):
            if s == e:
                continue
            if key[s] != now and held:
                yield from done(now, held)
                held = []
            now = key[s]
            held.append(batch.slice(s, e - s))
    if held:
        yield from done(now, held)


def digest(content: bytes, lead: int) -> bytes:
    return hashlib.blake2b(content + bytes([lead]), digest_size=16).digest()


def _answers(raws: list[bytes]) -> tuple[np.ndarray, dict[bytes, np.ndarray]]:
    hashes, table = [], {}
    for raw in raws:
        if not raw:
            continue
        names, h, n, mins = unpacked(raw, np.uint8, np.uint64, np.uint8, np.int64)
        hashes.append(h)
        names, at = names.tobytes(), 0
        for i, size in enumerate(n.tolist()):
            key, own = names[16 * i : 16 * i + 16], mins[at : at + size]
            old = table.get(key)  # one content may have been asked for by several batches of a bucket
            table[key] = own if old is None else np.minimum(old, own)
            at += size
    return np.unique(np.concatenate(hashes)) if hashes else np.zeros(0, np.uint64), table


def removed_spans(texts: list[bytes], ids: list[int], hashes: np.ndarray, table: dict[bytes, np.ndarray]) -> list[list[tuple[int, int]]]:
    found = runs_of(texts)
    turns: dict[int, list[tuple[int, int]]] = {}
    for i in np.flatnonzero(_among(found.hash, hashes)).tolist():
        p, last = int(found.first[i]), int(found.last[i])
        mins = table.get(digest(found.buffer[p : last + LENGTH], int(found.anchor[i]) - p))
        if mins is None:
            continue
        row = int(found.row[i])
        p -= int(found.offset[row])
        last -= int(found.offset[row])
        if len(mins) == 1:
            if mins[0] < ids[row]:
                turns.setdefault(row, []).append((p, last + LENGTH))
        else:
            turns.setdefault(row, []).extend((p + j, p + j + LENGTH) for j in np.flatnonzero(mins < ids[row]).tolist())
    out: list[list[tuple[int, int]]] = [[] for _ in texts]
    for row, spans in turns.items():
        merged = out[row]
        for a, b in sorted(spans):
            if merged and a <= merged[-1][1]:
                merged[-1] = (merged[-1][0], max(b, merged[-1][1]))
            else:
                merged.append((a, b))
    return out


def remove_repeats(docs: DataFrame, *, with_text: bool = False) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256 and, on demand, spans (array<struct<a,b>>) and kept (the bytes that remain)."""
    spark = docs.sparkSession
    _, size = input_bytes(docs)
    parts = max(4, -(-size // SHARD_BYTES))
    own = docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_bytes().alias("text")).withColumn("bucket", F.pmod(F.xxhash64("doc_id", F.when(F.col("doc_id").isNull(), F.crc32("text"))), F.lit(parts)).cast("int"))
    mask = 1
    while size / 16 / mask > 32 * parts:
        mask *= 2
    first = materialize(anchor_blocks(own, parts, mask - 1).repartitionById(parts, F.pmod("bucket", F.lit(parts))).sortWithinPartitions("bucket").mapInArrow(_first_pass, PARCEL))
    sampled = b"".join(bytes(r["payload"]) for r in first.where(F.col("bucket") == SAMPLE).select("payload").collect())  # about 32 grams a shard
    grams = sorted(sampled[i : i + GRAM] for i in range(0, len(sampled), GRAM))  # frequent ones count as often as they were met
    splitters = spark.sparkContext.broadcast(sorted({grams[i * len(grams) // parts] for i in range(1, parts)}) if grams else [])
    release(spark)

    texts = own.select("bucket", F.lit(1).alias("kind"), F.col("text").alias("payload"), "doc_id")
    beside = lambda parcels: parcels.withColumn("doc_id", F.lit(None).cast("long")).unionByName(texts).repartitionById(parts, F.col("bucket")).sortWithinPartitions("bucket", "kind")
    second = materialize(suffix_parcels(beside(first.where("bucket >= 0")), splitters).repartitionById(parts, F.col("range")).mapInArrow(_ranged, PARCEL))
    release(spark)
    compare_boundaries(second.where(F.col("bucket") == EDGE))

    fields = [T.StructField("doc_id", T.LongType()), *[T.StructField(c, T.LongType()) for c in ("n_bytes", "n_removed", "n_spans")], T.StructField("kept_sha256", T.StringType())]
    extra = [T.StructField("spans", T.ArrayType(T.StructType([T.StructField("a", T.LongType()), T.StructField("b", T.LongType())]))), T.StructField("kept", T.BinaryType())]

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for _, (hashes, table), batches_ in _by_bucket(batches, _answers):
            for batch in batches_:
                own = [t or b"" for t in batch.column("payload").to_pylist()]
                spans = removed_spans(own, batch.column("doc_id").fill_null(NO_ID).to_pylist(), hashes, table)
                kept = [t if not s else b"".join(t[a:b] for a, b in zip([0, *[y for _, y in s]], [*[x for x, _ in s], len(t)], strict=True)) for t, s in zip(own, spans, strict=True)]
                out = {"doc_id": batch.column("doc_id"), "n_bytes": pa.array([len(t) for t in own], pa.int64()), "n_removed": pa.array([len(t) - len(k) for t, k in zip(own, kept, strict=True)], pa.int64()), "n_spans": pa.array([len(s) for s in spans], pa.int64()), "kept_sha256": pa.array([hashlib.sha256(k).hexdigest() for k in kept], pa.string())}
                if with_text:
                    out |= {"spans": pa.array([[{"a": a, "b": b} for a, b in s] for s in spans], pa.list_(pa.struct([("a", pa.int64()), ("b", pa.int64())]))), "kept": pa.array(kept, pa.binary())}
                yield pa.RecordBatch.from_pydict(out)

    return beside(second.where("bucket >= 0")).mapInArrow(cut, T.StructType(fields + extra if with_text else fields))


def compare_boundaries(edges: DataFrame) -> None:
    """The largest gram of a range is less than the least one of the next: else a run of equal suffixes would lie in both."""
    low, high = F.substring("payload", GRAM + 1, GRAM).alias("largest"), F.substring("payload", 1, GRAM).alias("least")
    beside = edges.select((F.col("kind") + 1).alias("next"), low).join(edges.select(F.col("kind").alias("next"), high), "next")
    if not beside.where("largest >= least").isEmpty():
        raise AssertionError("a run of equal suffixes crosses a boundary")


def _first_pass(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Sampled grams pass through, anchor blocks are joined."""

    def blocks() -> Iterator[pa.RecordBatch]:
        for batch in batches:
            mask = np.array(batch.column("bucket").to_pylist()) < 0
            for raw in batch.column("payload").filter(pa.array(mask)).to_pylist():
                samples.append(raw)
            yield batch.filter(pa.array(~mask))

    samples: list[bytes] = []
    yield from _shared(blocks())
    for raw in samples:
        yield _parcel(SAMPLE, 0, raw)
