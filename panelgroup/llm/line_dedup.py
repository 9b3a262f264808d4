"""Line deduplication by a segment-partition edit join over all lines of all documents.

Two lines are linked if they are equal, or if at most allowed(length of the shorter one) edits (insertion, deletion or substitution of a
code point) turn one into the other: one for each NEAR_CHARS code points, `threshold` (MOST) at most. Lines in one class of links are copies;
of a class the first line by (doc_id, line number) stays.

t edits leave one of t + 1 segments intact. A line is indexed under its length by its own segments; a line up to t longer probes that index with the
substrings that can stand for a segment: those that leave neither side more edits than are left for it.

1. One narrow pass names lines by a 128-bit hash and writes their occurrences; another one gives the keys of the lines that a task meets, each line once,
as 16 bytes: the key, and 63 bits that stand for the line.
2. These move once, to meet in the order of keys; of keys that two different lines share, one of them indexed, the lines' texts are fetched. Lines that
should have the same 63 bits are both fetched, and told apart by their keys and texts.
3. Groups of a key are joined where they lie: inside, the same partition of what the key leaves open splits them again as long as that
   leaves fewer pairs, and what remains is verified with a banded bit-parallel edit distance. Groups over GROUP_MOST lines are split over the
   cluster in the same way, in rounds, before any task holds them; parts that a round doesn't halve - lines close to each other - are split no
   further up to TIGHT_MOST lines.
4. A group yields links that span its classes, never all its pairs; classes come from star contractions on DataFrames.
5. Which lines go is decided per distinct line; occurrences of lines that hold over HOT_SHARE of all meet it by a broadcast (1/HOT_SHARE rows at
   most), the others by a shuffle, so no task gets a hot line.

Defined results: null and empty texts have no lines; lines without a word are kept and not counted; rows with one id are one document whose
lines may repeat; a null id comes after all others; ids are of any type that has an order.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import materialize, release, slices, text_bytes
from .components import components

#: Code points of a line for each edit, and edits at most.
NEAR_CHARS, MOST = 20, 2
GROUP_MOST, TIGHT_MOST = 4096, 65536
FEW = 6
HOT_SHARE = 1 / 1000
HELD_LINES = 200_000


def allowed(length: int, threshold: int = MOST) -> int:
    return min(threshold, length // NEAR_CHARS)


def edit_distance(a: str, b: str, most: int = 1) -> int:
    """Edit distance, most + 1 if larger: bit-parallel over a band around the diagonal."""
    if abs(len(a) - len(b)) > most:
        return most + 1
    at, end = 0, min(len(a), len(b))
    while at < end and a[at] == b[at]:
        at += 1
    tail = 0
    while tail < end - at and a[len(a) - 1 - tail] == b[len(b) - 1 - tail]:
        tail += 1
    a, b = a[at : len(a) - tail], b[at : len(b) - tail]
    if not a or not b:
        return min(most + 1, len(a) + len(b))
    # one column per character of b; matches count only inside the band of 2 * most + 1 rows that a cheap path can use
    width = len(a)
    full = (1 << width) - 1
    masks: dict[str, int] = {}
    for i, x in enumerate(a):
        masks[x] = masks.get(x, 0) | 1 << i
    band = (1 << 2 * most + 1) - 1
    plus, minus, score = full, 0, width
    for j, y in enumerate(b):
        eq = masks.get(y, 0) & (band << j >> most)
        diagonal = (((eq & plus) + plus) ^ plus) | eq | minus
        up = minus | ~(diagonal | plus) & full
        down = plus & diagonal
        if up >> (width - 1) & 1:
            score += 1
        elif down >> (width - 1) & 1:
            score -= 1
        up = (up << 1 | 1) & full
        down = down << 1 & full
        plus = (down | ~(diagonal | up) & full) & full
        minus = up & diagonal
        if score - (len(b) - 1 - j) > most:  # no later column can bring it down
            return most + 1
    return min(score, most + 1)


def line_hash(line: bytes) -> bytes:
    import xxhash

    return xxhash.xxh3_128_digest(line)


def places(n: int, base: int, t: int) -> Iterator[tuple[int, int, int]]:
    """(segment, start, size) in a text of n: where a segment of an indexed text of `base`, cut into t + 1, can lie if t edits lead from one to the other."""
    size, longer = divmod(base, t + 1)
    start, shift = 0, n - base
    for i in range(t + 1):
        own = size + (i >= t + 1 - longer)
        low = max(start - i, start + shift - (t - i), 0)
        high = min(start + i, start + shift + (t - i), n - own)
        for at in range(low, high + 1):
            yield i, at, own
        start += own


def keys_of(line: str, threshold: int = MOST) -> dict[int, tuple[bool, int, int, int, int]]:
    """key -> (own: the line is indexed under it, edits, length of the indexed line, start, size) for all indexes that the line belongs to or probes."""
    import xxhash

    n, out = len(line), {}
    for base in range(max(0, n - threshold), n + 1):
        t = allowed(base, threshold)
        if not t or n - base > t:
            continue
        prefix = base.to_bytes(8, "little")
        for i, at, size in places(n, base, t):
            key = int.from_bytes(xxhash.xxh3_64_digest(prefix + bytes([i]) + line[at : at + size].encode("utf-8", "surrogatepass")), "little", signed=True)
            own = base == n
            if key not in out or own and not out[key][0]:
                out[key] = (own, t, base, at, size)
    return out


def opened(text: str, place: tuple[bool, int, int, int, int]) -> tuple[str, int, int]:
    """What a key leaves open of a line, the length of that in the indexed line, and the edits."""
    _, t, base, at, size = place
    return text[:at] + text[at + size :], base - size, t


def _lines(text: bytes | None) -> Iterator[tuple[int, bytes]]:
    return ((i, line) for i, line in enumerate(text.split(b"\n")) if line.strip()) if text else iter(())


def occurrences(docs: DataFrame) -> DataFrame:
    """(doc_id, line_no from 0, line: hash) of each line with a word."""
    schema = T.StructType([T.StructField("doc_id", docs.schema["doc_id"].dataType), T.StructField("line_no", T.IntegerType()), T.StructField("line", T.BinaryType())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in slices(whole):
                row, number, name = [], [], []
                for k, t in enumerate(batch.column("text").to_pylist()):
                    for i, line in _lines(t):
                        row.append(k)
                        number.append(i)
                        name.append(line_hash(line))
                yield pa.RecordBatch.from_arrays([batch.column("doc_id").take(pa.array(row, pa.int64())), pa.array(number, pa.int32()), pa.array(name, pa.binary())], names=schema.names)

    return docs.select("doc_id", text_bytes().alias("text")).mapInArrow(run, schema)


def line_name(hashed: bytes) -> int:
    """63 bits that stand for a line, from its hash, as a long whose lowest bit is free; in Spark: _line_name()."""
    import xxhash

    return int.from_bytes(xxhash.xxh64_digest(hashed, seed=42), "big", signed=True) & ~1


def _line_name(column: str) -> F.Column:
    return F.xxhash64(column).bitwiseAND(F.lit(~1))


def line_keys(docs: DataFrame, threshold: int) -> DataFrame:
    """(key, code) of the lines that are long enough to have near copies; code: the line's name, its lowest bit set for an own key. A task names a line once,
    several tasks may name it again."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: set[bytes] = set()
        for whole in batches:
            for batch in slices(whole):
                found, codes = [], []
                for t in batch.column("text").to_pylist():
                    for _, line in _lines(t):
                        if len(line) >= NEAR_CHARS and (hashed := line_hash(line)) not in seen:
                            seen.add(hashed)
                            name, keys = line_name(hashed), keys_of(line.decode("utf-8", "replace"), threshold)
                            found += keys
                            codes += [name | v[0] for v in keys.values()]
                if len(seen) > HELD_LINES:
                    seen.clear()
                yield pa.RecordBatch.from_arrays([pa.array(found, pa.int64()), pa.array(codes, pa.int64())], names=["key", "code"])

    return docs.select(text_bytes().alias("text")).mapInArrow(run, "key long, code long")


def live_keys(keys: DataFrame) -> DataFrame:
    """(key, own, n, name) of the keys that n > 1 lines have, one of them as its own; keys: line_keys(). They move once, and each key's rows are met in order."""

    def several(key: np.ndarray, code: np.ndarray) -> tuple[list[np.ndarray], np.ndarray]:
        """What is live among whole runs of keys, and its n."""
        same = key[1:] == key[:-1]
        many = np.r_[False, same] | np.r_[same, False]
        key, code = key[many], code[many]
        order = np.lexsort((code, key))
        key, code = key[order], code[order]
        new = np.ones(len(key), bool)
        new[1:] = (key[1:] != key[:-1]) | (code[1:] != code[:-1])
        key, code = key[new], code[new]
        if not len(key):
            return [key, code], code
        first = np.flatnonzero(np.r_[True, key[1:] != key[:-1]])
        n = np.diff(np.r_[first, len(key)])
        live = np.repeat((n > 1) & (np.add.reduceat(code & 1, first) > 0), n)
        return [key[live], code[live]], np.repeat(n, n)[live]

    def batch_of(parts: list[tuple[np.ndarray, np.ndarray]]) -> pa.RecordBatch:
        (key, code), n = several(*(np.concatenate(x) for x in zip(*parts, strict=True)))
        return pa.RecordBatch.from_arrays([pa.array(key), pa.array((code & 1).astype(bool)), pa.array(n.astype(np.int64)), pa.array(code & ~1)], names=["key", "own", "n", "name"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple[np.ndarray, np.ndarray]] = []  # rows of the last key so far, 16 bytes a line
        for batch in batches:
            key, code = (batch.column(c).to_numpy() for c in ("key", "code"))
            if not len(key):
                continue
            last = int(np.searchsorted(key, key[-1]))
            if last or held and held[-1][0][-1] != key[-1]:
                yield batch_of([*held, (key[:last], code[:last])])
                held = []
            held.append((key[last:], code[last:]))
        if held:
            yield batch_of(held)

    return keys.repartition("key").sortWithinPartitions("key").mapInArrow(run, "key long, own boolean, n long, name long")


def _live(rows: DataFrame) -> DataFrame:
    """The keys (key, n lines) of rows (key, own) that two lines or more have, one of them as its own."""
    return rows.groupBy("key").agg(F.count(F.lit(1)).alias("n"), F.max("own").alias("any")).where("n > 1 and any").select("key", "n")


def first_places(occ: DataFrame) -> DataFrame:
    """(line, n occurrences, first: place of the first one) of each distinct line."""
    place = F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "line_no")  # a null id sorts last
    return occ.groupBy("line").agg(F.count(F.lit(1)).alias("n"), F.min(place).alias("first"))


def shared_lines(docs: DataFrame, distinct: DataFrame, threshold: int) -> DataFrame:
    """(key, own, n, text) of lines that share a key with another line; distinct: first_places()."""
    live = materialize(live_keys(line_keys(docs, threshold)))
    release(docs.sparkSession)
    wanted = live.select("name").distinct()
    # each such line is fetched from its first place
    by_doc = distinct.withColumn("name", _line_name("line")).join(wanted, "name").groupBy("first.doc_id").agg(F.collect_set("first.line_no").alias("numbers"))
    joined = docs.select("doc_id", text_bytes().alias("text")).alias("d").join(by_doc.alias("p"), F.col("d.doc_id").eqNullSafe(F.col("p.doc_id"))).select("text", "numbers")

    def fetch(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in slices(whole):
                found = []
                for t, numbers in zip(batch.column("text").to_pylist(), batch.column("numbers").to_pylist(), strict=True):
                    asked = set(numbers)
                    found += [line for i, line in _lines(t) if i in asked]
                yield pa.RecordBatch.from_pydict({"line": pa.array([line_hash(x) for x in found], pa.binary()), "text": pa.array([x.decode("utf-8", "replace") for x in found], pa.string())})

    texts = joined.mapInArrow(fetch, "line binary, text string").dropDuplicates(["line"])
    return live.join(texts.withColumn("name", _line_name("line")), "name").select("key", "own", "n", "line", "text")


GROUP = "key long, own boolean, line binary, text string, rest string, base int, t int, before long"


def split_groups(hot: DataFrame, threshold: int) -> DataFrame:
    """One more round of segments over what large groups leave open; `before` is the size of the group that a part comes from."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import xxhash

        for batch in batches:
            out = []
            for key, own, line, text, rest, base, t, n in zip(*(batch.column(c).to_pylist() for c in ("key", "own", "line", "text", "rest", "base", "t", "n")), strict=True):
                if rest is None:
                    if (place := keys_of(text, threshold).get(key)) is None:
                        continue  # another line has its name
                    rest, base, t = opened(text, place)
                done: dict[int, tuple] = {}
                prefix = key.to_bytes(8, "little", signed=True)
                for i, at, size in places(len(rest), base, t):
                    name = int.from_bytes(xxhash.xxh3_64_digest(prefix + bytes([i]) + rest[at : at + size].encode("utf-8", "surrogatepass")), "little", signed=True)
                    done.setdefault(name, (name, own, line, text, rest[:at] + rest[at + size :], base - size, t, n))
                out += done.values()
            columns = list(zip(*out, strict=True)) or [()] * 8
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, (pa.int64(), pa.bool_(), pa.binary(), pa.string(), pa.string(), pa.int32(), pa.int32(), pa.int64()), strict=True)], names=["key", "own", "line", "text", "rest", "base", "t", "before"])

    rows = hot.mapInArrow(run, GROUP)
    return rows.join(_live(rows.select("key", "own")), "key")


def spanned(rows: list[tuple], threshold: int) -> Iterator[tuple[bytes, bytes]]:
    """Links that span the classes among (own, line, text, ...): letter counts discard, the edit distance verifies."""
    near = lambda x, y: edit_distance(x, y, k := allowed(min(len(x), len(y)), threshold)) <= k
    pair = lambda i, j: (rows[i][1], rows[j][1]) if rows[i][1] < rows[j][1] else (rows[j][1], rows[i][1])
    if len(rows) <= FEW:
        yield from (pair(i, j) for i in range(len(rows)) for j in range(i) if rows[i][1] != rows[j][1] and near(rows[i][2], rows[j][2]))
        return
    counts = np.stack([np.bincount(np.frombuffer(x[2].encode("utf-32-le", "surrogatepass"), np.uint32) % 32, minlength=32) for x in rows]).astype(np.int16)
    left = np.ones(len(rows), bool)
    for root in range(len(rows)):
        if not left[root]:
            continue
        left[root] = False
        todo = [root]
        while todo:
            i = todo.pop()
            others = np.flatnonzero(left)
            others = others[np.abs(counts[others] - counts[i]).sum(1) <= 2 * threshold]  # an edit changes two counts by one at most
            for j in others.tolist():
                if near(rows[i][2], rows[j][2]):
                    left[j] = False
                    todo.append(j)
                    if rows[i][1] != rows[j][1]:
                        yield pair(i, j)


def group_links(rows: list[tuple[bool, bytes, str, str]], base: int, t: int, threshold: int = MOST) -> set[tuple[bytes, bytes]]:
    """Links that span the classes among (own, line, text, what is open) of one key. Groups are split as long as that leaves fewer pairs."""
    out: set[tuple[bytes, bytes]] = set()
    todo = [(rows, base)]
    while todo:
        some, n = todo.pop()
        if len(some) > FEW and n > t:
            parts: dict[tuple[int, str], dict] = {}
            sizes: dict[int, int] = {}
            for own, line, text, rest in some:
                for i, at, size in places(len(rest), n, t):
                    parts.setdefault((i, rest[at : at + size]), {}).setdefault(line, (own, line, text, rest[:at] + rest[at + size :]))
                    sizes[i] = size
            live = [(list(p.values()), n - sizes[i]) for (i, _), p in parts.items() if len(p) > 1 and any(own for own, *_ in p.values())]
            if 2 * sum(len(p) ** 2 for p, _ in live) <= len(some) ** 2:
                todo += live
                continue
        out.update(spanned(some, threshold))
    return out


def _join_groups(threshold: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Rows come sorted by key; one group is held."""

        def done() -> pa.RecordBatch:
            base, t = held[0][4:]
            if len(held) > FEW and held[0][3] is None:
                placed = [(x, place) for x in held if (place := keys_of(x[2], threshold).get(now))]  # else another line has its name
                for k, ((own, line, text, *_), place) in enumerate(placed):
                    rest, base, t = opened(text, place)
                    placed[k] = (own, line, text, rest)
                held[:] = placed
            found = sorted(group_links([x[:4] for x in held], base or 0, t or 0, threshold))
            return pa.RecordBatch.from_pydict({"a": pa.array([a for a, _ in found], pa.binary()), "b": pa.array([b for _, b in found], pa.binary())})

        now, held = None, []
        for batch in batches:
            for key, *row in zip(*(batch.column(c).to_pylist() for c in ("key", "own", "line", "text", "rest", "base", "t")), strict=True):
                if key != now:
                    if len(held) > 1:
                        yield done()
                    now, held = key, []
                held.append(tuple(row))
        if len(held) > 1:
            yield done()

    return run


def near_links(docs: DataFrame, distinct: DataFrame, threshold: int = MOST, group_most: int = GROUP_MOST) -> DataFrame:
    """(a, b): all pairs of different lines within the edits that their length allows."""
    none = lambda kind: F.lit(None).cast(kind)
    rows = materialize(shared_lines(docs, distinct, threshold).select("key", "own", "n", "line", "text", none("string").alias("rest"), none("int").alias("base"), none("int").alias("t"), none("long").alias("before")))
    # parts that a round didn't halve are lines close to each other, which a task spans quickly
    close = (F.col("n") <= TIGHT_MOST) & (2 * F.col("n") > F.col("before"))
    fits = (F.col("n") <= group_most) | F.coalesce((F.col("base") <= F.col("t")) | close, F.lit(False))
    small = rows.where(fits)
    while True:
        hot = rows.where(~fits)
        if hot.isEmpty():
            break
        rows = materialize(split_groups(hot, threshold))
        small = small.unionByName(rows.where(fits))
    columns = small.select("key", "own", "line", "text", "rest", "base", "t")
    return materialize(columns.repartition("key").sortWithinPartitions("key").mapInArrow(_join_groups(threshold), "a binary, b binary").distinct())


def classified(docs: DataFrame, threshold: int = MOST, group_most: int = GROUP_MOST) -> DataFrame:
    """Occurrences of lines whose class has several: doc_id, line_no, line, line_class, near (the class has different lines), goes."""
    occ = materialize(occurrences(docs))
    lines = materialize(first_places(occ))
    links = near_links(docs, lines, threshold, group_most)
    named = lines.join(components(links).withColumnRenamed("node", "line"), "line", "left").select("line", "n", "first", F.coalesce("component", "line").alias("line_class"), F.col("component").isNotNull().alias("near"))
    several = named.groupBy("line_class").agg(F.sum("n").alias("all"), F.min("first").alias("first")).where("all > 1")
    verdict = materialize(named.select("line", "n", "line_class", "near").join(several.select("line_class", "first"), "line_class"))
    total = occ.count()
    hot = verdict.where(F.col("n") > total * HOT_SHARE).drop("n")  # under 1 / HOT_SHARE rows
    met = occ.join(F.broadcast(hot), "line").unionByName(occ.join(F.broadcast(hot.select("line")), "line", "left_anti").join(verdict.where(F.col("n") <= total * HOT_SHARE).drop("n"), "line"))
    first = F.col("first")
    goes = ~(first["doc_id"].eqNullSafe(F.col("doc_id")) & (first["line_no"] == F.col("line_no")))
    return met.select("doc_id", "line_no", "line", "line_class", "near", goes.alias("goes"))


def report(docs: DataFrame, threshold: int = MOST, group_most: int = GROUP_MOST) -> DataFrame:
    """doc_id, n_lines, n_removed, n_links (its lines that are linked to different lines), removed (line numbers, comma-joined): one row per id."""
    marked = classified(docs, threshold, group_most)
    per = marked.groupBy("doc_id").agg(F.count(F.when(F.col("goes"), 1)).alias("n_removed"), F.count(F.when(F.col("near"), 1)).alias("n_links"), F.array_join(F.array_sort(F.collect_list(F.when(F.col("goes"), F.col("line_no")))), ",").alias("removed"))
    lines = docs.select("doc_id", F.size(F.filter(F.split(F.coalesce("text", F.lit("")), "\n", -1), lambda x: x.rlike(r"[^\x20\x09-\x0D]"))).cast("long").alias("n"))
    all_docs = lines.groupBy("doc_id").agg(F.sum("n").alias("n_lines"))
    return all_docs.alias("d").join(per.alias("p"), F.col("d.doc_id").eqNullSafe(F.col("p.doc_id")), "left").select("d.doc_id", "n_lines", F.coalesce("n_removed", F.lit(0)).alias("n_removed"), F.coalesce("n_links", F.lit(0)).alias("n_links"), F.coalesce("removed", F.lit("")).alias("removed"))


def remove_repeated_lines(docs: DataFrame, threshold: int = MOST, group_most: int = GROUP_MOST) -> DataFrame:
    """Documents without the lines that an earlier one has; documents that lose all their lines go. Columns as in docs; n_chars follows the text."""
    gone = classified(docs, threshold, group_most).where("goes").groupBy("doc_id").agg(F.collect_set("line_no").alias("gone"))
    names = docs.columns
    joined = docs.alias("d").join(gone.withColumnRenamed("doc_id", "gone_id").alias("g"), F.col("d.doc_id").eqNullSafe(F.col("g.gone_id")), "left")
    # the columns travel by place, so clashing names do no harm
    rows = joined.select(*[text_bytes("d.text").alias(f"c{k}") if c == "text" else F.col(f"d.`{c}`").alias(f"c{k}") for k, c in enumerate(names)], F.col("g.gone"))
    at = names.index("text")
    schema = T.StructType([T.StructField(f"c{k}", T.BinaryType() if k == at else f.dataType) for k, f in enumerate(docs.schema)])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            text, keep = batch.column(at).to_pylist(), np.ones(batch.num_rows, bool)
            for k, numbers in enumerate(batch.column("gone").to_pylist()):
                if numbers:
                    drop = set(numbers)
                    text[k] = b"\n".join(line for i, line in enumerate(text[k].split(b"\n")) if i not in drop)
                    keep[k] = bool(text[k].strip())
            columns = [pa.array(text, pa.binary()) if k == at else batch.column(k) for k in range(len(names))]
            yield pa.RecordBatch.from_arrays(columns, names=schema.names).filter(pa.array(keep))

    done = rows.mapInArrow(run, schema)
    text = F.col(f"c{at}").cast("string")
    return done.select(*[text.alias(c) if k == at else F.length(text).cast(docs.schema[c].dataType).alias(c) if c == "n_chars" else F.col(f"c{k}").alias(c) for k, c in enumerate(names)])
