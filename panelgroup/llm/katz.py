"""Katz back-off language model of order two, counted and evaluated in shards.

Words are 64-bit hashes, a pair is known by both of them. Three passes over the texts, each with one exchange of packed blocks:

1. Word counts of the training texts, by a plain aggregate: their total N, the vocabulary size V, counts of counts.
2. Pairs of the training texts, dealt by the second word. A shard adds up its pairs for the counts of counts, and tells every shard of
   pass 3 the counts of the second words that it will meet there: what the back-off weights need to be exact. These tables are
   stored in the shared folder, one partition a shard.
3. Pairs of all texts, dealt by context, with the documents that hold them. A shard adds up the training counts, discounts them, gives each
   context the back-off weight that makes it sum to one, and evaluates its pairs: a token has its word's unigram value, the back-off
   weight of the word before it, and, if the pair was seen, what its own probability differs from these. Sums per document
   go back by block of documents.

All pairs keep a Good-Turing discounted count, those counted once too; with a cutoff, pairs counted that often or less count as unseen.
Unigrams are Good-Turing discounted; the mass that this frees is spread evenly over the unseen words, whose number is estimated
from the words seen once and twice (lower bound of Chao). Contexts never seen back off with weight one.

A word that holds over HOT_SHARE of all tokens - there can be 1/HOT_SHARE of them at most, so that list may travel with the tasks - is dealt
by pair instead, thus no shard gets all pairs of a hot word. What hot contexts need of all shards are eight sums each, added up by an aggregate.

Defined results: null and empty texts are one end token; rows that repeat and rows with null ids are scored each by itself, null ids are
in no fold and are learned from not; ids are of any type; with nothing learned, every token has the unknown word's probability, one.
"""

from __future__ import annotations

from collections.abc import Iterator
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import LOWER_TABLE, discard, fold_of, input_bytes, materialize, packed, release, slices, text_bytes, unpacked

END, BEGIN = np.uint64(1), np.uint64(2)
HOT_SHARE = 1 / 2000
BLOCK_TOKENS, BLOCK_DOCS = 1_000_000, 60_000
SHARD_BYTES = 20 << 20
KATZ_K = 5
PARCEL = T.StructType([T.StructField("shard", T.IntegerType()), T.StructField("kind", T.IntegerType()), T.StructField("block", T.BinaryType())])
#: Kinds of parcels: counts of second words, pairs with their documents, ids and lengths of a block's documents.
LOWER, PAIRS, IDS = 1, 2, 3
SUMS = [f"v{i}" for i in range(KATZ_K + 2)]
FOLLOWED = T.StructType([T.StructField("shard", T.IntegerType()), T.StructField("block", T.BinaryType()), T.StructField("key", T.LongType()), *[T.StructField(c, T.DoubleType()) for c in SUMS]])


class Coder:
    """Words of texts as indices into a growing table of hashes; 0 is the end of a text, 1 its beginning."""

    def __init__(self):
        import xxhash

        self.hash = xxhash.xxh64_intdigest
        self.index: dict[bytes, int] = {}
        self.hashes: list[int] = [int(END), int(BEGIN)]

    def codes(self, words: list[bytes]) -> list[int]:
        try:
            return [self.index[w] for w in words]
        except KeyError:
            for w in set(words):
                if w not in self.index:
                    self.index[w] = len(self.hashes)
                    self.hashes.append(self.hash(w, 7))
            return [self.index[w] for w in words]

    def table(self) -> np.ndarray:
        return np.array(self.hashes, np.uint64)


def tokens(text: bytes | None) -> list[bytes]:
    return text.translate(LOWER_TABLE).split() if text else []


def count_words(train: DataFrame) -> DataFrame:
    """(w, c): counts of word hashes, the end token included."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder, held, total = Coder(), [], 0
        for whole in batches:
            for batch in slices(whole):
                for t in batch.column("text").to_pylist():
                    own = coder.codes(tokens(t))
                    held.append(np.array([*own, 0], np.int32))
                    total += len(own) + 1
                if total > BLOCK_TOKENS:
                    yield _counted(coder, held)
                    coder, held, total = Coder(), [], 0
        if held:
            yield _counted(coder, held)

    return train.select(text_bytes().alias("text")).mapInArrow(run, "w long, c long").groupBy("w").agg(F.sum("c").alias("c"))


def _counted(coder: Coder, held: list[np.ndarray]) -> pa.RecordBatch:
    c = np.bincount(np.concatenate(held), minlength=len(coder.hashes))
    at = np.flatnonzero(c)
    return pa.RecordBatch.from_pydict({"w": pa.array(coder.table()[at].view(np.int64)), "c": pa.array(c[at])})


def discounts(n: dict[int, int], k: int = KATZ_K) -> list[float]:
    """Katz's factors for counts 1..k from the counts of counts; 1 where these allow none."""
    out = []
    common = (k + 1) * n.get(k + 1, 0) / n[1] if n.get(1) else 1.0
    for r in range(1, k + 1):
        d = 1.0
        if n.get(r) and n.get(r + 1) and common < 1:
            d = ((r + 1) * n[r + 1] / (r * n[r]) - common) / (1 - common)
        out.append(d if 0 < d <= 1 else 1.0)
    return out


def factors(d: list[float]) -> np.ndarray:
    """Discounts by count: index 0 unused, the last for all larger counts."""
    return np.array([0.0, *d, 1.0])


def discounted(c: np.ndarray, factor: np.ndarray) -> np.ndarray:
    return c * factor[np.minimum(c, KATZ_K + 1)]


class Unigrams(NamedTuple):
    total: int  # N
    size: int  # V
    factor: np.ndarray  # discounts, scaled so that the unseen words keep some mass
    unknown: float  # probability of each unseen word
    unseen: float  # their estimated number
    hot: np.ndarray  # words over HOT_SHARE of all tokens and the beginning of texts, sorted
    hot_counts: np.ndarray

    def probability(self, c: np.ndarray) -> np.ndarray:
        return np.where(c > 0, discounted(c, self.factor) / max(1, self.total), self.unknown)


def unigrams(train: DataFrame) -> Unigrams:
    words = materialize(count_words(train))
    row = words.agg(F.sum("c").alias("n"), F.count(F.lit(1)).alias("v"), *[F.count(F.when(F.col("c") == r, 1)).alias(f"n{r}") for r in range(1, KATZ_K + 2)]).first()
    total, size = int(row["n"] or 0), int(row["v"])
    found = {int(np.int64(r["w"]).view(np.uint64)): int(r["c"]) for r in words.where((F.col("c") > total * HOT_SHARE) | (F.col("w") == int(END))).collect()}  # under 1 / HOT_SHARE + 1 rows
    found[int(BEGIN)] = found.get(int(END), 0)  # a text has one beginning and one end
    discard(words)
    hot = np.array(sorted(found), np.uint64)
    counts = np.array([found[int(w)] for w in hot], np.int64)
    if not total:
        return Unigrams(0, 0, factors([1.0] * KATZ_K), 1.0, 1.0, hot, counts)
    n = {r: int(row[f"n{r}"]) for r in range(1, KATZ_K + 2)}
    factor = factors(discounts(n))
    small = sum(r * n[r] for r in range(1, KATZ_K + 1))
    used = (sum(factor[r] * r * n[r] for r in range(1, KATZ_K + 1)) + total - small) / total
    most = total / (total + 1)  # the unseen words keep the mass of one token at least
    if used > most:
        factor, used = factor * (most / used), most
    unseen = max(1.0, n[1] * (n[1] - 1) / (2 * (n[2] + 1)))
    return Unigrams(total, size, factor, (1 - used) / unseen, unseen, hot, counts)


def mixed(x: np.ndarray) -> np.ndarray:
    """Multiplicative mixing, so that the shard doesn't depend on low bits alone."""
    return ((x ^ (x >> np.uint64(31))) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(33)


def shard_of(lead: np.ndarray, other: np.ndarray, hot: np.ndarray, shards: int) -> np.ndarray:
    """By the leading word; pairs of hot ones by pair."""
    key = np.where(among(lead, hot), lead + other * np.uint64(0x2545F4914F6CDD1D), lead)
    return (mixed(key) % np.uint64(shards)).astype(np.int32)


def among(values: np.ndarray, table: np.ndarray) -> np.ndarray:
    return table[np.minimum(np.searchsorted(table, values), len(table) - 1)] == values if len(table) else np.zeros(len(values), bool)


def turns(*keys: np.ndarray) -> np.ndarray:
    """Where a run of equal keys starts."""
    new = np.ones(len(keys[0]), bool)
    if len(new):
        new[1:] = False
        for k in keys:
            new[1:] |= k[1:] != k[:-1]
    return np.flatnonzero(new)


class Block(NamedTuple):
    """Pairs of one shard, sorted by leading word, then the other."""

    lead: np.ndarray  # distinct leading words
    n: np.ndarray  # pairs of each
    other: np.ndarray  # the other word of each pair
    c: np.ndarray  # count of each pair
    doc: np.ndarray  # documents of each pair, pair after pair, as often as it holds it
    learned: np.ndarray  # a flag for each document of the block
    first: np.ndarray  # number of the block

    def pack(self) -> bytes:
        return packed(self.lead.astype(np.uint64), self.n.astype(np.uint32), self.other.astype(np.uint64), np.minimum(self.c, 255).astype(np.uint8), self.c[self.c >= 255].astype(np.uint32), self.doc.astype(np.uint16), self.learned.astype(np.uint8), self.first.astype(np.int64))

    @classmethod
    def unpack(cls, raw: bytes) -> Block:
        lead, n, other, small, big, doc, learned, first = unpacked(raw, np.uint64, np.uint32, np.uint64, np.uint8, np.uint32, np.uint16, np.uint8, np.int64)
        c = small.astype(np.int64)
        c[small == 255] = big
        return cls(lead, n.astype(np.int64), other, c, doc, learned, first)


class Held:
    """Texts of a block as pairs of codes."""

    def __init__(self):
        self.coder, self.before, self.after, self.lengths, self.total = Coder(), [], [], [], 0

    def add(self, text: bytes | None) -> None:
        own = self.coder.codes(tokens(text))
        self.before.append(np.array([1, *own], np.int32))
        self.after.append(np.array([*own, 0], np.int32))
        self.lengths.append(len(own) + 1)
        self.total += len(own) + 1

    @property
    def full(self) -> bool:
        return self.total >= BLOCK_TOKENS or len(self.lengths) >= BLOCK_DOCS

    def blocks(self, by_second: bool, hot: np.ndarray, shards: int, learned: list[bool] | None = None, number: int = 0) -> Iterator[tuple[int, Block]]:
        """(shard, block): with `learned`, blocks tell which documents hold their pairs."""
        names = self.coder.table()
        self.coder.index.clear()
        by_hash = np.argsort(names)
        rank = np.empty(len(names), np.int64)
        rank[by_hash] = np.arange(len(names))
        names = names[by_hash]
        before, after = np.concatenate(self.before), np.concatenate(self.after)
        self.before.clear()
        self.after.clear()
        lead, other = (after, before) if by_second else (before, after)
        code = rank[lead] * len(names) + rank[other]
        del before, after, lead, other
        order = np.argsort(code, kind="stable")
        code = code[order]
        starts = turns(code)
        counts = np.diff(np.append(starts, len(code)))
        code = code[starts]
        x, y = names[code // len(names)], names[code % len(names)]
        doc = np.repeat(np.arange(len(self.lengths), dtype=np.uint16), self.lengths)[order] if learned is not None else np.zeros(0, np.uint16)
        del order, code
        shard = shard_of(x, y, hot, shards)
        by = np.argsort(shard, kind="stable")  # pairs of a shard stay sorted
        edges = np.searchsorted(shard[by], np.arange(shards + 1))
        for s in np.flatnonzero(np.diff(edges)).tolist():
            at = by[edges[s] : edges[s + 1]]
            own = turns(x[at])
            held = doc[ranges(starts[at], counts[at])] if learned is not None else doc
            yield s, Block(x[at[own]], np.diff(np.append(own, len(at))), y[at], counts[at], held, np.array(learned or [], np.uint8), np.array([number]))


def ranges(starts: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    """start, start+1, ... for each (start, length)."""
    shift = np.repeat(starts - np.concatenate(([0], np.cumsum(lengths)[:-1])), lengths)
    return shift + np.arange(int(lengths.sum()))


def _parcel(shard: int, kind: int, block: bytes) -> pa.RecordBatch:
    return pa.RecordBatch.from_pydict({"shard": pa.array([shard], pa.int32()), "kind": pa.array([kind], pa.int32()), "block": pa.array([block], pa.binary())})


def added(blocks: list[Block], counts: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(lead, other, count) of the distinct pairs of some blocks, and for each of their entries the place of its pair."""
    lead, other = np.concatenate([np.repeat(b.lead, b.n) for b in blocks]), np.concatenate([b.other for b in blocks])
    order = np.lexsort((other, lead))
    lead, other = lead[order], other[order]
    starts = turns(lead, other)
    c = np.add.reduceat(np.concatenate(counts)[order], starts)
    place = np.empty(len(order), np.int32)
    place[order] = np.repeat(np.arange(len(starts), dtype=np.int32), np.diff(np.append(starts, len(order))))
    return lead[starts], other[starts], c, place


def followed_words(train: DataFrame, words: Unigrams, shards: int, cutoff: int) -> DataFrame:
    """Pass 2. Rows with key 0: counts of counts of pairs; with another key: sums of a hot context; with none: counts of second words for a shard."""

    def deal(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = Held()
        for whole in batches:
            for batch in slices(whole):
                for t in batch.column("text").to_pylist():
                    held.add(t)
                    if held.full:
                        yield from (_parcel(s, PAIRS, b.pack()) for s, b in held.blocks(True, words.hot, shards))
                        held = Held()
        if held.total:
            yield from (_parcel(s, PAIRS, b.pack()) for s, b in held.blocks(True, words.hot, shards))

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        blocks = [Block.unpack(raw) for batch in batches for raw in batch.column("block").to_pylist()]
        if not blocks:
            return
        second, context, c, _ = added(blocks, [b.c for b in blocks])
        blocks.clear()
        start = turns(second)
        own = np.add.reduceat(c, start)  # every token has one word before it
        at = np.minimum(np.searchsorted(words.hot, second[start]), len(words.hot) - 1)
        own = np.where(words.hot[at] == second[start], words.hot_counts[at], own)
        count = np.repeat(own, np.diff(np.append(start, len(c))))
        yield sums([0], np.array([[*np.bincount(c[c <= KATZ_K + 1], minlength=KATZ_K + 2)[1:], 0]], np.float64))
        seen = c > cutoff
        second, context, c, count = second[seen], context[seen], c[seen], count[seen]
        hot = among(context, words.hot)
        if hot.any():
            names, which = np.unique(context[hot], return_inverse=True)
            rows = np.zeros((len(names), len(SUMS)))
            few = c[hot] <= KATZ_K
            np.add.at(rows, (which[few], c[hot][few] - 1), 1)
            np.add.at(rows, (which[~few], KATZ_K), c[hot][~few])
            np.add.at(rows, (which, KATZ_K + 1), words.probability(count[hot]))
            yield sums(names.view(np.int64), rows)
        shard = shard_of(context, second, words.hot, shards)
        order = np.argsort(shard, kind="stable")
        shard, second, count = shard[order], second[order], count[order]
        new = turns(shard, second)
        shard, second, count = shard[new], second[new], count[new]
        edges = np.searchsorted(shard, np.arange(shards + 1))
        for s in np.flatnonzero(np.diff(edges)).tolist():
            a, b = edges[s], edges[s + 1]
            yield pa.RecordBatch.from_pydict({"shard": pa.array([s], pa.int32()), "block": pa.array([packed(second[a:b], count[a:b])], pa.binary()), "key": pa.array([None], pa.int64())} | {v: pa.array([None], pa.float64()) for v in SUMS})

    def sums(keys, rows: np.ndarray) -> pa.RecordBatch:
        n = len(rows)
        return pa.RecordBatch.from_pydict({"shard": pa.array([None] * n, pa.int32()), "block": pa.array([None] * n, pa.binary()), "key": pa.array(keys, pa.int64())} | {v: pa.array(rows[:, i]) for i, v in enumerate(SUMS)})

    return train.select(text_bytes().alias("text")).mapInArrow(deal, PARCEL).repartitionById(shards, F.col("shard")).mapInArrow(add, FOLLOWED)


class Katz(NamedTuple):
    words: Unigrams
    factor: np.ndarray  # discounts of pairs
    cutoff: int
    shards: int
    contexts: dict[int, tuple[float, float]]  # shrink and back-off weight of hot contexts
    lower: DataFrame | None  # counts of second words, by shard

    def weights(self, p_seen: np.ndarray, q_seen: np.ndarray, c: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Factor that leaves some mass to every context, and what its unseen words' unigram mass is multiplied with."""
        most = 1 - 0.5 / (c + 0.5)
        shrink = np.where(p_seen > most, most / np.maximum(p_seen, 1e-300), 1.0)
        return shrink, (1 - p_seen * shrink) / (1 - q_seen)


def train(docs: DataFrame, all_bytes: int, cutoff: int = 0) -> Katz:
    """docs (text): the training texts; all_bytes: bytes of all texts to be scored, which sets the number of shards."""
    words = unigrams(docs)
    shards = max(4, -(-all_bytes // SHARD_BYTES))
    model = Katz(words, factors([1.0] * KATZ_K), cutoff, shards, {}, None)
    if not words.total:
        return model
    table = materialize(followed_words(docs, words, shards, cutoff))
    release(docs.sparkSession)
    rows = table.where("key is not null").groupBy("key").agg(*[F.sum(v).alias(v) for v in SUMS]).collect()  # under 1 / HOT_SHARE + 3 rows
    n = next(({r: int(x[v]) for r, v in enumerate(SUMS[: KATZ_K + 1], 1)} for x in rows if x["key"] == 0), {})
    factor = factors(discounts(n))
    model = model._replace(factor=factor, lower=table.where("key is null").select("shard", F.lit(LOWER).alias("kind"), "block"))
    for x in rows:
        name = np.int64(x["key"]).view(np.uint64)
        if x["key"] and among(np.array([name]), words.hot)[0]:
            c = float(words.hot_counts[np.searchsorted(words.hot, name)])
            p = (sum(factor[r] * r * x[SUMS[r - 1]] for r in range(1, KATZ_K + 1)) + x[SUMS[KATZ_K]]) / c
            shrink, alpha = model.weights(np.array([p]), np.array([x[SUMS[-1]]]), np.array([c]))
            model.contexts[int(name)] = (float(shrink[0]), float(alpha[0]))
    return model


class Shard:
    """The pairs of one shard with their training counts, probabilities and back-off weights."""

    def __init__(self, blocks: list[Block], lower: list[tuple[np.ndarray, np.ndarray]], model: Katz):
        learned = []
        for b in blocks:
            at = np.concatenate(([0], np.cumsum(b.c)[:-1]))
            learned.append(np.add.reduceat(b.learned[b.doc].astype(np.int64), at))
        self.context, self.word, self.c, self.place = added(blocks, learned)
        words = model.words
        start = turns(self.context)
        self.of = np.repeat(np.arange(len(start)), np.diff(np.append(start, len(self.c))))
        self.names = self.context[start]
        count = np.add.reduceat(self.c, start)
        at = np.minimum(np.searchsorted(words.hot, self.names), len(words.hot) - 1)
        hot = np.flatnonzero(words.hot[at] == self.names)
        count[hot] = words.hot_counts[at[hot]]
        self.count = count
        seen = np.flatnonzero(self.c > model.cutoff)
        p = discounted(self.c[seen], model.factor) / count[self.of[seen]]
        q = words.probability(self._lower_counts(lower, self.word[seen]))
        p_seen, q_seen = (np.bincount(self.of[seen], v, len(start)) for v in (p, q))
        self.shrink, self.alpha = model.weights(p_seen, q_seen, count)
        for i in hot.tolist():
            self.shrink[i], self.alpha[i] = model.contexts.get(int(self.names[i]), (1.0, 1.0))
        self.seen, self.p = seen, p * self.shrink[self.of[seen]]
        self.gain = np.zeros(len(self.c))
        self.gain[seen] = np.log10(self.p) - np.log10(self.alpha[self.of[seen]]) - np.log10(q)

    @staticmethod
    def _lower_counts(lower: list[tuple[np.ndarray, np.ndarray]], wanted: np.ndarray) -> np.ndarray:
        if not len(wanted):
            return np.zeros(0, np.int64)
        w, c = (np.concatenate(x) for x in zip(*lower, strict=True))
        order = np.argsort(w)
        w, c = w[order], c[order]
        at = np.searchsorted(w, wanted)
        return c[at]  # pass 2 has sent each word that is seen here


def _shard(batches: Iterator[pa.RecordBatch], model: Katz) -> tuple[list[Block], Shard | None]:
    blocks, lower = [], []
    for batch in batches:
        for kind, raw in zip(batch.column("kind").to_pylist(), batch.column("block").to_pylist(), strict=True):
            if kind == LOWER:
                lower.append(tuple(unpacked(raw, np.uint64, np.int64)))
            else:
                blocks.append(Block.unpack(raw))
    return blocks, Shard(blocks, lower, model) if blocks else None


def _dealt(docs: DataFrame, model: Katz) -> DataFrame:
    """docs (uid, doc_id, text, learned) to parcels by shard; one of them (kind IDS) tells what a block's documents are."""
    words, shards = model.words, model.shards

    def deal(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, number, ids, learned, kind = Held(), 0, [], [], None
        for whole in batches:
            kind = whole.schema.field("doc_id").type
            for batch in slices(whole):
                for t, u, d, flag in zip(*(batch.column(c).to_pylist() for c in ("text", "uid", "doc_id", "learned")), strict=True):
                    if not ids:
                        number = u
                    held.add(t)
                    ids.append(d)
                    learned.append(bool(flag))
                    if held.full:
                        yield from flush(held, number, ids, learned, kind)
                        held, ids, learned = Held(), [], []
        if ids:
            yield from flush(held, number, ids, learned, kind)

    def flush(held: Held, number: int, ids: list, learned: list[bool], kind: pa.DataType) -> Iterator[pa.RecordBatch]:
        rows = pa.RecordBatch.from_pydict({"doc_id": pa.array(ids, kind), "n": pa.array(held.lengths, pa.int64())})
        for s, b in held.blocks(False, words.hot, shards, learned, number):
            yield _parcel(s, PAIRS, b.pack())
        sink = pa.BufferOutputStream()
        with pa.ipc.new_stream(sink, rows.schema) as writer:
            writer.write_batch(rows)
        yield _parcel(int(number % shards), IDS, packed(np.array([number]), np.frombuffer(sink.getvalue(), np.uint8)))

    parcels = docs.mapInArrow(deal, PARCEL)
    if model.lower is not None:
        parcels = parcels.unionByName(model.lower)
    return parcels.repartitionById(shards, F.col("shard"))


def evaluate(docs: DataFrame, model: Katz) -> DataFrame:
    """docs (doc_id, text, learned: the text was trained on) -> doc_id, n_tokens, n_known, base_score, score: sums of log10 over the tokens of a text."""
    words = model.words
    light = model._replace(lower=None)
    base = lambda c: np.log10((c + 0.5) / (words.total + 0.5 * (words.size + 1)))
    ends = int(words.hot_counts[np.searchsorted(words.hot, BEGIN)])
    begin_alpha = model.contexts.get(int(BEGIN), (1.0, 1.0))[1]
    # every text has a beginning and an end, whose values are the same for all
    fixed = (int(ends > 0), float(base(ends)) if words.total else 0.0, float(np.log10(words.probability(np.array([ends]))[0]) + np.log10(begin_alpha)))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        passed = []

        def pairs() -> Iterator[pa.RecordBatch]:
            for batch in batches:
                ids = pa.compute.equal(batch.column("kind"), IDS)
                passed.extend(batch.column("block").filter(ids).to_pylist())
                yield batch.filter(pa.compute.invert(ids))

        blocks, shard = _shard(pairs(), light)
        for raw in passed:
            number, rows = unpacked(raw, np.int64, np.uint8)
            yield part(int(number[0]), 0, rows.tobytes())
        if shard is None:
            return
        known = shard.count > 0
        values = np.stack((known.astype(np.float64), base(shard.count) if words.total else np.zeros(len(known)), np.log10(words.probability(shard.count)) + np.log10(shard.alpha)))
        values[:, shard.names == BEGIN] = 0  # no token
        begin = 0
        for b in blocks:
            place = shard.place[begin : begin + len(b.c)]
            begin += len(b.c)
            of, size = shard.of[place], len(b.learned)
            # bincount adds in the order of the pairs, which is that of their hashes
            known_n, base_sum, score = (np.bincount(b.doc, np.repeat(v, b.c), size) for v in (values[0][of], values[1][of], values[2][of] + shard.gain[place]))
            held = np.flatnonzero(np.bincount(b.doc, minlength=size))
            yield part(int(b.first[0]), 1, packed(held.astype(np.uint16), known_n[held].astype(np.uint32), base_sum[held], score[held]))

    def part(block: int, kind: int, payload: bytes) -> pa.RecordBatch:
        return pa.RecordBatch.from_pydict({"first": pa.array([block], pa.int64()), "kind": pa.array([kind], pa.int32()), "payload": pa.array([payload], pa.binary())})

    def total(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Per block of documents: the sums of all shards. Rows come sorted by block, its documents first."""
        rows, sums = None, []
        for batch in batches:
            for kind, raw in zip(batch.column("kind").to_pylist(), batch.column("payload").to_pylist(), strict=True):
                if kind == 0:
                    if rows is not None:
                        yield done(rows, sums)
                    rows = pa.ipc.open_stream(raw).read_next_batch()
                    sums = [np.full(rows.num_rows, x) for x in fixed]
                    continue
                at, *own = unpacked(raw, np.uint16, np.uint32, np.float64, np.float64)
                for mine, more in zip(sums, own, strict=True):
                    mine[at] += more.astype(mine.dtype)
        if rows is not None:
            yield done(rows, sums)

    def done(rows: pa.RecordBatch, sums: list[np.ndarray]) -> pa.RecordBatch:
        return pa.RecordBatch.from_pydict({"doc_id": rows.column("doc_id"), "n_tokens": rows.column("n")} | {c: pa.array(v) for c, v in zip(("n_known", "base_score", "score"), sums, strict=True)})

    rows = docs.select("doc_id", F.monotonically_increasing_id().alias("uid"), text_bytes().alias("text"), F.coalesce("learned", F.lit(False)).alias("learned"))
    parts = _dealt(rows, model).mapInArrow(run, "first long, kind int, payload binary")
    schema = T.StructType([T.StructField("doc_id", docs.schema["doc_id"].dataType), T.StructField("n_tokens", T.LongType()), T.StructField("n_known", T.LongType()), T.StructField("base_score", T.DoubleType()), T.StructField("score", T.DoubleType())])
    return parts.repartition("first").sortWithinPartitions("first", "kind").mapInArrow(total, schema)


def probabilities(docs: DataFrame, model: Katz) -> DataFrame:
    """The pair model of the training texts `docs` as a table to be stored by shard: (shard, context, word, c, p) of each seen pair, and each context's
    back-off weight as p with a null word. Words are hashes; a hot context's weight stands in every shard that has some of its pairs."""
    light = model._replace(lower=None)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        blocks, own = _shard((b.filter(pa.compute.not_equal(b.column("kind"), IDS)) for b in batches), light)
        if own is None:
            return
        context = np.concatenate((own.context[own.seen], own.names))
        none = np.concatenate((np.zeros(len(own.seen), bool), np.ones(len(own.names), bool)))
        yield pa.RecordBatch.from_pydict({
            "shard": pa.array(np.full(len(context), TaskContext.get().partitionId(), np.int32)),
            "context": pa.array(context.view(np.int64)),
            "word": pa.array(np.concatenate((own.word[own.seen], own.names)).view(np.int64), mask=none),
            "c": pa.array(np.concatenate((own.c[own.seen], own.count))),
            "p": pa.array(np.concatenate((own.p, own.alpha))),
        })

    rows = docs.select(F.lit(0).alias("doc_id"), F.monotonically_increasing_id().alias("uid"), text_bytes().alias("text"), F.lit(True).alias("learned"))
    return _dealt(rows, model).mapInArrow(run, "shard int, context long, word long, c long, p double")


def score_documents(docs: DataFrame, *, held_modulus: int = 5, held: int = 1, cutoff: int = 0) -> DataFrame:
    """Learn from the documents whose fold is not `held`, score all."""
    fold = fold_of("doc_id", held_modulus)
    rows = docs.select("doc_id", "text", F.coalesce(fold != held, F.lit(False)).alias("learned"))
    model = train(rows.where("learned").select("text"), input_bytes(docs)[1], cutoff)
    return evaluate(rows, model).select("doc_id", F.coalesce(fold == held, F.lit(False)).alias("held_out"), "n_tokens", "n_known", F.lit(model.words.total).cast("long").alias("train_tokens"), "base_score", "score")
