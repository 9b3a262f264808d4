"""Benchmark decontamination with a generalised suffix automaton over the words of all test items.

The automaton is built once per shard of items on the driver, broadcast, and streamed by every task over the
words of its documents; it tracks the longest suffix that occurs in some item. A word is hit if it lies
in an occurrence of a window: `window` consecutive item words, or a whole item that is shorter.

Test sets don't grow with the corpus; still, no automaton covers more than SHARD_WORDS item words. Larger
sets are split by item hash into more automata, which the documents pass one after the other (no shuffle),
so a task holds one automaton at a time.

Defined results: a null or empty text has no words and no hits; items with null text, null id or no word are
no items; rows that repeat are treated alike; other columns pass through untouched.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import slices, text_bytes

SHARD_WORDS = 2_000_000
#: Bytes that are no part of a word become spaces; A-Z become a-z; bytes of multi-byte characters stay.
WORD_TABLE = bytes(b if 48 <= b <= 57 or 97 <= b <= 122 or b >= 128 else b + 32 if 65 <= b <= 90 else 32 for b in range(256))


def words_of(text: bytes | None) -> list[bytes]:
    return text.translate(WORD_TABLE).split() if text else []


class ItemAutomaton:
    """Minimal automaton of all factors of a set of word sequences, with what each match length implies."""

    def __init__(self, items: list[tuple[str, list[bytes]]], window: int):
        self.window = window
        self.vocabulary: dict[bytes, int] = {}
        self.edges: list[dict[int, int]] = [{}]
        self.suffix, self.longest = [-1], [0]
        coded = [(name, [self.vocabulary.setdefault(w, len(self.vocabulary)) for w in ws]) for name, ws in items if ws]
        for _, ws in coded:
            state = 0
            for w in ws:
                state = self._grow(state, w)
        self.holders: dict[int, set[str]] = {}
        self.whole: dict[int, list[tuple[int, str]]] = {}
        for name, ws in coded:
            state = 0
            for at, w in enumerate(ws, 1):
                state = self.edges[state][w]
                if at >= window:
                    self.holders.setdefault(self.cut(state), set()).add(name)
            if len(ws) < window:
                self.whole.setdefault(state, []).append((len(ws), name))
        self.least = min([window, *(len(ws) for _, ws in coded)]) if coded else 0
        # a whole short item also ends wherever a longer match ends with it
        self.ends: list[list[tuple[int, str]]] = [[] for _ in self.edges]
        if self.whole:
            for state in sorted(range(len(self.edges)), key=self.longest.__getitem__):
                up = self.ends[self.suffix[state]] if state else []
                own = self.whole.get(state)
                self.ends[state] = up + own if own else up

    def _grow(self, last: int, w: int) -> int:
        at = self.edges[last].get(w)
        if at is not None:
            return at if self.longest[at] == self.longest[last] + 1 else self._split(last, w, at)
        new = self._state({}, self.longest[last] + 1)
        while last >= 0 and w not in self.edges[last]:
            self.edges[last][w] = new
            last = self.suffix[last]
        if last < 0:
            self.suffix[new] = 0
        else:
            at = self.edges[last][w]
            self.suffix[new] = at if self.longest[at] == self.longest[last] + 1 else self._split(last, w, at)
        return new

    def _state(self, edges: dict[int, int], longest: int) -> int:
        self.edges.append(edges)
        self.longest.append(longest)
        self.suffix.append(0)
        return len(self.edges) - 1

    def _split(self, last: int, w: int, at: int) -> int:
        """A copy of state `at` that stands for its shorter members only."""
        copy = self._state(dict(self.edges[at]), self.longest[last] + 1)
        self.suffix[copy], self.suffix[at] = self.suffix[at], copy
        while last >= 0 and self.edges[last].get(w) == at:
            self.edges[last][w] = copy
            last = self.suffix[last]
        return copy

    def cut(self, state: int) -> int:
        """The state of the last `window` words of a match that ends in `state`."""
        while self.longest[self.suffix[state]] >= self.window:
            state = self.suffix[state]
        return state

    def scan(self, words: list[bytes]) -> tuple[list[tuple[int, int]], set[str], int]:
        """Hit word spans (start, end; merged), names of the items found, longest match in words."""
        if not self.least or len(words) < self.least:
            return [], set(), 0
        code = self.vocabulary.get
        ids = [code(w, -1) for w in words]
        known = np.zeros(len(ids) + 2, np.int8)
        known[1:-1] = np.array(ids) >= 0
        turns = np.flatnonzero(np.diff(known))
        spans: list[tuple[int, int]] = []
        names: set[str] = set()
        top = 0
        for start, end in turns.reshape(-1, 2).tolist():
            if end - start >= self.least:
                top = max(top, self._run(ids, start, end, spans, names))
        return spans, names, top

    def _run(self, ids: list[int], start: int, end: int, spans: list[tuple[int, int]], names: set[str]) -> int:
        edges, suffix, longest, window, ends = self.edges, self.suffix, self.longest, self.window, self.ends
        state = length = top = 0
        for i in range(start, end):
            w = ids[i]
            to = edges[state].get(w)
            while to is None and state:
                state = suffix[state]
                length = longest[state]
                to = edges[state].get(w)
            if to is None:
                continue
            state, length = to, length + 1
            hit = 0
            if length >= window:
                hit = window
                names |= self.holders[self.cut(state)]
            for m, name in ends[state]:
                if m <= length:
                    names.add(name)
                    hit = max(hit, m)
            top = max(top, length)
            if hit:
                a, b = i + 1 - hit, i + 1
                while spans and spans[-1][1] >= a:
                    a = min(a, spans.pop()[0])
                spans.append((a, b))
        return top


def merged(spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    out: list[tuple[int, int]] = []
    for a, b in sorted(spans):
        if out and a <= out[-1][1]:
            out[-1] = (out[-1][0], max(b, out[-1][1]))
        else:
            out.append((a, b))
    return out


def cut_spans(text: bytes, spans: list[tuple[int, int]]) -> bytes:
    """The text without the words of the spans and what stands between them; a line break marks each cut."""
    plain = text.translate(WORD_TABLE)
    edges, at = [], 0
    for w in plain.split():
        at = plain.index(w, at)
        edges.append((at, at + len(w)))
        at += len(w)
    out, last = [], 0
    for a, b in spans:
        out.append(text[last : edges[a][0]].rstrip(b" "))
        last = edges[b - 1][1]
    out.append(text[last:])
    return b"\n".join(x for x in out if x.strip())


def item_shards(items: DataFrame, shard_words: int = SHARD_WORDS) -> list[DataFrame]:
    n = items.agg(F.sum(F.size(F.split("text", "[^0-9A-Za-z]+"))).alias("n")).first()["n"] or 0
    shards = max(1, -(-int(n) // shard_words))
    own = items.where("text is not null and item_id is not null")
    return [own.where(F.pmod(F.xxhash64(F.col("item_id").cast("string")), F.lit(shards)) == i) for i in range(shards)]


SPANS = T.ArrayType(T.StructType([T.StructField("a", T.IntegerType()), T.StructField("b", T.IntegerType())]))
ARROW_SPANS = pa.list_(pa.struct([("a", pa.int32()), ("b", pa.int32())]))


def shared_items(items: DataFrame, shard_words: int) -> list:
    """A broadcast for each shard; none holds more than about shard_words words of a test set."""
    context = items.sparkSession.sparkContext
    rows = lambda shard: sorted((str(r["id"]), bytes(r["text"])) for r in shard.select(F.col("item_id").cast("string").alias("id"), text_bytes().alias("text")).collect())
    return [context.broadcast(rows(shard)) for shard in item_shards(items, shard_words)]


def automaton_of(shared, window: int) -> ItemAutomaton:
    return ItemAutomaton([(name, words_of(text)) for name, text in shared.value], window)


def find_contamination(docs: DataFrame, items: DataFrame, *, window: int = 10, shard_words: int = SHARD_WORDS) -> DataFrame:
    """doc_id, n_words, hit spans in words (spans array<struct<a,b>>, disjoint, end exclusive), names of the items found
    (items array<string>) and the longest match in words (longest)."""
    own = T.StructType([T.StructField("doc_id", docs.schema["doc_id"].dataType), T.StructField("n_words", T.LongType()), T.StructField("spans", SPANS), T.StructField("items", T.ArrayType(T.StringType())), T.StructField("longest", T.IntegerType())])
    state = docs.select("doc_id", text_bytes().alias("text"))
    shards = shared_items(items, shard_words)
    for k, shared in enumerate(shards):
        last = k == len(shards) - 1
        state = state.mapInArrow(_scanner(shared, window, last), own if last else T.StructType([*own, T.StructField("text", T.BinaryType())]))
    return state


def _scanner(shared, window: int, last: bool):
    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        automaton = automaton_of(shared, window)
        for whole in batches:
            for batch in slices(whole):
                n = batch.num_rows
                before = [batch.column(c).to_pylist() for c in ("spans", "items", "longest")] if "spans" in batch.schema.names else [[[]] * n, [[]] * n, [0] * n]
                n_words, spans, names, tops = [], [], [], []
                for text, s, i, top in zip(batch.column("text").to_pylist(), *before, strict=True):
                    words = words_of(text)
                    found, own, most = automaton.scan(words)
                    n_words.append(len(words))
                    spans.append([{"a": a, "b": b} for a, b in merged([(x["a"], x["b"]) for x in s] + found)])
                    names.append(sorted(own.union(i)))
                    tops.append(max(top, most))
                out = {"doc_id": batch.column("doc_id"), "n_words": pa.array(n_words, pa.int64()), "spans": pa.array(spans, ARROW_SPANS), "items": pa.array(names, pa.list_(pa.string())), "longest": pa.array(tops, pa.int32())}
                yield pa.RecordBatch.from_pydict(out if last else out | {"text": batch.column("text")})

    return scan


def decontaminate(docs: DataFrame, items: DataFrame, *, window: int = 10, max_span: int = 0, max_coverage: float = 0.5, shard_words: int = SHARD_WORDS) -> DataFrame:
    """Cut hit spans of over max_span words; drop documents of which over max_coverage of the words are hit.

    A cut may join words into a new occurrence, so a text is scanned again until nothing is left to cut. Returns the
    columns of docs; n_chars, if there, follows the new text.
    """
    names, shards = docs.columns, shared_items(items, shard_words)
    schema = T.StructType([T.StructField(f.name, T.BinaryType() if f.name == "text" else f.dataType) for f in docs.schema])

    def clean(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        automata = [automaton_of(shared, window) for shared in shards]
        for whole in batches:
            for batch in slices(whole):
                done = [cleaned(text, automata, max_span, max_coverage) for text in batch.column("text").to_pylist()]
                columns = [pa.array([text for text, _ in done], pa.binary()) if c == "text" else batch.column(k) for k, c in enumerate(batch.schema.names)]
                yield pa.RecordBatch.from_arrays(columns, names=batch.schema.names).filter(pa.array([keep for _, keep in done], pa.bool_()))

    out = docs.select(*[text_bytes().alias("text") if c == "text" else F.col(f"`{c}`") for c in names]).mapInArrow(clean, schema)
    return out.select(*[restored(c, docs) for c in names])


def restored(name: str, docs: DataFrame) -> F.Column:
    text = F.col("text").cast("string")
    if name == "n_chars":
        return F.length(text).cast(docs.schema[name].dataType).alias(name)
    return text.alias("text") if name == "text" else F.col(f"`{name}`")


def cleaned(text: bytes | None, automata: list[ItemAutomaton], max_span: int, max_coverage: float) -> tuple[bytes | None, bool]:
    first = True
    while text:
        words = words_of(text)
        spans = merged([s for a in automata for s in a.scan(words)[0]])
        if first and sum(b - a for a, b in spans) > max_coverage * len(words):
            return text, False
        spans = [(a, b) for a, b in spans if b - a > max_span]
        if not spans:
            break
        text, first = cut_spans(text, spans), False
    return text, True
