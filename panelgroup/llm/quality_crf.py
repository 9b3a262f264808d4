"""Document quality from a linear-chain conditional random field over the lines of a text.

Every line is good or bad. Its features describe the line itself and its neighbours, and the chain rewards equal neighbours. Labels are of
documents, so training starts with a document's label for all its lines, and then lets the chain relabel the lines that it is sure of: good lines
of bad documents and bad lines of good ones (TURNS times; a line of each document keeps its label). The weights and the reward of
equal neighbours maximise the labelled lines' conditional likelihood with an L2 penalty; with chains that change their state, the reward is learned too. For a
new text, forward-backward gives each line's chance to be good, and these, weighted by line length, make the document's score.

A fit reads a bounded sample: the TRAIN_DOCS labelled documents with the least hash of their id, as far as TRAIN_BYTES of text go (parameters
train_docs, train_bytes); texts are whole. The model has a fixed number of weights. Scoring is one narrow pass over whole texts.

Defined results: null and empty texts have one empty line, which is scored like any other; documents without a label or with a null label or id
aren't learned from; without labels of both kinds, every score is the share of label 1 (0.5 with none).
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import slices, text_bytes

TRAIN_DOCS = 2000
#: Bytes of all texts that are learned from, which bounds the driver's memory.
TRAIN_BYTES = 16 << 20
#: Relabelling rounds, and how sure the chain must be of a line.
TURNS, SURE = 2, 0.9
SYMBOLS = b"#*$%&|<>@^~=+_\\{}[]"
DIGITS, UPPER, LOWER = b"0123456789", bytes(range(65, 91)), bytes(range(97, 123))
SENTENCE, COMMA, SHOUT = b".!?:;", b",", b"!"
BOILERPLATE = re.compile(b"all rights reserved|terms of|privacy policy|cookie|javascript|sign in|log in|subscribe|click here|read more|copyright|licen[sc]e")
OWN = 20
WIDTH = 3 * OWN + 1


class Model(NamedTuple):
    mean: np.ndarray
    scale: np.ndarray
    weights: np.ndarray  # of the good state
    stay: float  # reward of equal neighbours
    prior: float


def lines_of(text: bytes | None) -> list[bytes]:
    found = [x for x in (text or b"").split(b"\n") if x.strip()]
    return found or [b""]


def own_features(lines: list[bytes]) -> np.ndarray:
    """(lines, OWN): what a line looks like by itself and against the lines before it."""
    seen: set[bytes] = set()
    rows = []
    for line in lines:
        n = len(line)
        words = line.split()
        k = len(words)
        some = max(1, n)
        upper = n - len(line.translate(None, UPPER))
        lower = n - len(line.translate(None, LOWER))
        symbols = n - len(line.translate(None, SYMBOLS))
        digits = n - len(line.translate(None, DIGITS))
        marks = n - len(line.translate(None, SENTENCE))
        bars = line.count(b"|")
        kinds = len(set(words))
        longest = max(map(len, words), default=0)
        same = sum(a == b for a, b in zip(words, words[1:], strict=False))
        rows.append((
            min(n, 2000) ** 0.5, min(k, 400) ** 0.5, upper / some, symbols / some, digits / some, marks / max(1, k), line.count(COMMA) / max(1, k), line.count(SHOUT) / max(1, k), bars / max(1, k),
            kinds / max(1, k), same / max(1, k), (n - k) / max(1, k), min(longest, 60) / 10, float(line[-1:] in b".!?" and n > 0), float(line[:1].isupper()), float(line in seen), float(BOILERPLATE.search(line.lower()) is not None),
            (upper / max(1, upper + lower)) ** 2, float(k < 4), float(n == 0),
        ))
        seen.add(line)
    return np.array(rows, np.float64)


def neighbour_features(own: np.ndarray, starts: np.ndarray) -> np.ndarray:
    """Each line with the lines before and after it in its text (zeros outside), and a constant."""
    n = len(own)
    before, after = np.zeros_like(own), np.zeros_like(own)
    before[1:], after[:-1] = own[:-1], own[1:]
    before[starts] = 0
    after[np.append(starts[1:], n) - 1] = 0
    return np.concatenate((own, before, after, np.ones((n, 1))), 1)


def marginals(field: np.ndarray, starts: np.ndarray, stay: float) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Forward-backward over all texts at once, position by position from either end.

    field: log-odds of good. Returns the chance of good per line, of equal neighbours between a line and the next of its text, and the log
    normaliser per text.
    """
    n = len(field)
    lengths = np.diff(np.append(starts, n))
    order = np.argsort(-lengths, kind="stable")
    s, ls = starts[order], lengths[order]
    forward, backward = np.zeros((n, 2)), np.zeros((n, 2))
    forward[s, 1] = field[s]
    e = np.exp(stay)
    active = np.searchsorted(-ls, -np.arange(1, (ls[0] if len(ls) else 0) + 1), "right")  # texts with at least so many lines
    for t in range(1, len(active)):
        at = s[: active[t]] + t
        f = forward[at - 1]
        top = f.max(1, keepdims=True)
        x = np.exp(f - top)
        forward[at, 0] = np.log(x[:, 0] * e + x[:, 1]) + top[:, 0]
        forward[at, 1] = np.log(x[:, 1] * e + x[:, 0]) + top[:, 0] + field[at]
    ends = s + ls - 1
    for t in range(1, len(active)):
        at = ends[: active[t]] - t
        b = backward[at + 1].copy()
        b[:, 1] += field[at + 1]
        top = b.max(1, keepdims=True)
        x = np.exp(b - top)
        backward[at, 0] = np.log(x[:, 0] * e + x[:, 1]) + top[:, 0]
        backward[at, 1] = np.log(x[:, 1] * e + x[:, 0]) + top[:, 0]
    f = forward[starts + lengths - 1]
    norm = np.logaddexp(f[:, 0], f[:, 1])
    of = np.repeat(norm, lengths)
    good = np.exp(forward[:, 1] + backward[:, 1] - of)
    equal = np.zeros(n)
    if n > 1:
        inside = np.ones(n, bool)
        inside[starts + lengths - 1] = False
        i = np.flatnonzero(inside)
        equal[i] = np.exp(np.logaddexp(forward[i, 0] + backward[i + 1, 0], forward[i, 1] + field[i + 1] + backward[i + 1, 1]) + stay - of[i])
    return good, equal, norm


def fit(texts: list[bytes | None], labels: list[int], *, l2: float = 1e-3, rounds: int = 120) -> Model:
    """Gradient ascent with per-weight step sizes on the mean conditional log-likelihood of the labelled chains."""
    y = np.array(labels, np.float64)
    share = float(y.mean()) if len(y) else 0.5
    if not len(y) or share in (0.0, 1.0):
        return Model(np.zeros(WIDTH), np.ones(WIDTH), np.zeros(WIDTH), 0.0, share)
    lines = [lines_of(t) for t in texts]
    starts = np.concatenate(([0], np.cumsum([len(x) for x in lines])[:-1])).astype(np.int64)
    x = neighbour_features(np.concatenate([own_features(one) for one in lines]), starts)
    mean, scale = x.mean(0), x.std(0)
    mean[-1], scale = 0.0, np.where(scale < 1e-9, 1.0, scale)
    x = (x - mean) / scale
    lengths = np.diff(np.append(starts, len(x)))
    own = np.repeat(y, lengths)
    inner = np.ones(len(x), bool)
    inner[starts + lengths - 1] = False
    balance = np.repeat(np.where(y == 1, 0.5 / share, 0.5 / (1 - share)) / lengths, lengths)  # texts count alike, and so do both labels
    total = balance.sum()
    target, w, stay = own, np.zeros(WIDTH), 0.0
    for turn in range(TURNS + 1):
        if turn:
            target = relabelled(own, marginals(x @ w, starts, stay)[0], starts)
        alike = np.append(target[1:] == target[:-1], False)
        m, v = np.zeros(WIDTH + 1), np.zeros(WIDTH + 1)
        for t in range(1, rounds // (TURNS + 1) + 1):
            good, equal, _ = marginals(x @ w, starts, stay)
            g = np.append(x.T @ (balance * (target - good)) / total - l2 * w, (balance * inner * (alike - equal)).sum() / total - l2 * stay)
            m, v = 0.9 * m + 0.1 * g, 0.999 * v + 0.001 * g * g
            step = 0.05 * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.999**t)) + 1e-8)
            w, stay = w + step[:-1], stay + float(step[-1])
    return Model(mean, scale, w, stay, share)


def relabelled(own: np.ndarray, good: np.ndarray, starts: np.ndarray) -> np.ndarray:
    """Labels of lines: the text's, but for lines that the chain is sure are otherwise; the line that fits the text's label best keeps it."""
    fits = np.where(own == 1, good, 1 - good)
    flip = fits < 1 - SURE
    best = np.maximum.reduceat(fits, starts)
    flip &= fits < np.repeat(best, np.diff(np.append(starts, len(own))))
    return np.where(flip, 1 - own, own)


def score_texts(texts: list[bytes | None], model: Model) -> np.ndarray:
    lines = [lines_of(t) for t in texts]
    if not lines:
        return np.zeros(0)
    counts = np.array([len(x) for x in lines])
    starts = np.concatenate(([0], np.cumsum(counts)[:-1])).astype(np.int64)
    if not model.weights.any():
        return np.full(len(texts), model.prior)
    x = neighbour_features(np.concatenate([own_features(one) for one in lines]), starts)
    good, _, _ = marginals(((x - model.mean) / model.scale) @ model.weights, starts, model.stay)
    length = np.array([max(1, len(line)) for one in lines for line in one], np.float64)
    return np.clip(np.add.reduceat(good * length, starts) / np.add.reduceat(length, starts), 0.0, 1.0)


def train(docs: DataFrame, labels: DataFrame, *, train_docs: int = TRAIN_DOCS, train_bytes: int = TRAIN_BYTES) -> Model:
    """docs (doc_id, text), labels (doc_id, quality): the caller picks which rows may be learned from. With repeated ids or labels, the largest label and
    every text count."""
    order = F.struct(F.xxhash64("doc_id"), "doc_id")
    chosen = labels.where("doc_id is not null and quality in (0, 1)").groupBy("doc_id").agg(F.max("quality").alias("quality")).orderBy(F.xxhash64("doc_id"), "doc_id").limit(train_docs)
    sizes = docs.select("doc_id", F.coalesce(F.octet_length("text"), F.lit(0)).alias("bytes")).join(F.broadcast(chosen), "doc_id").groupBy("doc_id").agg(F.max("quality").alias("quality"), F.sum("bytes").alias("bytes"))  # at most train_docs rows
    reached = F.sum("bytes").over(Window.orderBy(order).rowsBetween(Window.unboundedPreceding, 0))
    fits = sizes.withColumn("reached", reached).where(F.col("reached") <= train_bytes).select("doc_id", "quality")
    rows = sorted(docs.select("doc_id", text_bytes().alias("text")).join(F.broadcast(fits), "doc_id").collect(), key=lambda r: (r["doc_id"], r["text"] or b""))
    return fit([bytes(r["text"] or b"") for r in rows], [int(r["quality"]) for r in rows])


def score(docs: DataFrame, model: Model) -> DataFrame:
    """doc_id, score (length-weighted chance of good lines)."""
    shared = docs.sparkSession.sparkContext.broadcast(tuple(model))  # WIDTH weights
    schema = T.StructType([T.StructField("doc_id", docs.schema["doc_id"].dataType), T.StructField("score", T.DoubleType())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = Model(*shared.value)
        for whole in batches:
            for batch in slices(whole, most_bytes=1 << 19):
                yield pa.RecordBatch.from_pydict({"doc_id": batch.column("doc_id"), "score": pa.array(score_texts(batch.column("text").to_pylist(), own), pa.float64())})

    return docs.select("doc_id", text_bytes().alias("text")).mapInArrow(run, schema)
