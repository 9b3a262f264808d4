"""Language identification as inference of a mixture.

Training counts hashed byte trigrams per language over all training texts (no sample). For a document, expectation-maximisation
estimates how much of its trigrams each language explains; starting from all languages, the one with
the least share is dropped as long as the penalised likelihood (log likelihood less half log(trigrams) per language) does not fall.
The prediction is the language with the largest share of the selected set, the score is that share.

The model has BUCKETS x languages numbers whatever the corpus; LANGUAGES_MOST bounds it, and more languages are refused.

Defined results: null texts and texts without a letter are `und` with score 0; if nothing could be learned, so is every text; ties go to
the language first in order; rows with null language or null id aren't learned from.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import slices, text_bytes

BUCKETS = 1 << 16
LANGUAGES_MOST = 256
#: A-Z are lowered; all other ASCII that is no letter is one class.
LETTER_TABLE = bytes(b if b >= 128 or 97 <= b <= 122 else b + 32 if 65 <= b <= 90 else 32 for b in range(256))
SMOOTHING = 0.5


def trigrams(text: bytes) -> np.ndarray:
    """Bucket of each trigram; runs of non-letters count as one."""
    data = np.frombuffer(b" " + b" ".join(text.translate(LETTER_TABLE).split()) + b" ", np.uint8).astype(np.uint32)
    if len(data) < 3:
        return np.zeros(0, np.uint16)
    code = data[:-2] | data[1:-1] << 8 | data[2:] << 16
    return ((code * np.uint32(2654435761)) >> np.uint32(16)).astype(np.uint16)


def has_letter(text: bytes | None) -> bool:
    if not text:
        return False
    return bool(text.translate(LETTER_TABLE, bytes(range(128, 256))).strip()) or any(map(str.isalpha, text.decode("utf-8", "replace")))


def train(docs: DataFrame) -> tuple[list[str], np.ndarray]:
    """docs (text, lang) -> languages in order, probabilities (BUCKETS, languages)."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        totals: dict[str, np.ndarray] = {}
        for batch in batches:
            for text, lang in zip(batch.column("text").to_pylist(), batch.column("lang").to_pylist(), strict=True):
                grams = trigrams(text)
                if lang not in totals:
                    totals[lang] = np.zeros(BUCKETS, np.int64)
                if len(grams) > 20_000:
                    totals[lang] += np.bincount(grams, minlength=BUCKETS)
                else:
                    own, n = distinct(grams)
                    totals[lang][own] += n
        for lang, c in totals.items():
            at = np.flatnonzero(c)
            yield pa.RecordBatch.from_pydict({"lang": pa.array([lang] * len(at), pa.string()), "bucket": pa.array(at, pa.int32()), "n": pa.array(c[at], pa.int64())})

    rows = docs.where("text is not null and lang is not null").select(text_bytes().alias("text"), "lang")
    counts = rows.mapInArrow(count, "lang string, bucket int, n long").groupBy("lang", "bucket").agg(F.sum("n").alias("n"))
    found = counts.groupBy("lang").agg(F.sort_array(F.collect_list(F.struct("bucket", "n"))).alias("c"))  # at most BUCKETS rows a language
    rows = found.orderBy("lang").limit(LANGUAGES_MOST + 1).collect()
    if len(rows) > LANGUAGES_MOST:
        raise ValueError(f"over {LANGUAGES_MOST} languages")
    languages = [r["lang"] for r in rows]
    model = np.full((BUCKETS, len(rows)), SMOOTHING)
    for k, r in enumerate(rows):
        pairs = np.array([(x["bucket"], x["n"]) for x in r["c"]], np.int64).reshape(-1, 2)
        model[pairs[:, 0], k] += pairs[:, 1]
    return languages, (model / model.sum(0)).astype(np.float32) if languages else model


def distinct(grams: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    ordered = np.sort(grams, kind="stable")  # a radix sort for 16 bits
    starts = np.flatnonzero(np.concatenate(([True], ordered[1:] != ordered[:-1]))) if len(ordered) else np.zeros(0, np.int64)
    return ordered[starts], np.diff(np.append(starts, len(ordered)))


def infer(texts: list[bytes], model: np.ndarray, rounds: int = 8) -> np.ndarray:
    """Shares (texts, languages) of the selected languages; zeros for a text without trigrams."""
    k = model.shape[1]
    parts = [distinct(trigrams(t)) for t in texts]
    sizes = np.array([len(g) for g, _ in parts])
    shares = np.zeros((len(texts), k))
    full = np.flatnonzero(sizes)
    if not full.size:
        return shares
    p = model[np.concatenate([parts[i][0] for i in full])].astype(np.float64)
    c = np.concatenate([parts[i][1] for i in full]).astype(np.float64)
    begin = np.concatenate(([0], np.cumsum(sizes[full])[:-1]))
    owner = np.repeat(np.arange(len(full)), sizes[full])
    total = np.add.reduceat(c, begin)

    def fit(pi: np.ndarray, entries: np.ndarray | slice, own: np.ndarray, start: np.ndarray, n: np.ndarray, turns: int) -> tuple[np.ndarray, np.ndarray]:
        pe, ce = p[entries], c[entries]
        for _ in range(turns):
            mix = pe * pi[own]
            pi = np.add.reduceat(mix * (ce / mix.sum(1))[:, None], start) / n[:, None]
        return pi, np.add.reduceat(ce * np.log((pe * pi[own]).sum(1)), start)

    pi, value = fit(np.full((len(full), k), 1 / k), slice(None), owner, begin, total, rounds)
    active = np.ones((len(full), k), bool)
    open_docs = np.arange(len(full)) if k > 1 else np.zeros(0, np.int64)
    charge = 0.5 * np.log(total + 1)
    while open_docs.size:  # at most k - 1 turns
        trial = np.where(active[open_docs], pi[open_docs], np.inf)
        drop = trial.argmin(1)
        start_pi = pi[open_docs].copy()
        start_pi[np.arange(len(open_docs)), drop] = 0
        start_pi = np.maximum(start_pi, 1e-6) * active[open_docs]
        start_pi[np.arange(len(open_docs)), drop] = 0
        start_pi /= start_pi.sum(1, keepdims=True)
        picked = np.zeros(len(full), bool)
        picked[open_docs] = True
        entries = np.flatnonzero(picked[owner])
        lengths = sizes[full][open_docs]
        start = np.concatenate(([0], np.cumsum(lengths)[:-1]))
        new, val = fit(start_pi, entries, np.repeat(np.arange(len(open_docs)), lengths), start, total[open_docs], 3)
        better = val >= value[open_docs] - charge[open_docs]
        won = open_docs[better]
        active[won, drop[better]] = False
        pi[won], value[won] = new[better], val[better]
        open_docs = won[active[won].sum(1) > 1]
    shares[full] = np.where(active, pi, 0)
    return shares / np.maximum(shares.sum(1, keepdims=True), 1e-300)


def predict(docs: DataFrame, languages: list[str], model: np.ndarray) -> DataFrame:
    """doc_id, lang_pred, score, and the shares of the selected languages (mixture map<string,double>)."""
    shared = docs.sparkSession.sparkContext.broadcast((languages, model))  # BUCKETS x LANGUAGES_MOST at most
    schema = T.StructType([T.StructField("doc_id", docs.schema["doc_id"].dataType), T.StructField("lang_pred", T.StringType()), T.StructField("score", T.DoubleType()), T.StructField("mixture", T.MapType(T.StringType(), T.DoubleType()))])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in slices(whole, most_bytes=1 << 18):
                found = label(batch.column("text").to_pylist(), *shared.value)
                yield pa.RecordBatch.from_pydict({"doc_id": batch.column("doc_id"), "lang_pred": pa.array([x[0] for x in found], pa.string()), "score": pa.array([x[1] for x in found], pa.float64()), "mixture": pa.array([x[2] for x in found], pa.map_(pa.string(), pa.float64()))})

    return docs.select("doc_id", text_bytes().alias("text")).mapInArrow(run, schema)


def label(texts: list[bytes | None], languages: list[str], model: np.ndarray) -> list[tuple[str, float, list]]:
    if not languages:
        return [("und", 0.0, []) for _ in texts]
    shares = infer([t or b"" for t in texts], model)
    out = []
    for text, share in zip(texts, shares, strict=True):
        best = int(share.argmax())
        if share[best] <= 0 or not has_letter(text):
            out.append(("und", 0.0, []))
        else:
            out.append((languages[best], min(1.0, float(share[best])), [(languages[i], float(share[i])) for i in np.flatnonzero(share)]))
    return out


def keep_identified(docs: DataFrame, languages: list[str], model: np.ndarray, *, least_share: float = 0.3) -> DataFrame:
    """The documents with a language that explains at least least_share of the text; a narrow filter that keeps all columns."""
    shared = docs.sparkSession.sparkContext.broadcast((languages, model))
    at = docs.columns.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in slices(whole, "text", 1 << 18):
                found = label([None if t is None else t.encode() for t in batch.column(at).to_pylist()], *shared.value)
                yield batch.filter(pa.array([x[0] != "und" and x[1] >= least_share for x in found], pa.bool_()))

    return docs.mapInArrow(run, docs.schema)
