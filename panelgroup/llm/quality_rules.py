"""Line-first quality rules: rules judge every line, failing lines go, then the document must have kept enough.

Line rules (a line fails if one holds):
  navigation   at least 3 separators of menus and paths and at least one for every 4 words
  boilerplate  it holds a fixed phrase of menus, consent banners, notices or licences in one of four languages
  links        at least half of its words are addresses
  symbols      over 0.2 of its characters are of the symbol set
  digits       over half of its characters besides white space are digits, 12 digits or more
  code         it has two braces or more, or ends like a statement
  shouting     over 0.6 of its cased letters are capitals, in 8 words or more
  repeats      the line has 10 words or more and under a third of them are distinct
  cut          it ends in an ellipsis
  punctuation  6 words or more, but no sentence mark in it at all
A document is kept if it passes the base rules and its failing lines hold at most `max_lost` of its word characters.

Everything is computed from one text alone: a narrow pass, no shuffle. Defined results: null and empty texts have no words and
fail the base rules; very long texts are processed whole, in a slice of their own.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import slices, text_bytes

SYMBOLS = b"#*$%&|<>"
DROP_SYMBOLS = bytes(SYMBOLS)
CONTINUATION = bytes(range(0x80, 0xC0))
#: Fixed phrases, in lower case: English, French, German, Spanish.
PHRASES = (
    "all rights reserved", "terms of use", "terms of service", "terms and conditions", "privacy policy", "cookie policy", "accept cookies", "use of cookies", "uses cookies", "enable javascript", "sign in", "log in", "sign up", "subscribe now",
    "subscribe to", "click here", "read more", "back to top", "skip to content", "lorem ipsum", "licensed under the", "released under the", "without warranty", "permission is hereby granted", "copyright (c)",
    "tous droits réservés", "conditions d'utilisation", "politique de confidentialité", "accepter les cookies", "utilise des cookies", "mentions légales", "se connecter", "s'abonner", "cliquez ici", "lire la suite", "en savoir plus", "haut de page",
    "alle rechte vorbehalten", "nutzungsbedingungen", "datenschutzerklärung", "cookies akzeptieren", "verwendet cookies", "impressum", "jetzt anmelden", "newsletter abonnieren", "hier klicken", "weiterlesen", "mehr erfahren", "nach oben",
    "todos los derechos reservados", "condiciones de uso", "política de privacidad", "aceptar cookies", "utiliza cookies", "aviso legal", "iniciar sesión", "suscríbete", "haga clic aquí", "leer más", "volver arriba",
)
BOILERPLATE = re.compile("|".join(map(re.escape, PHRASES)).encode())
BARS = re.compile("\\||»|›|·|•|→|::| > ".encode())
SENTENCE = re.compile("""[.!?:;"]|…|”|»|。|！|？""".encode())
ADDRESS = re.compile(rb"(?:https?://|www\.)\S+|[^\s@]+@[^\s@]+\.[a-z]+", re.IGNORECASE)
STATEMENT = re.compile(rb"[)\w]\s*;\s*$|=>|\(\)\s*\{")
DIGITS = b"0123456789"
LINE_RULES = ("navigation", "boilerplate", "links", "symbols", "digits", "code", "shouting", "repeats", "cut", "punctuation")


def line_fails(line: bytes, words: list[bytes]) -> str | None:
    """The first rule that the line breaks."""
    n = len(words)
    bars = len(BARS.findall(line))
    if bars >= 3 and 4 * bars >= n:
        return "navigation"
    if BOILERPLATE.search(line.lower() if line.isascii() else line.decode("utf-8", "replace").lower().encode()):
        return "boilerplate"
    if (b"://" in line or b"www." in line or b"@" in line) and 2 * sum(ADDRESS.match(w) is not None for w in words) >= n:
        return "links"
    if 5 * (len(line) - len(line.translate(None, DROP_SYMBOLS))) > len(line):
        return "symbols"
    digits = len(line) - len(line.translate(None, DIGITS))
    if digits >= 12 and 2 * digits > sum(map(len, words)):
        return "digits"
    if line.count(b"{") + line.count(b"}") >= 2 or STATEMENT.search(line):
        return "code"
    if n >= 8:
        text = line.decode("utf-8", "replace")
        upper = sum(map(str.isupper, text))
        if upper > 0.6 * max(1, sum(map(str.isalpha, text))):
            return "shouting"
    if n >= 10 and 3 * len(set(words)) < n:
        return "repeats"
    if line.rstrip().endswith((b"...", "…".encode())):
        return "cut"
    if n >= 6 and not SENTENCE.search(line):
        return "punctuation"
    return None


def repeated_window_words(words: list[bytes], width: int = 8) -> int:
    """Words that lie in a window of `width` words that the text holds twice or more."""
    n = len(words)
    if n <= width:
        return 0
    codes: dict[bytes, int] = {}
    rank = np.array([codes.setdefault(w, len(codes)) for w in words], np.int64)
    if len(codes) == n:
        return 0
    step = 1
    while step < width:  # ranks of windows of twice the length: exact, by pairs of ranks
        pair = rank[:-step] * (int(rank.max()) + 1) + rank[step:]
        _, rank = np.unique(pair, return_inverse=True)
        if rank.size and int(rank.max()) + 1 == rank.size:
            return 0
        step *= 2
    hit = np.bincount(rank)[rank] > 1
    turns = np.zeros(n + 1, np.int32)
    turns[:-width][hit] += 1 if n >= width else 0
    np.add.at(turns, np.flatnonzero(hit) + width, -1)
    return int((np.cumsum(turns)[:n] > 0).sum())


def judge(text: bytes | None, max_lost: float) -> tuple:
    text = text or b""
    words = text.split()
    n = len(words)
    joined = b"".join(words)
    word_chars = len(joined.translate(None, CONTINUATION))
    n_symbols = len(joined) - len(joined.translate(None, DROP_SYMBOLS))
    seen: set[bytes] = set()
    n_dup = lost = n_failed = 0
    kept: list[bytes] = []
    for line in text.split(b"\n"):
        own = line.split()
        if not own:
            kept.append(line)
            continue
        if line in seen:
            n_dup += 1
        seen.add(line)
        if line_fails(line, own):
            n_failed += 1
            lost += len(b"".join(own).translate(None, CONTINUATION))
        else:
            kept.append(line)
    n_repeat = repeated_window_words(words)
    failed = n < 20 or 100 * n_repeat > 30 * n
    return n, word_chars, n_symbols, n_dup, n_repeat, failed, not failed and lost <= max_lost * word_chars, n_failed, lost, b"\n".join(kept)


def assess(docs: DataFrame, *, max_lost: float = 0.3, with_text: bool = False) -> DataFrame:
    """One row per document: counts, base_failed, kept, n_failed_lines, lost_chars and, on demand, the cleaned text."""
    names = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "n_failed_lines", "lost_chars"]
    kinds = ["long"] * 5 + ["boolean"] * 2 + ["long"] * 2
    fields = [T.StructField("doc_id", docs.schema["doc_id"].dataType), *[T.StructField(c, T.BooleanType() if k == "boolean" else T.LongType()) for c, k in zip(names, kinds, strict=True)]]
    schema = T.StructType(fields + [T.StructField("clean_text", T.BinaryType())] * with_text)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in slices(whole):
                columns = list(zip(*(judge(t, max_lost) for t in batch.column("text").to_pylist()), strict=True)) or [()] * 10
                out = {"doc_id": batch.column("doc_id")} | {c: pa.array(columns[i], pa.bool_() if kinds[i] == "boolean" else pa.int64()) for i, c in enumerate(names)}
                yield pa.RecordBatch.from_pydict(out | ({"clean_text": pa.array(columns[9], pa.binary())} if with_text else {}))

    out = docs.select("doc_id", text_bytes().alias("text")).mapInArrow(run, schema)
    return out.withColumn("clean_text", F.col("clean_text").cast("string")) if with_text else out
