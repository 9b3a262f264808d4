"""BPE encoding and decoding with content-defined chunk reuse.

A rolling hash over the bytes cuts every text where the content says so, thus equal passages fall into equal chunks wherever
they stand. A task encodes a chunk whole the first time it meets it, whatever document holds it, and then reuses its ids.

A cut can fall inside a word, so the ids at both ends of a chunk may be others than in the text. Where a chunk's ids are certain is found by
encoding its end (its start) by itself, from a white space on: if that gives exactly the ids with which the chunk ends, these are cut off;
else the end grows by another piece and is encoded again until they agree. The open ends of two neighbours are then joined and
encoded anew; a chunk without white space is all open end, so the repair grows over further chunks until both its sides stand
at white space. The tokenizer treats white-space-delimited pieces independently (checked in its file; else texts are encoded whole).

The memories of chunks and of repairs are bounded in bytes and start afresh when full, and no text crosses the network: encoding is a
narrow pass. The price is that a chunk is encoded once in a task, not once in the cluster; a cluster-wide table of chunks would need
the whole text to be shuffled.

Defined results: null texts count as empty, and have no ids; the rest holds for texts of any length.
"""

from __future__ import annotations

import hashlib
import json
import os
import unicodedata
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from .common import slices, text_bytes

#: Mean chunk length in bytes is 2 ** CUT_BITS beyond the least length, MOST the largest.
CUT_BITS, LEAST, MOST, REACH = 9, 64, 4096, 16
#: About as many bytes are kept of chunks, and of ends and repairs, ids and Python's own share included.
MEMORY = 32 << 20
#: Characters that one call of the library encodes.
CALL_CHARS = 1 << 18
_GEAR = np.random.default_rng(20240229).integers(0, 1 << 63, 256, dtype=np.uint64)


def cut_points(text: bytes) -> list[int]:
    """Ends of the chunks: where the rolling hash of the last REACH bytes has zeros on top; never inside a character."""
    n = len(text)
    if n <= LEAST:
        return [n] if n else []
    data = np.frombuffer(text, np.uint8)
    h = _GEAR[data]
    step = 1
    while step < REACH:  # h[i] = sum of gear[byte i-j] << j over the last REACH bytes
        nxt = h.copy()
        nxt[step:] += h[:-step] << np.uint64(step)
        h = nxt
        step *= 2
    at = np.flatnonzero((h >> np.uint64(REACH - CUT_BITS)) & np.uint64((1 << CUT_BITS) - 1) == 0) + 1
    at = at[(at < n)]
    at = at[(data[at] & 0xC0) != 0x80] if at.size else at
    out, last = [], 0
    for p in [*at.tolist(), n]:
        while p - last > MOST:  # content without a cut, such as one short period repeated
            last += MOST
            while data[last] & 0xC0 == 0x80:
                last -= 1
            out.append(last)
        if p - last >= LEAST or p == n:
            out.append(p)
            last = p
    return out


class ChunkCoder:
    """Encodes texts by chunks that are kept; ids are packed 32-bit integers until a document is complete."""

    def __init__(self, path: str, memory: int = MEMORY):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"  # a task has one core
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.tokenizer.no_truncation()
        self.tokenizer.no_padding()
        spec = json.loads(self.tokenizer.to_str())
        #: Pieces between white space are independent if a pre-tokenizer drops white space and nothing later joins pieces.
        self.separable = spec.get("decoder") is None and (spec.get("model") or {}).get("end_of_word_suffix") == "</w>" and "[^\\s" in json.dumps(spec.get("pre_tokenizer") or {}).replace("\\\\", "\\")
        self.lighter = self._lighter(spec)
        n = self.tokenizer.get_vocab_size(with_added_tokens=True)
        self.names = [self.tokenizer.id_to_token(i) or "" for i in range(n)]
        self.numbers = [str(i) for i in range(n)]
        self.memory = memory
        self.chunks: dict[bytes, tuple] = {}
        self.chunk_bytes = 0
        self.pieces: dict[bytes, bytes] = {}
        self.piece_bytes = 0
        self.reused = self.encoded = self.repaired = 0

    def whole(self, text: str) -> tuple[list[int], str]:
        ids = self.tokenizer.encode(text, add_special_tokens=False).ids
        return ids, self.tokenizer.decode(ids, skip_special_tokens=False)

    def _lighter(self, spec: dict) -> tuple | None:
        """The tokenizer without the normalising steps that change nothing: for texts in ASCII (in lower case), and for texts that are composed already.

        White space never reaches a token here, so how it is normalised doesn't matter; texts that may hold an added token go to the whole tokenizer.
        """
        steps = (spec.get("normalizer") or {}).get("normalizers") or []
        if not self.separable or [x["type"] for x in steps] != ["NFC", "Replace", "Lowercase"] or steps[1]["pattern"] != {"Regex": "\\s+"} or any(not x["content"].startswith("<|") for x in spec["added_tokens"]):
            return None
        from tokenizers import Tokenizer

        return tuple(Tokenizer.from_str(json.dumps(spec | {"normalizer": n})) for n in (None, {"type": "Lowercase"}))

    def _encoded(self, texts: list[bytes]) -> list[bytes]:
        """Ids of each text as packed 32-bit integers, by a call of the library for each kind of text."""
        kinds: tuple[list, ...] = ([], [], [])
        for i, t in enumerate(texts):
            if self.lighter is None or b"<|" in t:
                kinds[2].append((i, t.decode("utf-8", "replace")))
            elif t.isascii():
                kinds[0].append((i, t.lower().decode()))
            else:
                text = t.decode("utf-8", "replace")
                kinds[1 if unicodedata.is_normalized("NFC", text) else 2].append((i, text))
        out: list[bytes] = [b""] * len(texts)
        for some, tokenizer in zip(kinds, (*(self.lighter or (None, None)), self.tokenizer), strict=True):
            at = 0
            while at < len(some):  # the library's results are large: some hundred bytes a token
                end, size = at, 0
                while end < len(some) and (end == at or size < CALL_CHARS):
                    size += len(some[end][1])
                    end += 1
                for (i, _), e in zip(some[at:end], tokenizer.encode_batch_fast([t for _, t in some[at:end]], add_special_tokens=False), strict=True):
                    out[i] = np.array(e.ids, np.uint32).tobytes()
                at = end
        return out

    def _learn(self, pieces: set[bytes]) -> None:
        """Ids of ends and repairs that aren't in memory."""
        if self.piece_bytes > self.memory:
            self.pieces.clear()
            self.piece_bytes = 0
        new = [p for p in pieces if p not in self.pieces]
        self.pieces.update(zip(new, self._encoded(new), strict=True))
        self.piece_bytes += sum(150 + 5 * len(p) for p in new)

    def _of(self, piece: bytes) -> bytes:
        found = self.pieces.get(piece) if piece else b""
        return self._encoded([piece])[0] if found is None else found

    def _exact(self, chunk: bytes, ids: bytes) -> tuple[bytes, bytes | None, bytes]:
        """(open start, certain ids or None, open end); without white space all of it is open."""
        head = b"" if chunk[:1].isspace() else chunk.split(None, 1)[0]
        if len(head) == len(chunk):
            return chunk, None, b""
        tail = b"" if chunk[-1:].isspace() else chunk.rsplit(None, 1)[-1]
        first, last = self._of(head), self._of(tail)
        pieces = 1
        while not (ids.startswith(first) and ids.endswith(last) and len(first) + len(last) <= len(ids)):
            # no agreement: both ends grow until they agree or meet
            pieces *= 2
            words = chunk.split()
            if 2 * pieces >= len(words):
                return chunk, None, b""
            grown = [chunk[: len(chunk) - len(chunk.split(None, pieces)[-1])].rstrip(), chunk[len(chunk.rsplit(None, pieces)[0]) :].lstrip()]
            head, tail = grown[0] if head else b"", grown[1] if tail else b""
            first, last = self._of(head), self._of(tail)
        return head, ids[len(first) : len(ids) - len(last)], tail

    def _add(self, chunks: list[bytes]) -> None:
        """Encode the chunks that aren't in memory, and find their certain parts."""
        if self.chunk_bytes > self.memory:
            self.chunks.clear()
            self.chunk_bytes = 0
        new = [c for c in dict.fromkeys(chunks) if c not in self.chunks]
        self.encoded += len(new)
        self.reused += len(chunks) - len(new)
        ends = set()
        for c in new:
            if not c[:1].isspace():
                ends.add(c.split(None, 1)[0])
            if not c[-1:].isspace():
                ends.add(c.rsplit(None, 1)[-1])
        self._learn(ends)
        for c, ids in zip(new, self._encoded(new), strict=True):
            self.chunks[c] = self._exact(c, ids)
            self.chunk_bytes += 300 + 3 * len(c)

    def encode(self, texts: list[bytes]) -> list[np.ndarray]:
        """Ids of some texts; their chunks are encoded together."""
        if not self.separable:
            return [np.array(self.whole(t.decode())[0], np.uint32) for t in texts]
        cut = []
        for t in texts:
            ends = cut_points(t)
            cut.append([t[a:b] for a, b in zip([0, *ends], ends, strict=False)])
        self._add([c for chunks in cut for c in chunks])
        laid = []  # per text: ids, or an open stretch that is to be encoded anew
        for chunks in cut:
            parts: list[tuple[bool, bytes]] = []
            stretch: list[bytes] = []
            for c in chunks:
                head, exact, tail = self.chunks[c]
                stretch.append(head)
                if exact is not None:
                    if joined := b"".join(stretch):
                        parts.append((True, joined))
                    parts.append((False, exact))
                    stretch = [tail]
            if joined := b"".join(stretch):
                parts.append((True, joined))
            laid.append(parts)
        repairs = [p for parts in laid for stale, p in parts if stale]
        self.repaired += len(repairs)
        self._learn(set(repairs))
        return [np.frombuffer(b"".join(self.pieces[p] if stale else p for stale, p in parts), np.uint32) for parts in laid]

    def written(self, ids: np.ndarray) -> tuple[str, str]:
        """Decimal ids and decoded text."""
        own = ids.tolist()
        decoded = " ".join(map(self.names.__getitem__, own)) if self.separable else self.tokenizer.decode(own, skip_special_tokens=False)
        return " ".join(map(self.numbers.__getitem__, own)), decoded


def encode_documents(docs: DataFrame, path: str, *, with_ids: bool = False, with_decoded: bool = False, memory: int = MEMORY) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256 and, on demand, ids (array<int>) and decoded. path: the tokenizer's file on every executor."""
    fields = [T.StructField("doc_id", docs.schema["doc_id"].dataType), T.StructField("n_tokens", T.LongType()), T.StructField("ids_sha256", T.StringType()), T.StructField("decoded_sha256", T.StringType())]
    schema = T.StructType([*fields, *[T.StructField("ids", T.ArrayType(T.IntegerType()))] * with_ids, *[T.StructField("decoded", T.StringType())] * with_decoded])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder = ChunkCoder(path, memory)
        sha = lambda s: hashlib.sha256(s.encode()).hexdigest()
        for whole in batches:
            for batch in slices(whole, most_bytes=1 << 20):
                texts = [t or b"" for t in batch.column("text").to_pylist()]
                ids = coder.encode(texts)
                rows = [coder.written(x) for x in ids]
                out = {"doc_id": batch.column("doc_id"), "n_tokens": pa.array([len(x) for x in ids], pa.int64()), "ids_sha256": pa.array([sha(r[0]) for r in rows], pa.string()), "decoded_sha256": pa.array([sha(r[1]) for r in rows], pa.string())}
                if with_ids:
                    out["ids"] = pa.array([x.astype(np.int32) for x in ids], pa.list_(pa.int32()))
                if with_decoded:
                    out["decoded"] = pa.array([r[1] for r in rows], pa.string())
                yield pa.RecordBatch.from_pydict(out)

    return docs.select("doc_id", text_bytes().alias("text")).mapInArrow(run, schema)
