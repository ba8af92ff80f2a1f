"""Token counts of whole texts, with huge texts encoded in overlapping chunks that are spliced again.

A place where white space follows another character is a barrier if no entry of the vocabulary spans it: merges cannot
cross it, so the tokens behind it depend only on the text behind it. ``Counter`` proves this for the vocabulary at hand
when it is loaded. Two neighbouring chunks are spliced at the last barrier in their overlap at which both encodings have
a token boundary, by the offsets the library reports; if there is none, the overlap doubles until there is one or
the chunk reaches the end of the text.

Defined cases: null and empty texts have 0 bytes and 0 tokens; repeated rows are counted each; an empty table gives no rows.
"""

from __future__ import annotations

import re
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import spread, text_slices

CHUNK = 32_768
OVERLAP = 512
LIMIT = 4096
_MARK = "▁"  # how the vocabulary writes a space


class Counter:
    def __init__(self, path: str, chunk: int = CHUNK, overlap: int = OVERLAP) -> None:
        import sentencepiece

        self.model = sentencepiece.SentencePieceProcessor(model_file=path)
        pieces = (self.model.id_to_piece(i) for i in range(self.model.get_piece_size()))
        self.proven = not any(_MARK in p.lstrip(_MARK) for p in pieces)
        self.chunk, self.overlap = chunk, overlap
        self._barrier = re.compile(f"(?<=[^ {_MARK}])(?= )")

    def count(self, texts: list) -> list[int]:
        out = [0] * len(texts)
        short = [i for i, t in enumerate(texts) if t and (len(t) <= self.chunk or not self.proven)]
        for i, ids in zip(short, self.model.encode([texts[i] for i in short], num_threads=1), strict=True):
            out[i] = len(ids)
        for i, t in enumerate(texts):
            if t and self.proven and len(t) > self.chunk:
                out[i] = self._spliced(t)
        return out

    def _bounds(self, text: str, lo: int, hi: int) -> list[int]:
        """Start of each token of text[lo:hi], as places in the whole text (the library counts bytes)."""
        found = self.model.encode(text[lo:hi], return_type="proto", num_threads=1)
        chars = np.cumsum((np.frombuffer(text[lo:hi].encode() + b" ", np.uint8) & 0xC0) != 0x80) - 1
        return (lo + chars[[p.begin for p in found.pieces]]).tolist()

    def _spliced(self, text: str) -> int:
        total, lo, at = 0, 0, 0  # counted up to `at`; the chunk in hand starts at `lo`
        hi = min(len(text), lo + self.chunk + self.overlap)
        starts = self._bounds(text, lo, hi)
        while True:
            first = sum(1 for s in starts if s < at) if at else 0
            if hi == len(text):
                return total + len(starts) - first
            place, overlap = None, self.overlap
            while place is None:
                nxt = max(hi - overlap, at)
                stop = min(len(text), nxt + self.chunk + overlap)
                others = self._bounds(text, nxt, stop)
                both = set(starts) & set(others)
                place = max((m.start() for m in self._barrier.finditer(text, nxt + 1, hi) if m.start() in both and m.start() > at), default=None)
                if place is None:
                    if nxt == at:  # no barrier in the whole chunk: lengthen it instead
                        hi = min(len(text), hi + (hi - lo))
                        starts = self._bounds(text, lo, hi)
                        first = sum(1 for s in starts if s < at) if at else 0
                        if hi == len(text):
                            return total + len(starts) - first
                    overlap *= 2
            total += sum(1 for s in starts if s < place) - first
            lo, hi, at, starts = nxt, stop, place, others


@lru_cache(maxsize=2)
def _counter(path: str, chunk: int, overlap: int) -> Counter:
    return Counter(path, chunk, overlap)


def count_tokens(docs: DataFrame, model_path: str, limit: int = LIMIT, chunk: int = CHUNK, overlap: int = OVERLAP) -> DataFrame:
    """doc_id, n_bytes, n_tokens, over_limit."""
    d = spread(docs.select("doc_id", "text"))
    kind = d.schema["doc_id"].dataType.simpleString()

    def run(batches):
        counter = _counter(model_path, chunk, overlap)
        for b in batches:
            n = [x for _, _, texts in text_slices(b.column("text")) for x in counter.count(texts)]
            size = pc.fill_null(pc.binary_length(b.column("text")), 0).cast(pa.int64())
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), size, pa.array(n, pa.int64())], names=["doc_id", "n_bytes", "n_tokens"])

    return d.mapInArrow(run, f"doc_id {kind}, n_bytes long, n_tokens long").withColumn("over_limit", F.col("n_tokens") > limit)
