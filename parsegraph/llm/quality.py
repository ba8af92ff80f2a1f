"""Quality classifier: hashed word n-grams, logistic regression, follow-the-regularised-leader updates.

The model is fitted on a bounded sample (``max_rows`` labelled documents, taken by a hash of their id) whose
features are made on the executors; scoring is a sum of weights per document in an Arrow batch, without a shuffle.

Defined cases: null or empty text -> the score of the intercept alone; null doc_id -> scored, ``held_out`` false;
no usable labels -> every score 0.5; repeated rows -> each is scored; repeated labels of one id -> their rounded mean;
a sampled id that repeats -> its smallest text is learned from.
Only ``doc_id`` and ``text`` of the documents, and ``doc_id`` and ``quality`` of the labels are read.
"""

from __future__ import annotations

import re
import zlib
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, StructField, StructType

from .common import KEPT, alone, carried, cut, others, remembers, restored, spread, text_slices

BITS = 18
#: Bounds of the sample that is learned from: labelled documents, and bytes of their features on the driver.
MAX_ROWS = 6000
MAX_BYTES = 96_000_000
_TOKEN = re.compile(r"\w+|[^\w\s]+")


class _Hashes(dict):
    """Word -> 32-bit hash, computed once for each word and worker."""

    def __missing__(self, word: str) -> int:
        if len(self) > 400_000:
            self.clear()
        h = self[word] = zlib.crc32(word.encode())
        return h


_hashes = _Hashes()


def hashed_ngrams(texts: list, bits: int = BITS) -> tuple[np.ndarray, np.ndarray]:
    """Slots of the words and word pairs of each text, one after another, and where each text starts and ends."""
    get, flat, sizes = _hashes.__getitem__, [], []
    for t in texts:
        words = _TOKEN.findall(t) if t else []
        flat.append(np.fromiter(map(get, words), np.uint64, len(words)))
        sizes.append(len(words))
    h = np.concatenate(flat) if flat else np.zeros(0, np.uint64)
    n = np.array(sizes, np.int64)
    ends = np.cumsum(n)
    mask = np.uint64((1 << bits) - 1)
    one = ((h * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(40)) & mask
    two = (((h[:-1] * np.uint64(0xC2B2AE3D27D4EB4F) + h[1:]) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(40)) & mask
    # a pair of equal words, and a word that comes back after one other, have slots of their own, whatever the word
    if len(h) > 1:
        owner = np.repeat(np.arange(len(n)), n)
        two[:-1] = np.where((h[:-2] == h[2:]) & (owner[:-2] == owner[2:]), np.uint64(2), two[:-1])
        two = np.where(h[:-1] == h[1:], np.uint64(1), two)
    # text of n words: n single slots, then n - 1 pair slots; pairs that straddle two texts are left out
    per = np.where(n > 0, 2 * n - 1, 0)
    stop = np.cumsum(per)
    out = np.empty(int(per.sum()), np.int32)
    owner = np.repeat(np.arange(len(n)), n)
    within = np.arange(len(h)) - np.repeat(ends - n, n)
    base = (stop - per)[owner]
    out[base + within] = one
    inner = within < n[owner] - 1
    out[(base + n[owner] + within)[inner]] = two[inner[:-1]]
    return out, np.concatenate([[0], stop])


@dataclass
class Model:
    weights: np.ndarray
    bias: float
    bits: int

    def score(self, texts: list) -> np.ndarray:
        slots, at = hashed_ngrams(texts, self.bits)
        n = np.diff(at)
        sums = np.zeros(len(n))
        if len(slots):
            full = n > 0
            sums[full] = np.add.reduceat(self.weights[slots], at[:-1][full])
        return 1 / (1 + np.exp(-np.clip(self.bias + sums / np.sqrt(np.maximum(n, 1)), -35, 35)))


def fit_ftrl(rows: list[tuple[np.ndarray, np.ndarray, int]], bits: int = BITS, alpha: float = 1.0, beta: float = 1.0, l1: float = 0.02, l2: float = 0.1, epochs: int = 4) -> Model:
    """Per-coordinate proximal updates over the rows (slots, counts, label) in the order given; the value of a slot is
    count / sqrt(all counts)."""
    size = 1 << bits
    z, g2 = np.zeros(size + 1), np.zeros(size + 1)  # the last coordinate is the intercept, never shrunk by l1

    def weight(i: np.ndarray) -> np.ndarray:
        zi = z[i]
        shrink = np.where(i == size, 0.0, l1)
        w = -(zi - np.sign(zi) * shrink) / ((beta + np.sqrt(g2[i])) / alpha + l2)
        return np.where(np.abs(zi) <= shrink, 0.0, w)

    for _ in range(epochs):
        for slots, c, label in rows:
            i = np.append(slots, size)
            x = np.append(c / np.sqrt(max(int(c.sum()), 1)), 1.0)
            w = weight(i)
            g = (1 / (1 + np.exp(-np.clip(w @ x, -35, 35))) - label) * x
            z[i] += g - (np.sqrt(g2[i] + g * g) - np.sqrt(g2[i])) / alpha * w
            g2[i] += g * g
    w = weight(np.arange(size + 1))
    return Model(w[:-1].astype(np.float32), float(w[-1]), bits)


def bucket(doc_id):
    """crc32(doc_id as text) mod 5; 0 marks the held-out fold."""
    return F.crc32(doc_id.cast("string").cast("binary")) % 5


def train(docs: DataFrame, labels: DataFrame, max_rows: int = MAX_ROWS, bits: int = BITS, max_bytes: int = MAX_BYTES) -> Model:
    """Fit on at most `max_rows` labelled documents outside the held-out fold, in the order of a hash of their ids, as far as
    their features fit into `max_bytes` (a document has at most 2 ** bits slots of 8 bytes, however long it is)."""
    marks = labels.select("doc_id", F.col("quality").alias("_y")).where("doc_id is not null and _y is not null")
    marks = marks.where(bucket(F.col("doc_id")) != 0).groupBy("doc_id").agg(F.round(F.avg("_y")).cast("int").alias("_y"))
    marks = marks.withColumn("_o", F.xxhash64("doc_id")).orderBy("_o", "doc_id").limit(max_rows)
    chosen = docs.select("doc_id", "text").join(F.broadcast(marks), "doc_id")  # max_rows ids at most
    chosen = chosen.groupBy("doc_id", "_o", "_y").agg(F.min("text").alias("text"))  # an id that repeats counts once

    def features(batches):
        alone("quality")
        remembers("quality", _hashes.clear)
        for b in batches:
            for lo, hi, texts in text_slices(b.column("text")):
                slots, at = hashed_ngrams(texts, bits)
                made = [np.unique(slots[at[i] : at[i + 1]], return_counts=True) for i in range(hi - lo)]
                yield pa.RecordBatch.from_pydict({
                    "o": b.column("_o")[lo:hi], "doc_id": b.column("doc_id")[lo:hi], "y": b.column("_y")[lo:hi],
                    "slots": pa.array([i.astype(np.int32).tobytes() for i, _ in made], pa.binary()), "counts": pa.array([c.astype(np.int32).tobytes() for _, c in made], pa.binary()),
                })

    found = cut(chosen.mapInArrow(features, f"o long, doc_id {docs.schema['doc_id'].dataType.simpleString()}, y int, slots binary, counts binary"))
    sizes = found.select("o", "doc_id", (F.octet_length("slots") * 2).alias("n"))  # max_rows rows at most
    fits = sizes.withColumn("upto", F.sum("n").over(Window.orderBy("o", "doc_id").rowsBetween(Window.unboundedPreceding, 0))).where(F.col("upto") <= max_bytes)
    got = found.join(F.broadcast(fits.select("doc_id")), "doc_id").collect()
    got.sort(key=lambda r: (r.o, r.doc_id))
    return fit_ftrl([(np.frombuffer(r.slots, np.int32), np.frombuffer(r.counts, np.int32), r.y) for r in got], bits)


def _scored(docs: DataFrame, model: Model, keep: tuple[str, ...]) -> DataFrame:
    d = spread(docs.select("doc_id", "text", *carried(keep)))
    shared = d.sparkSession.sparkContext.broadcast(model)  # 2 ** bits floats
    out = StructType([*d.schema.fields, StructField("score", DoubleType())])

    def run(batches):
        alone("quality")
        remembers("quality", _hashes.clear)
        for b in batches:
            s = [shared.value.score(texts) for _, _, texts in text_slices(b.column("text"))]
            yield b.append_column("score", pa.array(np.concatenate(s) if s else np.zeros(0)))

    return d.mapInArrow(run, out)


def score(docs: DataFrame, model: Model, threshold: float = 0.3, keep: tuple[str, ...] = ()) -> DataFrame:
    """doc_id, held_out, score, predicted, and the columns named in `keep` as the struct `kept`."""
    return _scored(docs, model, keep).select(
        "doc_id", F.coalesce(bucket(F.col("doc_id")) == 0, F.lit(False)).alias("held_out"), "score",
        (F.col("score") >= threshold).cast("int").alias("predicted"), *([KEPT] if keep else []),
    )


def accepted(docs: DataFrame, model: Model, threshold: float = 0.3) -> DataFrame:
    """The rows of docs, whatever their columns, that the classifier does not reject."""
    return restored(_scored(docs, model, others(docs)).where(F.col("score") >= threshold), docs.columns)
