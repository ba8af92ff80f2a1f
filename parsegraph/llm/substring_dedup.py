"""Exact substring removal: Rabin-Karp hashes of every window of 35 words, counted over the whole corpus.

Documents are dealt into groups by a hash of the row's place in the input. A group sends each distinct window once, as sorted 64-bit rolling
hashes packed by bucket (a second, independent rolling hash picks the bucket, so equal windows need both to agree);
a bucket counts in how many groups each hash occurs; the answer is one bit for each hash sent. The group then marks
its windows and merges them into maximal intervals. A window with millions of copies is thus sent once by each group.

Two different windows count as equal only if a 64-bit hash agrees and the second hash picks the same of the buckets, whose
number grows with the corpus: at 10 ** 13 windows and 2 MB a group, less than once in a million corpora. Words enter by their
own 64-bit hashes, so regular patterns of words do not reach the weak low bits of a polynomial modulo 2 ** 64: inside 35 words
the worst pattern costs 20 of 64 bits for one pair of words.

Defined cases: null and empty texts have no words and an empty kept text; a text of fewer words than the window keeps
them all; repeated rows count as separate texts; a null doc_id is carried along; extra columns are not read.
"""

from __future__ import annotations

from itertools import compress

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import plan_bytes

WINDOW = 35
GROUP_BYTES = 2_000_000
_BASES = (0x9E3779B97F4A7C15, 0xD1342543DE82EF95)


class _Hashes(dict):
    def __missing__(self, word: bytes) -> int:
        if len(self) > 400_000:
            self.clear()
        h = self[word] = xxhash.xxh64_intdigest(word, 7)
        return h


_hashes = _Hashes()


def rolling(x: np.ndarray, width: int, base: int) -> np.ndarray:
    """Polynomial hash modulo 2 ** 64 of every `width` consecutive values, by doubling."""
    power = lambda k: np.uint64(pow(base, k, 1 << 64))
    parts, span, h = [], 1, x
    while span <= width:
        if width & span:
            parts.append((span, h))
        if span * 2 > width:
            break
        h = h[: len(h) - span] * power(span) + h[span:]
        span *= 2
    n = len(x) - width + 1
    out, at = np.zeros(n, np.uint64), 0
    for span, h in reversed(parts):
        at += span
        out += h[at - span : at - span + n] * power(width - at)
    return out


class _Group:
    """The words of a group of texts and its windows: sorted distinct hashes of each bucket, and where each window is."""

    def __init__(self, texts: list, width: int, buckets: int) -> None:
        self.words = [t.encode().split() if t else [] for t in texts]
        get = _hashes.__getitem__
        self.sizes = np.array([len(w) for w in self.words], np.int64)
        self.ends = np.cumsum(self.sizes)
        total = int(self.sizes.sum())
        self.total, self.width = total, width
        if total < width:
            self.starts = np.zeros(0, np.int64)
        else:
            x = np.fromiter((get(w) for d in self.words for w in d), np.uint64, total)
            room = np.repeat(self.ends, self.sizes)[: total - width + 1] - np.arange(total - width + 1)
            self.starts = np.flatnonzero(room >= width)
        self.by_bucket: list[tuple[int, np.ndarray, np.ndarray]] = []
        if len(self.starts):
            h = rolling(x, width, _BASES[0])[self.starts]
            b = ((rolling(x, width, _BASES[1])[self.starts] >> np.uint64(24)) % np.uint64(buckets)).astype(np.int32)
            order = np.argsort(b, kind="stable")
            h, b, self.starts = h[order], b[order], self.starts[order]
            cuts = np.flatnonzero(np.diff(b)) + 1
            for lo, hi in zip([0, *cuts], [*cuts, len(b)], strict=True):
                inner = np.argsort(h[lo:hi], kind="stable")
                h[lo:hi], self.starts[lo:hi] = h[lo:hi][inner], self.starts[lo:hi][inner]
                self.by_bucket.append((int(b[lo]), h[lo:hi], self.starts[lo:hi]))


def _firsts(sorted_hashes: np.ndarray) -> np.ndarray:
    return np.concatenate([[True], sorted_hashes[1:] != sorted_hashes[:-1]])


def remove_repeats(docs: DataFrame, width: int = WINDOW, group_bytes: int = GROUP_BYTES) -> DataFrame:
    """doc_id, n_words, n_removed, removed (maximal word intervals), kept_text."""
    spark = docs.sparkSession
    d = docs.select("doc_id", "text")
    parts = max(1, -(-plan_bytes(d) // group_bytes))
    buckets = max(8, parts)
    n = max(int(spark.conf.get("spark.sql.shuffle.partitions")), parts // 8)
    # by the place of the row, not by what it holds: a text with many copies is dealt over all groups
    dealt = d.withColumn("g", F.pmod(F.xxhash64(F.monotonically_increasing_id()), F.lit(parts))).repartition(n, "g")
    kind = d.schema["doc_id"].dataType

    def send(t: pa.Table) -> pa.Table:
        g = t.column("g")[0].as_py()
        bucket, hashes, again = [], [], []
        for b, h, _ in _Group(t.column("text").to_pylist(), width, buckets).by_bucket:
            first = _firsts(h)
            at = np.flatnonzero(first)
            bucket.append(b)
            hashes.append(h[first].tobytes())
            again.append(np.packbits(np.diff(np.append(at, len(h))) > 1).tobytes())
        return pa.table({"b": pa.array(bucket, pa.int32()), "g": pa.array([g] * len(bucket), pa.int64()), "hashes": pa.array(hashes, pa.binary()), "again": pa.array(again, pa.binary())})

    def count(t: pa.Table) -> pa.Table:
        b = t.column("b")[0].as_py()
        blobs = [np.frombuffer(x, np.uint64) for x in t.column("hashes").to_pylist()]
        sizes = np.array([len(x) for x in blobs])
        h = np.concatenate(blobs)
        twice = np.concatenate([np.unpackbits(np.frombuffer(x, np.uint8), count=k) for x, k in zip(t.column("again").to_pylist(), sizes, strict=True)])
        order = np.argsort(h, kind="stable")
        at = np.flatnonzero(_firsts(h[order]))
        runs = np.diff(np.append(at, len(h)))
        seen = runs + np.add.reduceat(twice[order].astype(np.int64), at)  # a hash that one group has twice counts so
        repeated = np.empty(len(h), bool)
        repeated[order] = np.repeat(seen > 1, runs)
        out_g, out = [], []
        for g, piece in zip(t.column("g").to_pylist(), np.split(repeated, np.cumsum(sizes)[:-1]), strict=True):
            if piece.any():
                out_g.append(g)
                out.append(np.packbits(piece).tobytes())
        return pa.table({"g": pa.array(out_g, pa.int64()), "b": pa.array([b] * len(out), pa.int32()), "bits": pa.array(out, pa.binary())})

    def cover(t: pa.Table, answers: pa.Table) -> pa.Table:
        group = _Group(t.column("text").to_pylist(), width, buckets)
        bits = dict(zip(answers.column("b").to_pylist(), answers.column("bits").to_pylist(), strict=True))
        gone = np.zeros(group.total + 1, np.int32)
        for b, h, starts in group.by_bucket:
            if b in bits:
                rank = np.cumsum(_firsts(h)) - 1
                hit = starts[np.unpackbits(np.frombuffer(bits[b], np.uint8))[rank] > 0]
                np.add.at(gone, hit, 1)
                np.add.at(gone, hit + width, -1)
        gone = np.cumsum(gone)[:-1] > 0
        removed, kept = [], []
        for words, end, size in zip(group.words, group.ends, group.sizes, strict=True):
            mine = gone[end - size : end]
            edge = np.diff(np.concatenate([[0], mine.astype(np.int8), [0]]))
            removed.append([{"start": int(a), "end": int(b)} for a, b in zip(np.flatnonzero(edge == 1), np.flatnonzero(edge == -1), strict=True)])
            kept.append(b" ".join(compress(words, (~mine).tolist()) if removed[-1] else words).decode())
        return pa.table({
            "doc_id": t.column("doc_id"), "n_words": pa.array(group.sizes),
            "n_removed": pa.array([sum(x["end"] - x["start"] for x in r) for r in removed], pa.int64()),
            "removed": pa.array(removed, pa.list_(pa.struct([("start", pa.int32()), ("end", pa.int32())]))), "kept_text": pa.array(kept, pa.string()),
        })

    sent = dealt.groupBy("g").applyInArrow(send, "b int, g long, hashes binary, again binary")
    counted = sent.groupBy("b").applyInArrow(count, "g long, b int, bits binary")
    return dealt.groupBy("g").cogroup(counted.groupBy("g")).applyInArrow(cover, f"doc_id {kind.simpleString()}, n_words long, n_removed long, removed array<struct<start:int,end:int>>, kept_text string")
