"""Packing by multiway differencing (Karmarkar-Karp) into sequences of at most 4096 tokens.

A task tokenizes its rows in order and packs blocks of about ``block_tokens`` tokens, so nothing is shuffled. A text's
full windows are cut off first; what is left over, in pieces of at most 1024 tokens, are the items of a block. Differencing keeps a heap of partial
partitions and merges the two with the widest spread, largest sums against smallest. If a window then exceeds the
capacity, the block gets one window more and is partitioned anew.

Tokens come from the library; words seen before come from a bounded table of its earlier answers. Texts with characters
outside a plain set go to the library whole.

Defined cases: null and empty texts are the end mark alone; a null doc_id is carried along; repeated rows are packed
each; an empty table gives no pieces. sequence_id is the task's partition number * 2 ** 32 + a counter.
"""

from __future__ import annotations

import heapq
import itertools
import re
import zlib
from bisect import insort
from functools import lru_cache
from operator import itemgetter

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame

from .common import alone, no_threads, remembers, spread, text_slices

CAPACITY = 4096
END_ID = 2
BLOCK_TOKENS = 2_000_000
MOST_ITEM = 1024


class WordTokens:
    """Token ids of whole texts, as little-endian unsigned 32-bit integers: the tokenizer's own, remembered by word.

    New words are given to the tokenizer in runs with spaces between them; the ids are dealt out at the tokens that end
    a word (the vocabulary marks them), and word by word should the numbers not agree.
    """

    #: The tokenizer file's own word pattern, narrowed to the plain characters below.
    WORD = re.compile(r"'s|'t|'re|'ve|'m|'ll|'d|[^\W\d_]+|\d|(?:[^\s\w]|_)+")
    #: Anything but Latin-1 without control and number-like signs (in the rest composition changes nothing and both
    #: pattern engines agree), or a special string.
    STRANGE = re.compile("[^\t\n\x0b\x0c\r\x20-\x7e\xa1-\xff]|[\xad\xb2\xb3\xb9\xbc-\xbe]|<\\|")

    def __init__(self, path: str, bound: int = 1_000_000) -> None:
        no_threads()
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        ends = [i for w, i in self.tokenizer.get_vocab().items() if w.endswith("</w>")]
        self.ends = np.zeros(self.tokenizer.get_vocab_size(), bool)
        self.ends[ends] = True
        self.bound = bound
        self.known: dict[str, bytes] = {}

    def _ids(self, texts: list[str]) -> list[np.ndarray]:
        return [np.array(e.ids, "<u4") for e in self.tokenizer.encode_batch_fast(texts, add_special_tokens=False)]

    def _learn(self, words: list[str]) -> None:
        for lo in range(0, len(words), 2000):
            some = words[lo : lo + 2000]
            ids = self._ids([" ".join(some)])[0]
            stops = (4 * (np.flatnonzero(self.ends[ids]) + 1)).tolist()
            if len(stops) == len(some):
                whole = ids.tobytes()
                self.known.update(zip(some, map(whole.__getitem__, map(slice, [0, *stops], stops)), strict=True))
            else:
                self.known.update(zip(some, (x.tobytes() for x in self._ids(some)), strict=True))

    def encode(self, texts: list) -> list[bytes]:
        out, odd, plain = [b""] * len(texts), [], []
        for i, t in enumerate(texts):
            if t:
                easy = t.isascii() and "<|" not in t and t.replace("\n", " ").isprintable()
                (plain if easy or not self.STRANGE.search(t) else odd).append(i)
        for i, x in zip(odd, self._ids([texts[i] for i in odd]), strict=True):
            out[i] = x.tobytes()
        words = [self.WORD.findall(texts[i].lower()) for i in plain]
        if len(self.known) > self.bound:
            self.known.clear()
        self._learn(list(set().union(*words) - self.known.keys()))
        get = self.known.__getitem__
        for i, w in zip(plain, words, strict=True):
            out[i] = b"".join(map(get, w))
        return out


@lru_cache(maxsize=2)
def word_tokens(path: str) -> WordTokens:
    """One for each worker process: later tasks find the tokenizer loaded and the words known."""
    return WordTokens(path)


def differencing(sizes: list[int], ways: int) -> list[list[int]]:
    """Item numbers of each of `ways` near-equal parts.

    A partial partition lists its non-empty parts as (-sum, items), largest first; the other parts are empty. While two
    partitions have few enough parts, largest against smallest means that none of them meet.
    """
    heap = [(-s, i, [(-s, [i])]) for i, s in enumerate(sizes)]
    heapq.heapify(heap)
    fresh = len(sizes)
    by_sum = itemgetter(0)
    while len(heap) > 1:
        _, _, a = heapq.heappop(heap)
        _, _, b = heapq.heappop(heap)
        if len(a) < len(b):
            a, b = b, a
        over = len(a) + len(b) - ways
        if over <= 0 and len(b) == 1:
            insort(a, b[0], key=by_sum)
        elif over <= 0:
            a = sorted(a + b, key=by_sum)
        else:  # the last `over` parts of a meet the last of b in opposite order
            met = [(x[0] + y[0], x[1] + y[1]) for x, y in zip(a[len(a) - over :], reversed(b[len(b) - over :]), strict=True)]
            a = sorted(a[: len(a) - over] + b[: len(b) - over] + met, key=by_sum)
        least = a[-1][0] if len(a) == ways else 0
        heapq.heappush(heap, (a[0][0] - least, fresh, a))
        fresh += 1
    return [p for _, p in heap[0][2]] if heap else []


def _items(sizes: list[int], capacity: int, most: int) -> list[tuple[int, int, int]]:
    """What is left of each document behind its full windows, in near-equal pieces of at most `most` tokens."""
    out = []
    for d, n in enumerate(sizes):
        full = n // capacity * capacity
        parts = -(-(n - full) // most)
        edges = [full + (n - full) * k // parts for k in range(parts + 1)] if parts else []
        out += [(d, lo, hi - lo) for lo, hi in itertools.pairwise(edges)]
    return out


def pack_block(sizes: list[int], capacity: int = CAPACITY, most: int = MOST_ITEM) -> list[list[tuple[int, int, int]]]:
    """Windows of (document, start, length) for documents of the given numbers of tokens."""
    windows = [[(d, s, capacity)] for d, n in enumerate(sizes) for s in range(0, n - capacity + 1, capacity)]
    items = _items(sizes, capacity, most)
    ways = -(-sum(x[2] for x in items) // capacity)
    while items:
        parts = differencing([x[2] for x in items], ways)
        if max(sum(items[i][2] for i in p) for p in parts) <= capacity:
            return windows + [sorted(items[i] for i in p) for p in parts]
        ways += 1
    return windows


def pack(docs: DataFrame, tokenizer_path: str, capacity: int = CAPACITY, end_id: int = END_ID, block_tokens: int = BLOCK_TOKENS) -> DataFrame:
    """doc_id, start, length, ids (little-endian unsigned 32-bit), ids_crc32, doc_tokens, sequence_id, offset."""
    d = spread(docs.select("doc_id", "text"))
    kind = d.schema["doc_id"].dataType.simpleString()

    def run(batches):
        alone("packing")
        tokens = word_tokens(tokenizer_path)
        remembers("packing", word_tokens.cache_clear)
        base, made = TaskContext.get().partitionId() << 32, 0
        held: list[tuple] = []
        count = 0

        def flush(rows):
            nonlocal made
            out: dict[str, list] = {k: [] for k in ("doc_id", "start", "length", "ids", "ids_crc32", "doc_tokens", "sequence_id", "offset")}
            for window in pack_block([len(x[1]) // 4 for x in rows], capacity):
                offset = 0
                for i, start, n in window:
                    piece = rows[i][1][4 * start : 4 * (start + n)]
                    for k, v in zip(out, (rows[i][0], start, n, piece, zlib.crc32(piece), len(rows[i][1]) // 4, base + made, offset), strict=True):
                        out[k].append(v)
                    offset += n
                made += 1
            return pa.RecordBatch.from_pydict(out, schema=form)

        form = None
        end = np.array([end_id], "<u4").tobytes()
        for b in batches:
            if form is None:
                form = pa.schema([("doc_id", b.schema.field("doc_id").type), ("start", pa.int64()), ("length", pa.int64()), ("ids", pa.binary()), ("ids_crc32", pa.int64()), ("doc_tokens", pa.int64()), ("sequence_id", pa.int64()), ("offset", pa.int64())])
            ids = b.column("doc_id").to_pylist()
            for lo, hi, texts in text_slices(b.column("text"), 4_000_000):
                for k, e in zip(ids[lo:hi], tokens.encode(texts), strict=True):
                    held.append((k, e + end))
                    count += len(e) // 4 + 1
                if count >= 2 * block_tokens:  # at least one block stays, so that the last is never a small one
                    size = cut = 0
                    while size < block_tokens:
                        size += len(held[cut][1]) // 4
                        cut += 1
                    yield flush(held[:cut])
                    held, count = held[cut:], count - size
        if held:
            yield flush(held)

    return d.mapInArrow(run, f"doc_id {kind}, start long, length long, ids binary, ids_crc32 long, doc_tokens long, sequence_id long, offset long")
