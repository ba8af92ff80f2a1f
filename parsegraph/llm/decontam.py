"""Benchmark decontamination by Wu-Manber multi-pattern search over words.

Symbols are the words of the benchmark (any other word is symbol 0). The patterns are all windows of ``width``
consecutive item words; an item of fewer words is one pattern. For each pattern length there is a shift table over
hashed blocks of two words, and patterns are bucketed by a hash of their last words and one of their first words;
candidates in a bucket are then compared word by word. Cursors of all documents in a batch advance together, each by
its own shift.

The benchmark is read in blocks of ``block_words`` words: each block is one bounded broadcast. A pass over the rows searches
``BLOCKS_AT_ONCE`` blocks in texts that are tokenised once, and passes follow one another without a shuffle.

Defined cases: null or empty texts have no words; null item texts are skipped; a null item id is listed as ``null``;
items that share an id count once; repeated document rows are each searched; an empty benchmark hits nothing.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import KEPT, carried, others, restored, spread, text_slices

WIDTH = 10
BLOCK_WORDS = 1_000_000
#: So many blocks are searched by one pass over the texts; a worker holds their tables together.
BLOCKS_AT_ONCE = 4
STRIDE = 512
_TABLE_BITS = 18
#: A-Z to lower case; bytes that belong to no word become a space. Bytes over 0x7F are parts of letters.
_FOLD = bytes(c + 32 if 65 <= c <= 90 else c if 48 <= c <= 57 or 97 <= c <= 122 or c > 127 else 32 for c in range(256))


def words_of(text: str | None) -> list[bytes]:
    return text.encode().translate(_FOLD).split() if text else []


def _mix(h: np.ndarray, x: np.ndarray) -> np.ndarray:
    return (h ^ x.astype(np.uint64)) * np.uint64(0x9E3779B97F4A7C15) + np.uint64(0x7F4A7C15)


def _hash_columns(columns: list[np.ndarray]) -> np.ndarray:
    h = np.full(len(columns[0]), 0x243F6A8885A308D3, np.uint64)
    for c in columns:
        h = _mix(h, c)
        h ^= h >> np.uint64(29)
    return h


@dataclass
class _Length:
    """Patterns of one length: shift table, and rows sorted by suffix-and-prefix hash."""

    m: int
    rows: np.ndarray
    owners: list[list[int]]
    shift: np.ndarray = field(init=False)
    keys: np.ndarray = field(init=False)

    def __post_init__(self) -> None:
        m, b = self.m, min(2, self.m)
        self.shift = np.full(1 << _TABLE_BITS, m - b + 1, np.int32)
        for j in range(b, m + 1):  # block that ends j words into the pattern
            h = _hash_columns([self.rows[:, k] for k in range(j - b, j)]) >> np.uint64(64 - _TABLE_BITS)
            np.minimum.at(self.shift, h.astype(np.int64), m - j)
        keys = self.bucket([self.rows[:, k] for k in range(m)])
        order = np.argsort(keys, kind="stable")
        self.rows, self.keys = self.rows[order], keys[order]
        self.owners = [self.owners[i] for i in order]

    def bucket(self, columns: list[np.ndarray]) -> np.ndarray:
        tail = columns[-min(4, self.m) :]
        return _hash_columns(tail) ^ (_hash_columns(columns[: self.m - len(tail)] or tail) << np.uint64(1))

    def occurrences(self, s: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(end index in s, row of the pattern) of every occurrence."""
        m, b = self.m, min(2, self.m)
        at = np.arange(m - 1, len(s), STRIDE)
        stop = np.minimum(at + STRIDE, len(s))
        found_at, found_row = [], []
        while len(at):
            h = _hash_columns([s[at - k] for k in range(b - 1, -1, -1)]) >> np.uint64(64 - _TABLE_BITS)
            jump = self.shift[h.astype(np.int64)]
            hit = at[jump == 0]
            if len(hit):
                columns = [s[hit - k] for k in range(m - 1, -1, -1)]
                key = self.bucket(columns)
                lo, hi = np.searchsorted(self.keys, key, "left"), np.searchsorted(self.keys, key, "right")
                n = hi - lo
                who = np.repeat(np.arange(len(hit)), n)
                row = np.arange(int(n.sum())) - np.repeat(np.cumsum(n) - n, n) + np.repeat(lo, n)
                same = np.ones(len(who), bool)
                for k in range(m):  # direct comparison
                    same &= columns[k][who] == self.rows[row, k]
                found_at.append(hit[who[same]])
                found_row.append(row[same])
            at = at + np.maximum(jump, 1)
            live = at < stop
            at, stop = at[live], stop[live]
        none = np.zeros(0, np.int64)
        return (np.concatenate(found_at), np.concatenate(found_row)) if found_at else (none, none)


class Patterns:
    """A block of benchmark items, ready to be searched for."""

    def __init__(self, items: list[tuple[str, list[bytes]]], width: int = WIDTH) -> None:
        self.ids = sorted({i for i, _ in items})
        number = {x: k for k, x in enumerate(self.ids)}
        self.vocab: dict[bytes, int] = {}
        by_length: dict[int, dict[tuple[int, ...], list[int]]] = {}
        for item, words in items:
            coded = [self.vocab.setdefault(w, len(self.vocab) + 1) for w in words]
            m = min(width, len(coded))
            for i in range(len(coded) - m + 1) if m else ():
                owners = by_length.setdefault(m, {}).setdefault(tuple(coded[i : i + m]), [])
                if not owners or owners[-1] != number[item]:
                    owners.append(number[item])
        self.lengths = [_Length(m, np.array(list(p), np.int32), list(p.values())) for m, p in sorted(by_length.items())]

    def search(self, docs: list[list[bytes]]) -> list[tuple[list[tuple[int, int]], set[str]]]:
        """For each document its hit word ranges (start, end), merged, and the ids of the items found."""
        get = self.vocab.get
        sizes = np.array([len(d) for d in docs], np.int64)
        at = np.concatenate([[0], np.cumsum(sizes + 1)])  # one symbol 0 after each text: no window straddles two
        s = np.zeros(int(at[-1]), np.int32)
        for i, d in enumerate(docs):
            s[at[i] : at[i] + len(d)] = [get(w, 0) for w in d]
        cover = np.zeros(len(s) + 1, np.int32)
        items: list[set[str]] = [set() for _ in docs]
        for group in self.lengths:
            ends, rows = group.occurrences(s)
            np.add.at(cover, ends - group.m + 1, 1)
            np.add.at(cover, ends + 1, -1)
            owner = np.searchsorted(at, ends, "right") - 1
            for d, r in np.unique(np.stack([owner, rows], 1), axis=0) if len(ends) else ():
                items[d].update(self.ids[k] for k in group.owners[r])
        on = np.diff(np.concatenate([[0], (np.cumsum(cover[:-1]) > 0).astype(np.int8), [0]]))
        starts, stops = np.flatnonzero(on == 1), np.flatnonzero(on == -1)
        ranges: list[list[tuple[int, int]]] = [[] for _ in docs]
        for d, a, b in zip(np.searchsorted(at, starts, "right") - 1, starts, stops, strict=True):
            ranges[d].append((int(a - at[d]), int(b - at[d])))
        return list(zip(ranges, items, strict=True))


def pattern_blocks(benchmark: DataFrame, width: int, block_words: int) -> Iterator[Patterns]:
    """Items streamed to the driver, in blocks of at most `block_words` words (or one item)."""
    held: list[tuple[str, list[bytes]]] = []
    n = 0
    for r in benchmark.select(F.col("item_id").cast("string").alias("i"), F.col("text").alias("t")).where("text is not null").toLocalIterator():
        words = words_of(r.t)
        if held and n + len(words) > block_words:
            yield Patterns(held, width)
            held, n = [], 0
        held.append((r.i if r.i is not None else "null", words))
        n += len(words)
    if held:
        yield Patterns(held, width)


def _merge(a: list[tuple[int, int]], b: list[tuple[int, int]]) -> list[tuple[int, int]]:
    out: list[tuple[int, int]] = []
    for lo, hi in sorted([*a, *b]):
        if out and lo <= out[-1][1]:
            out[-1] = (out[-1][0], max(hi, out[-1][1]))
        else:
            out.append((lo, hi))
    return out


def _searched(docs: DataFrame, benchmark: DataFrame, width: int, block_words: int, keep: tuple[str, ...]) -> DataFrame:
    d = spread(docs.select("doc_id", "text", *carried(keep)))
    sc = d.sparkSession.sparkContext
    kept = d.schema.fields
    out = d.withColumns({"n_words": F.lit(0).cast("long"), "n_hit": F.lit(0).cast("long"), "hit_ranges": F.expr("cast(array() as array<struct<start:int,end:int>>)"), "items": F.expr("cast(array() as array<string>)")}).schema
    ranges_t = pa.list_(pa.struct([("start", pa.int32()), ("end", pa.int32())]))

    def step(shared, first):
        def run(batches):
            for b in batches:
                n_words, n_hit, ranges, items = [], [], [], []
                before = None if first else (b.column("hit_ranges").to_pylist(), b.column("items").to_pylist())
                for lo, _, texts in text_slices(b.column("text")):
                    words = [words_of(t) for t in texts]
                    for k, (r, got) in enumerate(_search_all([x.value for x in shared], words)):
                        if before:
                            r = _merge([(x["start"], x["end"]) for x in before[0][lo + k]], r)
                            got = got | set(before[1][lo + k])
                        n_words.append(len(words[k]))
                        n_hit.append(sum(e - s for s, e in r))
                        ranges.append([{"start": s, "end": e} for s, e in r])
                        items.append(sorted(got))
                data = [b.column(f.name) for f in kept]
                data += [pa.array(n_words, pa.int64()), pa.array(n_hit, pa.int64()), pa.array(ranges, ranges_t), pa.array(items, pa.list_(pa.string()))]
                yield pa.RecordBatch.from_arrays(data, names=[f.name for f in kept] + ["n_words", "n_hit", "hit_ranges", "items"])

        return run

    found, held, first = d, [], True
    for block in pattern_blocks(benchmark, width, block_words):
        held.append(sc.broadcast(block))
        if len(held) == BLOCKS_AT_ONCE:
            found, held, first = found.mapInArrow(step(held, first), out), [], False
    if held or first:
        found = found.mapInArrow(step(held, first), out)
    return found


def _search_all(blocks: list[Patterns], words: list[list[bytes]]) -> list[tuple[list[tuple[int, int]], set[str]]]:
    """The hits of several blocks in texts that are tokenised once."""
    out: list = [([], set()) for _ in words]
    for block in blocks:
        out = [(_merge(r, s) if r and s else r or s, a | b) for (r, a), (s, b) in zip(out, block.search(words), strict=True)]
    return out


def find_contamination(docs: DataFrame, benchmark: DataFrame, width: int = WIDTH, block_words: int = BLOCK_WORDS, keep: tuple[str, ...] = ()) -> DataFrame:
    """doc_id, n_words, n_hit, hit_ranges (word positions), items (sorted strings), and the columns named in `keep` as the
    struct `kept`."""
    return _searched(docs, benchmark, width, block_words, keep).select("doc_id", "n_words", "n_hit", "hit_ranges", "items", *([KEPT] if keep else []))


def uncontaminated(docs: DataFrame, benchmark: DataFrame, width: int = WIDTH, block_words: int = BLOCK_WORDS) -> DataFrame:
    """The rows of docs, whatever their columns, in which no benchmark window occurs."""
    return restored(_searched(docs, benchmark, width, block_words, others(docs)).where("n_hit = 0"), docs.columns)
