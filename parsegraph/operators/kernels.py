"""Kernels on one text: reach, filter, path, greedy walks and bit strings. Vertices are 0-based here, 1-based in tables.

``reach[c][v]`` is the farthest vertex that an element from v can end at with a source no farther than class c's bound
(v + 1 if there is only the literal). For codes whose dictionary is the text itself, every shorter element exists too,
so these few integers for each vertex stand for all edges and their labels.
"""

from __future__ import annotations

import heapq
from bisect import bisect_left
from collections import Counter
from collections.abc import Iterable, Iterator
from dataclasses import dataclass
from functools import lru_cache

import numpy as np

from ..functions.codes import LITERAL_BITS, Code, clashes

INF = 1 << 60
ONE = 1 << 32  # weights are bits * ONE + number of elements, so the minimum is the lexicographic one


MARK = b"\x1b\x00"  # begins the escaped form of a text; a plain text that begins so is written in the escaped form too


def to_bytes(text: str, alphabet: str = "any") -> bytes:
    """One byte for each character of a Latin-1 text. Any other text is escaped ('any') or refused ('strict').

    The escaped form begins with MARK; a character over 255 is ESC and its UTF-8 bytes, and ESC itself is doubled. It
    tells itself from the plain form, so stored blocks need no flag and the decoder stays one.
    """
    try:
        data = text.encode("latin-1")
        if alphabet == "strict" or not data.startswith(MARK):
            return data
    except UnicodeEncodeError:
        if alphabet == "strict":
            raise
    return escaped(text)


def escaped(text: str) -> bytes:
    return MARK + b"".join(c.encode("latin-1") if ord(c) < 256 and c != "\x1b" else b"\x1b" + c.encode() for c in text)


def from_bytes(data: bytes, alphabet: str = "any") -> str:
    if alphabet == "strict" or not data.startswith(MARK):
        return data.decode("latin-1")
    out, at = [], len(MARK)
    while at < len(data):
        stop = data.find(b"\x1b", at)
        if stop < 0:
            out.append(data[at:].decode("latin-1"))
            break
        out.append(data[at:stop].decode("latin-1"))
        lead = data[stop + 1]
        at = stop + 1 + (1 if lead < 0x80 else 2 if lead < 0xE0 else 3 if lead < 0xF0 else 4)
        out.append(data[stop + 1 : at].decode())
    return "".join(out)


GRAM = 8  # substrings up to this length are looked up by sorting; longer matches are followed from their last GRAM bytes


def previous_grams(x: np.ndarray, window: int, edges: np.ndarray) -> list[np.ndarray]:
    """For m = 2 .. GRAM the previous place of the m bytes at each position, if it is within the window; else -1 or a place beyond it.
    -1 also where the m bytes pass over the end of a text.

    The order of the m-grams comes from that of the (m - 2)-grams two positions on, by one stable pass over 16-bit keys. A place
    whose bytes come neither before nor after it within the window is left out of longer ones: they cannot either.
    """
    n = len(x)
    pair = x[:-1].astype(np.uint16) << 8 | x[1:] if n > 1 else np.zeros(0, np.uint16)
    whole = x.astype(np.uint64)
    orders = [np.argsort(x, kind="stable"), np.argsort(pair, kind="stable")]
    out = []
    for m in range(2, GRAM + 1):
        if m > 2:
            o = orders[m - 3] - 2
            o = o[(o >= 0) & (o <= n - m)]
            orders.append(o[np.argsort(pair[o], kind="stable")])
        o = orders[m - 1]
        whole = whole[: max(n - m + 1, 0)] << np.uint64(8) | x[m - 1 :] if n >= m else whole[:0]
        key = whole[o]
        same = (key[1:] == key[:-1]) & (o[1:] - o[:-1] <= window)
        prev = np.full(n, -1, np.int64)
        prev[o[1:].compress(same)] = o[:-1].compress(same)
        for k in range(1, m) if n else ():
            prev[np.maximum(edges[1:] - k, 0)] = -1
        out.append(prev)
        if len(o):
            orders[m - 1] = o[np.append(same, False) | np.append(False, same)]
    return out


def _back(t: bytes, q: int, g: int, most: int) -> int:
    """Length of the common end of t[:q] and t[:g], up to `most`."""
    k, w = 0, 16
    while k < most:
        w = min(w, most - k)
        a, b = t[q - k - w : q - k], t[g - k - w : g - k]
        if a != b:
            y = int.from_bytes(a) ^ int.from_bytes(b)
            return k + ((y & -y).bit_length() - 1) // 8
        k, w = k + w, w * 2
    return k


def _forth(t: bytes, a: int, b: int, most: int) -> int:
    """Length of the common beginning of t[a:] and t[b:], up to `most`."""
    k, w = 0, 16
    while k < most:
        w = min(w, most - k)
        p, q = t[a + k : a + k + w], t[b + k : b + k + w]
        if p != q:
            return k + w - ((int.from_bytes(p) ^ int.from_bytes(q)).bit_length() + 7) // 8
        k, w = k + w, w * 2
    return k


def _follow(t: bytes, out: np.ndarray, at: list[int], prev: list[int], bound: int, start: np.ndarray, stop: np.ndarray) -> None:
    """Set the ends of all matches of GRAM bytes or more. at: the positions that have one.

    While the end e stays, what would lengthen the match is known for all later positions at once: each earlier place of
    the GRAM bytes that end behind e, within the bound, serves every position from where its own match to the left
    begins. So each end costs one walk over those places, whatever the number of positions that share it.
    """
    i, e = 0, 0
    while i < len(at):
        v = at[i]
        first, last = int(start[v]), int(stop[v])
        e = max(e, v + GRAM)
        while True:
            if e >= last:
                upto = last - GRAM + 1
                out[v:upto] = last
                break
            g = e - GRAM + 1
            upto, dist, q = g + 1, 0, prev[g]
            while q >= first and g - q <= bound:
                b = g - _back(t, q, g, min(g - v, q - first))
                if b < upto:
                    upto, dist = b, g - q
                    if b == v:
                        break
                q = prev[q]
            if not dist:
                upto = g
                out[v:g] = e
                break
            out[v:upto] = e
            v = upto
            e += 1
            e += _forth(t, e - dist, e, last - e)
        i = bisect_left(at, upto, i + 1)


def reach_arrays(t: bytes, edges: np.ndarray, bounds: tuple[int, ...], max_len: int | None = None, grams: list | None = None) -> np.ndarray:
    """Reach of every position of texts that lie one after another in t, in places of t: one row for each class.
    edges: where each text starts, and the end of the last. grams: the previous places of short substrings, by length, for a window
    that takes in all bounds; an empty list takes them."""
    n = len(t)
    sizes = np.diff(edges)
    start, stop = np.repeat(edges[:-1], sizes), np.repeat(edges[1:], sizes)
    v = np.arange(n)
    out = np.tile(v + 1, (len(bounds), 1))
    if not grams:
        grams = [] if grams is None else grams
        grams += previous_grams(np.frombuffer(t, np.uint8), bounds[-1], edges)
    there, low = v, np.maximum(start, v - bounds[-1])
    for m, prev in enumerate(grams, 2):  # where m bytes came before, so did their first m - 1, no farther off
        source = prev.take(there)
        near = source >= low.take(there)
        there, source = there.compress(near), source.compress(near)
        far = there - source
        out[-1][there] = there + m
        for r, bound in zip(out[:-1], bounds[:-1], strict=True):
            near = there.compress(far <= bound)
            r[near] = near + m
    links = memoryview(grams[-1])
    for r, bound in zip(out, bounds, strict=True):
        at = np.flatnonzero(r == v + GRAM)
        if len(at):
            _follow(t, r, at.tolist(), links, bound, start, stop)
    return out if max_len is None else np.minimum(out, v + max(1, max_len))


def reach_profile(t: bytes, bounds: tuple[int, ...], overlap: bool = True, max_len: int | None = None) -> list[list[int]]:
    """Reach of one text. Without overlapping sources a match depends on its place, and two pointers search for it anew."""
    n = len(t)
    if overlap:
        return reach_arrays(t, np.array([0, n]), bounds, max_len).tolist()
    out: list[list[int]] = []
    for bound in bounds:
        r, e = [0] * n, 0
        for v in range(n):
            e = max(e, v + 1)
            lo = max(v - bound, 0)
            while e < n and (s := t.rfind(t[v : e + 1], lo, v)) >= 0:
                e += 1
                while e < n and s + e - v < v and t[s + e - v] == t[e]:
                    e += 1
            r[v] = e
        out.append(r)
    if max_len is not None:
        out = [[min(e, v + max(1, max_len)) for v, e in enumerate(r)] for r in out]
    return out


def nearest(t: bytes, v: int, dst: int, window: int, overlap: bool = True) -> int:
    """Distance of the nearest source of t[v:dst], 0 if there is none."""
    s = t.rfind(t[v:dst], max(0, v - window), dst - 1 if overlap else v)
    return v - s if s >= 0 else 0


def edges_of(t: bytes, window: int, overlap: bool = True, max_len: int | None = None) -> list[tuple[int, int, int]]:
    """(src, dst, dist) of every edge; dist is 0 for literals."""
    if not t:
        return []
    reach = reach_profile(t, (window,), overlap, max_len)[0]
    out = []
    for v, r in enumerate(reach):
        out.append((v, v + 1, 0))
        out += [(v, d, nearest(t, v, d, window, overlap)) for d in range(v + 2, r + 1)]
    return out


class LengthTable:
    """Bits of each length, grown as longer ones are met."""

    def __init__(self, code: Code) -> None:
        self.code, self.bits = code, [0, LITERAL_BITS]

    def upto(self, n: int) -> list[int]:
        while len(self.bits) <= n:
            self.bits.append(self.code.length_bits(len(self.bits)))
        return self.bits


@lru_cache(maxsize=16)
def _length_bits(code: Code, size: int) -> np.ndarray:
    return np.array(LengthTable(code).upto(size), np.int64)


def length_bits(code: Code, longest: int) -> np.ndarray:
    """Bits of each length up to `longest` at least; what was made is kept, up to a power of two each."""
    return _length_bits(code, 1 << max(5, int(longest).bit_length()))


def first_reaching(reach: np.ndarray) -> np.ndarray:
    """For each position the smallest one whose reach is at least that; reach must not fall."""
    return np.searchsorted(reach, np.arange(len(reach)))


@dataclass
class Lean:
    """The filtered graph of texts in a row: v keeps the ends (low, reach] and, beyond the interval, the ends in `more`."""

    low: np.ndarray
    alive: np.ndarray
    more: np.ndarray  # (start, end) of the edges that only the label comparison keeps, in order


def _offsets(code: Code) -> np.ndarray:
    return np.array([c.bits for c in code.classes], np.int64)


def labels(code: Code, reach: np.ndarray, bits: np.ndarray, v: np.ndarray, d: np.ndarray) -> np.ndarray:
    """Bits of the edges (v, d). bits: the length table."""
    kind = sum(((d > r[v]) for r in reach[:-1]), np.zeros(len(v), np.int64))
    return np.where(d == v + 1, LITERAL_BITS, _offsets(code)[kind] + bits[d - v])


def lean_arrays(reach: np.ndarray, edges: np.ndarray, code: Code | None = None, clashes: tuple[tuple[int, int], ...] = ()) -> Lean:
    """Interval form of the filter; with `clashes`, the length pairs whose joined element may cost more than both, also the
    guarded form: (v, d) stays if a predecessor k reaches d only at a higher price than by way of v.

    A path that is cheapest with the fewest elements never uses a dropped edge (v, d): its edge (k, v) before could be
    joined with it at no cost. So every code keeps its optimum, in time linear in the text for any fixed set of clashes.
    """
    wide = reach[-1]
    n = len(wide)
    v = np.arange(n)
    top = wide[np.minimum(first_reaching(wide), n - 1)] if n else wide
    low = np.maximum(v, top)
    begin = edges[:-1][np.diff(edges) > 0]
    low[begin] = begin
    alive = np.append(wide > low, True)
    more = np.zeros((0, 2), np.int64)
    if clashes and n:
        start = np.repeat(edges[:-1], np.diff(edges))
        bits = length_bits(code, max(int((wide - v).max()), max(map(sum, clashes))))
        found = []
        for a, b in clashes:
            at = v[(v - a >= start) & (v + b <= low)]
            k, d = at - a, at + b
            dear = labels(code, reach, bits, k, d) > labels(code, reach, bits, k, at) + labels(code, reach, bits, at, d)
            found.append(np.stack([at[dear], d[dear]], 1))
        more = np.unique(np.concatenate(found), axis=0)
        alive[more[:, 0]] = True
    return Lean(low, alive, more)


def lean_bounds(reach: list[int]) -> tuple[list[int], list[bool]]:
    """For each vertex of one text the kept ends are (low, reach]; and whether the vertex survives."""
    f = lean_arrays(np.array([reach], np.int64), np.array([0, len(reach)]))
    return f.low.tolist(), f.alive.tolist()


#: So many segments are solved side by side at least; fewer, the longest ones, are solved one by one.
SIDE_BY_SIDE = 8
#: Segments of more edges a vertex than this are solved one by one too, and so many edges of one vertex and class at least are
#: read as a slice.
DENSE = 16
#: So many edges of segments side by side are made together, so that they stay in the processor's cache.
EDGES = 1 << 16


def spread_edges(v: np.ndarray, low: np.ndarray, top: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(row of v, end) of every end in (low, top]."""
    count = np.maximum(top - low, 0)
    row = np.repeat(np.arange(len(v)), count)
    return row, np.arange(len(row)) - np.repeat(np.cumsum(count) - count, count) + np.repeat(low, count) + 1


def shortest_arrays(reach: np.ndarray, edges: np.ndarray, code: Code, lean: Lean, tighten: bool = False) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(weight of a best path of each text, predecessors on it, labels read in each text) of texts in a row.

    Every path goes through the vertices that no element passes over, so the segments between them are solved from zero,
    side by side: one step handles the k-th vertex of all segments that have one.
    """
    wide = reach[-1]
    n, n_texts = len(wide), len(edges) - 1
    best, back = np.full(n + 1, INF, np.int64), np.full(n + 1, -1, np.int64)
    read = np.zeros(n_texts, np.int64)
    if not n:
        return np.zeros(n_texts, np.int64), back, read
    longest = int((wide - np.arange(n)).max())
    bits = length_bits(code, longest)[: longest + 1]
    price = (_offsets(code)[:, None] + bits[None, :]) * ONE + 1
    price[:, 1] = LITERAL_BITS * ONE + 1
    size = price.shape[1]
    price = price.ravel()
    cut = np.concatenate([[0], np.flatnonzero(np.maximum.accumulate(wide) == np.arange(1, n + 1)) + 1])
    lengths = np.diff(cut)
    dense = np.add.reduceat(np.maximum(wide - lean.low, 0), cut[:-1]) > DENSE * lengths  # their edges are read as slices
    order = np.lexsort((-lengths, ~dense))
    begin, lengths = cut[:-1][order], lengths[order]
    text = np.searchsorted(edges, begin, "right") - 1
    alive, low, more = lean.alive, lean.low, lean.more
    ends = np.zeros(n + 1, bool)
    ends[edges] = True
    has_more = len(more) > 0
    more_at = np.searchsorted(more[:, 0], np.arange(n + 1)) if has_more else None
    reaches = [r for r in reach[:-1]]

    rest = len(begin) - int(dense.sum())
    side = len(begin) - rest + (SIDE_BY_SIDE - 1 if rest >= SIDE_BY_SIDE else rest)
    deep = int(lengths[side]) if side < len(begin) else 0
    live = np.searchsorted(-lengths[side:], -np.arange(deep), "left")  # segments that have a k-th vertex: the first ones
    first = np.append(0, np.cumsum(live))
    step = np.repeat(np.arange(deep), live)
    own = np.arange(len(step)) - first[step] + side
    v = begin[own] + step
    count = np.where(alive[v], np.maximum(wide[v] - low[v], 0), 0)
    edges_before = np.append(0, np.cumsum(count))
    k = 0
    while k < deep:  # the edges of some steps are made together, the steps taken one by one
        upto = max(k + 1, int(np.searchsorted(edges_before[first], edges_before[first[k]] + EDGES, "right")) - 1)
        a, z = int(first[k]), int(first[upto])
        w, owner = v[a:z], text[own[a:z]]
        row, d = spread_edges(w, low[w], low[w] + count[a:z])
        keep = alive.take(d)
        if tighten:
            keep &= ends[d] | (wide[np.minimum(d, n - 1)] > wide[w][row])
        row, d = row.compress(keep), d.compress(keep)
        if has_more:
            some = np.flatnonzero(alive[w] & (more_at[w + 1] > more_at[w]))
            row2, i = spread_edges(some, more_at[w[some]] - 1, more_at[w[some] + 1] - 1)
            d2 = more[i, 1]
            keep = alive[d2]
            row, d = np.append(row, some[row2[keep]]), np.append(d, d2[keep])
            by_vertex = np.argsort(row, kind="stable")
            row, d = row[by_vertex], d[by_vertex]
        from_ = w.take(row)
        at = d - from_
        for r in reaches:
            at += (d > r.take(from_)) * size
        cost = price.take(at)
        bounds = np.searchsorted(row, first[k : upto + 1] - a).tolist()
        for j, (lo, hi) in enumerate(zip(bounds[:-1], bounds[1:], strict=True), k):
            ends_, total = d[lo:hi], cost[lo:hi]
            if j:  # a segment begins at no cost
                total = total + best.take(from_[lo:hi])
            better = np.flatnonzero(total < best.take(ends_))
            ends_ = ends_.take(better)
            best[ends_], back[ends_] = total.take(better), from_[lo:hi].take(better)
        reached = best[from_] < INF
        if not k:
            reached[: bounds[1]] = True
        read += np.bincount(owner[row[reached]], minlength=n_texts)
        k = upto
    for j in range(side):
        a, z = int(begin[j]), int(begin[j] + lengths[j])
        read[text[j]] += _one_segment(reach[:, a:z].tolist(), a, z, low[a:z].tolist(), alive[a : z + 1].tolist(), more[more_at[a] : more_at[z]].tolist() if has_more else (), price, size, tighten, bool(ends[z]), best, back)
    total = np.zeros(n_texts, np.int64)
    np.add.at(total, text, best[begin + lengths])
    return total, back, read


def _one_segment(reach: list[list[int]], a: int, z: int, low: list[int], alive: list[bool], more, price: np.ndarray, size: int, tighten: bool, last: bool, best: np.ndarray, back: np.ndarray) -> int:
    """The vertices of one segment a .. z, one by one; returns the labels read."""
    n = z - a
    if all(alive) and not tighten and not more:
        return _dense_segment(reach, a, n, low, price, size, best, back)
    mine, from_ = [INF] * (n + 1), [-1] * (n + 1)
    mine[0] = reads = 0
    prices = [price[k : k + size].tolist() for k in range(0, len(price), size)]
    extra: dict[int, list[int]] = {}
    for v, d in more:
        extra.setdefault(v - a, []).append(d - a)
    rows = [[e - a for e in r] for r in reach]
    wide = rows[-1]
    for v in range(n):
        b = mine[v]
        if not alive[v] or b >= INF:
            continue
        d, top = low[v] - a + 1, wide[v]
        for r, w in zip(rows, prices, strict=True):
            far = r[v]
            while d <= far:
                if alive[d] and not (tighten and (d < n or not last) and (wide[d] if d < n else n) <= top and d < n):
                    reads += 1
                    x = b + w[d - v]
                    if x < mine[d]:
                        mine[d], from_[d] = x, v
                d += 1
        for d in extra.get(v, ()):
            if alive[d]:
                reads += 1
                kind = next(k for k, r in enumerate(rows) if r[v] >= d)
                x = b + prices[kind][d - v]
                if x < mine[d]:
                    mine[d], from_[d] = x, v
    best[a + 1 : z + 1] = mine[1:]
    back[a + 1 : z + 1] = np.array(from_[1:], np.int64) + a
    return reads


def _dense_segment(reach: list[list[int]], a: int, n: int, low: list[int], price: np.ndarray, size: int, best: np.ndarray, back: np.ndarray) -> int:
    """A segment that no vertex has gone from, from a over n vertices; returns the labels read."""
    costs, links = np.full(n + 1, INF, np.int64), np.full(n + 1, -1, np.int64)
    mine, from_ = memoryview(costs), memoryview(links)  # the same numbers, faster one by one
    mine[0] = reads = 0
    arrays = [price[k : k + size] for k in range(0, len(price), size)]
    prices = [x.tolist() for x in arrays]
    for v in range(n):
        b, d = mine[v], low[v] - a + 1
        if b >= INF:
            continue
        for r, w, x in zip(reach, prices, arrays, strict=True):
            far = r[v] - a
            if far < d:
                continue
            reads += far - d + 1
            if far - d >= DENSE:
                cost, old = x[d - v : far - v + 1] + b, costs[d : far + 1]
                better = cost < old
                np.copyto(old, cost, where=better)
                np.copyto(links[d : far + 1], v, where=better)
                d = far + 1
            while d <= far:
                c = b + w[d - v]
                if c < mine[d]:
                    mine[d], from_[d] = c, v
                d += 1
    best[a + 1 : a + n + 1] = costs[1:]
    back[a + 1 : a + n + 1] = links[1:] + a
    return reads


def all_edges(reach: np.ndarray) -> Lean:
    n = reach.shape[1]
    return Lean(np.arange(n), np.ones(n + 1, bool), np.zeros((0, 2), np.int64))


def shortest(t: bytes, code: Code, reach: list[list[int]], rule: str = "triangle", tighten: bool = False) -> tuple[list[int], list[int], int]:
    """(best weights in a list whose last one is the path's, predecessor on a best path, labels read) of one text.

    rule: 'triangle' uses the interval filter, 'guarded' adds the label comparisons, 'none' reads all edges, 'scan' runs the
    sequential guarded filter vertex by vertex.
    """
    n = len(t)
    if rule == "scan":
        bits = LengthTable(code).upto(max((reach[-1][v] - v for v in range(n)), default=1))
        kept = guarded_edges(code, reach, bits)
        best, back = acyclic_path(kept, n)
        return best, back, sum(map(len, kept))
    r, edges = np.array(reach, np.int64).reshape(len(code.classes), n), np.array([0, n])
    lean = all_edges(r) if rule == "none" else lean_arrays(r, edges, code, clashes(code) if rule == "guarded" else ())
    total, back, read = shortest_arrays(r, edges, code, lean, tighten and rule == "triangle")
    return [0] * n + [int(total[0])] if n else [0], back.tolist(), int(read[0])


def label(code: Code, reach: list[list[int]], v: int, d: int, bits: list[int]) -> int:
    if d == v + 1:
        return LITERAL_BITS
    return next(c.bits for c, r in zip(code.classes, reach, strict=True) if r[v] >= d) + bits[d - v]


def guarded_edges(code: Code, reach: list[list[int]], bits: list[int]) -> list[dict[int, int]]:
    """Kept edges (end -> bits) of each vertex under the filter with label comparisons."""
    n = len(reach[-1])
    return general_filter([{d: label(code, reach, v, d, bits) for d in range(v + 1, reach[-1][v] + 1)} for v in range(n)], n, "guarded").kept


class Filtered:
    def __init__(self, kept: list[dict[int, int]], alive: list[bool], ever: list[tuple[int, int, int]], tests: int, scans: int) -> None:
        self.kept, self.alive, self.ever, self.tests, self.scans = kept, alive, ever, tests, scans


def general_filter(candidates: list[dict[int, int]], n: int, rule: str = "triangle", tighten: bool = False) -> Filtered:
    """The filter on any candidate graph, vertex by vertex.

    The first vertex keeps all its candidates. A later vertex keeps a candidate if some current predecessor has no
    direct edge to its end or, under 'guarded', reaches it more cheaply through this vertex. A vertex that keeps
    nothing is taken out together with the edges into it.
    """
    kept: list[dict[int, int]] = [{} for _ in range(n + 1)]
    into: list[set[int]] = [set() for _ in range(n + 1)]
    alive = [True] * (n + 1)
    ever: list[tuple[int, int, int]] = []
    tests = scans = 0
    for v in range(n):
        before = into[v]
        chosen = {}
        for d, w in candidates[v].items():
            tests += 1
            if v == 0:
                chosen[d] = w
                continue
            for k in sorted(before, reverse=True):  # nearest first
                scans += 1
                direct = kept[k].get(d)
                if direct is None or rule == "guarded" and direct > kept[k][v] + w:
                    chosen[d] = w
                    break
        if chosen:
            kept[v] = chosen
            for d, w in chosen.items():
                into[d].add(v)
                ever.append((v, d, w))
        else:
            alive[v] = False
            for k in before:
                del kept[k][v]
            into[v] = set()
    if tighten:  # an edge to a vertex all of whose ends its start reaches too
        for v in range(1, n):
            if kept[v]:
                for k in [k for k in into[v] if kept[v].keys() <= kept[k].keys()]:
                    del kept[k][v]
    return Filtered(kept, alive, ever, tests, scans)


def block_predecessors(kept: list[dict[int, int]], v: int) -> tuple[list[int], int]:
    """Predecessors of v found backwards, stopping at the first gap behind them, and how many vertices were looked at.

    Valid for window codes, where they form one block.
    """
    found: list[int] = []
    looked = 0
    for k in range(v - 1, -1, -1):
        looked += 1
        if v in kept[k]:
            found.append(k)
        elif found:
            break
    return found, looked


def scan_counts(candidates: list[dict[int, int]], n: int) -> tuple[int, int, int]:
    """Run the filter with the backward scan: (vertices looked at, what scanning all earlier ones would take, differences
    from the true predecessor sets)."""
    kept: list[dict[int, int]] = [{} for _ in range(n + 1)]
    into: list[set[int]] = [set() for _ in range(n + 1)]
    looked = wrong = 0
    for v in range(n):
        before, steps = block_predecessors(kept, v)
        looked += steps
        wrong += set(before) != into[v]
        kept[v] = {d: w for d, w in candidates[v].items() if v == 0 or any(d not in kept[k] for k in before)}
        for d in kept[v]:
            into[d].add(v)
        if not kept[v]:
            for k in before:
                del kept[k][v]
            into[v] = set()
    return looked, n * (n - 1) // 2, wrong


def drop_dead_ends(kept: list[dict[int, int]], n: int) -> int:
    """Take out edges into vertices from which the end can no longer be reached; returns how many went."""
    gone = 0
    for v in range(n - 1, -1, -1):
        dead = [d for d in kept[v] if d != n and not kept[d]]
        for d in dead:
            del kept[v][d]
        gone += len(dead)
    return gone


def acyclic_path(edges: Iterable[dict[int, int]], n: int) -> tuple[list[int], list[int]]:
    best, back = [INF] * (n + 1), [-1] * (n + 1)
    best[0] = 0
    for v, out in enumerate(edges):
        if best[v] < INF:
            for d, w in out.items():
                x = best[v] + w * ONE + 1
                if x < best[d]:
                    best[d], back[d] = x, v
    return best, back


def dijkstra(edges: list[dict[int, int]], n: int, queue: str = "heap") -> int:
    """Weight of a best path by a settled set: with a heap, or by scanning an array for the next vertex."""
    best, done = [INF] * (n + 1), [False] * (n + 1)
    best[0] = 0
    heap = [(0, 0)]
    while True:
        if queue == "heap":
            while heap and done[heap[0][1]]:
                heapq.heappop(heap)
            if not heap:
                break
            v = heapq.heappop(heap)[1]
        else:
            v = min((u for u in range(n + 1) if not done[u]), key=best.__getitem__, default=n)
            if done[v] or best[v] >= INF:
                break
        done[v] = True
        if v == n:
            break
        for d, w in edges[v].items() if v < len(edges) else ():
            x = best[v] + w * ONE + 1
            if x < best[d]:
                best[d] = x
                heapq.heappush(heap, (x, d))
    return best[n]


def trace(back: list[int], n: int) -> list[tuple[int, int]]:
    out, v = [], n
    while v > 0:
        out.append((back[v], v))
        v = back[v]
    return out[::-1]


def cut_vertices(reach: list[int]) -> list[int]:
    """Vertices that no element passes over: every path goes through them."""
    return [v for v in range(1, len(reach)) if reach[v - 1] == v]


# --- greedy walks and candidate finders ---------------------------------------------------------------------------


def key_array(t: bytes, finder: str, gram: int = 2, table_bits: int = 12, tags: bool = False) -> np.ndarray:
    """Table key of each position that has one (a position needs `gram` characters)."""
    x = np.frombuffer(t, np.uint8).astype(np.int64)
    g = {"char_ring": 1, "direct": gram, "hash": gram, "chain": gram, "truncated": 2}[finder]
    cols = [x[i : len(x) - g + 1 + i] for i in range(g)] if len(x) >= g else [x[:0]] * g
    if finder in ("char_ring", "direct"):
        return sum((c << (8 * i) for i, c in enumerate(cols)), np.zeros(len(cols[0]), np.int64))
    if finder == "truncated":
        key = (cols[0] >> 1 << 7) | cols[1] >> 1
        return key << 2 | (cols[0] & 1) << 1 | cols[1] & 1 if tags else key
    # Multipliers of the table hash, small enough to be repeated in SQL.
    return sum((c * m for c, m in zip(cols, (31, 131, 1009))), np.zeros(len(cols[0]), np.int64)) % (1 << table_bits)


def key_order(keys: np.ndarray) -> np.ndarray:
    """Stable order of keys of 0 or more, by 16 bits at a time."""
    order, top, shift = np.argsort(keys.astype(np.uint16), kind="stable"), int(keys.max(initial=0)), 16
    while top >> shift:
        order = order[np.argsort((keys >> shift).astype(np.uint16)[order], kind="stable")]
        shift += 16
    return order


def previous_same_key(keys: np.ndarray) -> np.ndarray:
    """For each position the last earlier one with the same key, -1 if none."""
    order = key_order(keys)
    out = np.full(len(keys), -1, np.int64)
    found = keys[order]
    same = found[1:] == found[:-1]
    out[order[1:][same]] = order[:-1][same]
    return out


def common_length(t: bytes, s: int, v: int) -> int:
    return _forth(t, s, v, len(t) - v)


def words_at(t: bytes) -> np.ndarray:
    """The 8 bytes at each position as one number, the first byte lowest; zeros follow the text."""
    return np.ndarray((len(t),), "<u8", t + bytes(8), strides=(1,)).copy()


def _alike(words: np.ndarray, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """How many of the 8 bytes at places a and b are alike from the first one on."""
    y = words.take(a) ^ words.take(b)
    return np.bitwise_count((y & -y) - np.uint64(1)).astype(np.int64) >> 3


def longer_matches(t: bytes, words: np.ndarray, v: np.ndarray, source: np.ndarray, end: np.ndarray, length: np.ndarray, dist: np.ndarray, cap: int | None) -> tuple[np.ndarray, np.ndarray]:
    """(row of v, length) of the matches of rising places v with their sources that are longer than the `length` known there. The
    first of neighbours with one distance is one longer than the next, so only the last of them, or one whose next place has not
    got its match by this distance before, is compared in full."""
    x, n = np.frombuffer(t, np.uint8), len(t)
    known, room = length.take(v), end.take(v) - v
    row = np.flatnonzero(known < (room if cap is None else np.minimum(room, cap)))
    if known.max(initial=1) > 1:  # what is longer is also alike one place beyond
        at = known.take(row)
        row = row.compress(x.take(v.take(row) + at) == x.take(source.take(row) + at))
    got = np.minimum(_alike(words, v.take(row), source.take(row)), room.take(row))
    keep = (got == 8) | (got > known.take(row))
    row, got = row.compress(keep), got.compress(keep)
    if not len(row):
        return row, got
    p, far = v[row], v[row] - source[row]
    more = got == 8
    linked = np.zeros(len(row), bool)
    linked[:-1] = more[:-1] & (p[1:] == p[:-1] + 1) & (far[1:] == far[:-1])
    after = np.minimum(p + 1, n - 1)
    told = more & ~linked & (p + 1 < end[p]) & (dist[after] == far)
    got[told] = length[after[told]] + 1
    left = np.flatnonzero(more & ~linked & ~told)
    for _ in range(4):
        left = left[p[left] + got[left] < end[p[left]]]
        if cap is not None:
            left = left[got[left] < cap]
        if not len(left):
            break
        a = p[left] + got[left]
        step = _alike(words, a, a - far[left])
        got[left] += step
        left = left[step == 8]
    for i in left.tolist():
        a, z = int(p[i] + got[i]), int(end[p[i]])
        if a < z:
            got[i] += _forth(t, a - int(far[i]), a, (z if cap is None else min(z, int(p[i]) + cap)) - a)
    i = np.arange(len(row))
    last = np.minimum.accumulate(np.where(linked, len(row), i)[::-1])[::-1]
    got = np.minimum(got[last] + (last - i), end[p] - p)
    if cap is not None:
        got = np.minimum(got, cap)
    keep = got > known[row]
    return row[keep], got[keep]


def finder_links(t: bytes, edges: np.ndarray, **options) -> np.ndarray:
    """For each position of texts in a row the last place of its text with the same table key, -1 if none."""
    n, sizes = len(t), np.diff(edges)
    keys = key_array(t, **options)
    gram = n - len(keys) if len(keys) else n
    at = np.flatnonzero(np.arange(len(keys)) + gram < np.repeat(edges[1:], sizes)[: len(keys)])
    before = previous_same_key(keys[at])
    prev = np.full(n, -1, np.int64)
    prev[at[before >= 0]] = at[before[before >= 0]]
    prev[prev < np.repeat(edges[:-1], sizes)] = -1
    return prev


def finder_steps(t: bytes, window: int, depth: int, cap: int | None = None, edges: np.ndarray | None = None, links: np.ndarray | None = None, **options) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """(k, length, distance) of the longest match among the last k remembered places of each position, nearest first; length 1
    and distance 0 where there is none. The arrays change from step to step. edges: of texts in a row, each with a table of its
    own. links: what `finder_links` gives, if it is there already."""
    n = len(t)
    edges = np.array([0, n]) if edges is None else edges
    end = np.repeat(edges[1:], np.diff(edges))
    prev = finder_links(t, edges, **options) if links is None else links
    words = words_at(t)
    length, dist, v, source = np.ones(n, np.int64), np.zeros(n, np.int64), np.arange(n), prev
    for k in range(1, depth + 1):
        near = (source >= 0) & (v - source <= window)
        v, source = v.compress(near), source.compress(near)
        row, found = longer_matches(t, words, v, source, end, length, dist, cap)
        at = v.take(row)
        length[at], dist[at] = found, at - source.take(row)
        source = prev.take(source)
        yield k, length, dist


def finder_counts(t: bytes, window: int, depth: int, **options) -> tuple[int, int, int]:
    """(places found inside the window, positions that have one, sum of distances), verified or not."""
    prev = previous_same_key(key_array(t, **options))
    v = np.arange(len(prev))
    source, total, first, far = prev, 0, 0, 0
    for k in range(depth):
        ok = (source >= 0) & (v - source <= window)
        total, far = total + int(ok.sum()), far + int((v - source)[ok].sum())
        first = int(ok.sum()) if k == 0 else first
        source = np.where(ok, prev[source], -1)
    return total, first, far


def bucket_stats(t: bytes, gram: int, table_bits: int) -> tuple[int, int, int]:
    """(used buckets, largest bucket, lookups that meet another pair than their own)."""
    keys, own = key_array(t, "hash", gram, table_bits), key_array(t, "direct", gram)
    if not len(keys):
        return 0, 0, 0
    prev = previous_same_key(keys)
    has = prev >= 0
    count = np.bincount(keys)
    return int((count > 0).sum()), int(count.max()), int((own[has] != own[prev[has]]).sum())


def found_matches(t: bytes, finder: str, window: int, depth: int = 1, **options) -> list[list[tuple[int, int]]]:
    """(distance, length) of the verified matches of each vertex, nearest first, length at least 2."""
    prev = previous_same_key(key_array(t, finder, **options)).tolist()
    out: list[list[tuple[int, int]]] = []
    for v in range(len(t)):
        got, s, k = [], prev[v] if v < len(prev) else -1, 0
        while s >= 0 and k < depth and v - s <= window:
            n = common_length(t, s, v)
            if n > 1:
                got.append((v - s, n))
            s, k = prev[s], k + 1
        out.append(got)
    return out


def occurrence_path(t: bytes, code: Code, found: list[list[tuple[int, int]]]) -> list[int]:
    """Predecessors on a cheapest path when a finder's matches, at all their lengths, are the only pairs.

    A match that is no longer than a nearer one adds nothing, and a longer one only the lengths beyond, as offsets never get
    cheaper with distance.
    """
    n, most = len(t), code.max_len or len(t)
    top = max((k for f in found for _, k in f), default=1)
    price = np.array(LengthTable(code).upto(max(top, 1)), np.int64) * ONE + 1
    bits = price.tolist()
    costs, links = np.full(n + 1, INF, np.int64), np.full(n + 1, -1, np.int64)
    best, back = memoryview(costs), memoryview(links)  # the same numbers, faster one by one
    best[0] = 0
    for v in range(n):
        b = best[v]
        if b + LITERAL_BITS * ONE + 1 < best[v + 1]:
            best[v + 1], back[v + 1] = b + LITERAL_BITS * ONE + 1, v
        done = 1
        for dist, k in found[v]:
            k = min(k, most)
            start = b + code.offset_bits(dist) * ONE
            if k > done + 16:
                ends = slice(v + done + 1, v + k + 1)
                cost = price[done + 1 : k + 1] + start
                better = cost < costs[ends]
                costs[ends][better], links[ends][better] = cost[better], v
            else:
                for m in range(done + 1, k + 1):
                    if start + bits[m] < best[v + m]:
                        best[v + m], back[v + m] = start + bits[m], v
            done = max(done, k)
    return links.tolist()


def greedy_exhaustive(t: bytes, code: Code, reach: list[list[int]]) -> list[tuple[int, int]]:
    out, v, wide = [], 0, reach[-1]
    while v < len(t):
        out.append((v, wide[v]))
        v = wide[v]
    return out


def walk(length: np.ndarray, dist: np.ndarray) -> list[tuple[int, int, int]]:
    """(src, dst, dist) of the walk that takes the match of each position it comes to."""
    size, far, out, v = length.tolist(), dist.tolist(), [], 0
    n = len(size)
    while v < n:
        d = v + size[v]
        out.append((v, d, far[v]))
        v = d
    return out


def fly_window(code: Code, finder: str = "hash", tags: bool = False, **_) -> int:
    return min(code.window, 1 << 14) if finder == "truncated" and tags else code.window


def greedy_fly(t: bytes, code: Code, finder: str = "hash", depth: int = 1, gram: int = 2, table_bits: int = 12, tags: bool = False) -> list[tuple[int, int, int]]:
    """(src, dst, dist) of the walk that takes the longest match the finder knows; every position enters the table."""
    *_, (_, length, dist) = finder_steps(t, fly_window(code, finder, tags), depth, code.max_len, finder=finder, gram=gram, table_bits=table_bits, tags=tags)
    return walk(length, dist)


def lookahead(t: bytes, code: Code, reach: list[list[int]]) -> list[tuple[int, int]]:
    """One step of lookahead: of all elements the one that, with the longest one after it, costs least bits a character;
    of equal ones the longest."""
    n, wide = len(t), reach[-1]
    bits = LengthTable(code).upto(max((wide[v] - v for v in range(n)), default=1))
    after = np.array([label(code, reach, d, wide[d], bits) for d in range(n)] + [0], np.int64)
    ends, lengths = np.array([*wide[:n], n], np.int64), np.array(bits, np.int64)
    out, v = [], 0
    afters = after.tolist()
    while v < n:
        top, done = wide[v], v + 1
        if top - v <= 12:  # few ends: plain numbers are faster than arrays
            choice = None
            for d in range(top, v, -1):
                x = label(code, reach, v, d, bits) + afters[d]
                y = (wide[d] if d < n else n) - v
                if choice is None or x * choice[1] < choice[0] * y:
                    choice = (x, y, d)
            out.append((v, choice[2]))
            v = choice[2]
            continue
        cost = after[v + 1 : top + 1].copy()
        cost[0] += LITERAL_BITS
        cost[1:] += lengths[2 : top - v + 1]
        for c, r in zip(code.classes, reach, strict=True):
            if r[v] > done:
                cost[done - v : r[v] - v] += c.bits
                done = r[v]
        far = ends[v + 1 : top + 1] - v
        share = cost / far
        choice = None
        for k in np.flatnonzero(share <= share.min() * (1 + 1e-9))[::-1].tolist():  # the nearly equal ones, exactly
            x, y = int(cost[k]), int(far[k])
            if choice is None or x * choice[1] < choice[0] * y:
                choice = (x, y, v + 1 + k)
        out.append((v, choice[2]))
        v = choice[2]
    return out


#: Walks that go on side by side at least; fewer are followed one by one.
WALKS = 4


def lookahead_arrays(reach: np.ndarray, edges: np.ndarray, code: Code) -> np.ndarray:
    """The ends that `lookahead` chooses at the positions its walks come to, 0 elsewhere, of texts in a row.

    What a position chooses does not depend on the way to it, and every walk comes to the vertices that no element passes
    over. So the walks of all segments between them go on side by side, a step taking one element of each.
    """
    wide = reach[-1]
    n = len(wide)
    v, out = np.arange(n), np.zeros(n, np.int64)
    if not n:
        return out
    longest = int((wide - v).max())
    bits = length_bits(code, longest)[: longest + 1]
    size = len(bits)
    price = _offsets(code)[:, None] + bits[None, :]
    price[:, 1] = LITERAL_BITS
    price = price.ravel()
    after, far = np.append(labels(code, reach, bits, v, wide), 0), np.append(wide, n)
    after[edges], far[edges] = 0, edges  # nothing follows a text's end
    stop = np.append(True, wide == v + 1)
    at = np.flatnonzero(stop[:-1])
    while len(at) >= WALKS:
        count = wide[at] - at
        row, d = spread_edges(at, at, wide[at])
        from_ = at[row]
        k = d - from_
        for r in reach[:-1]:
            k += (d > r[from_]) * size
        # a quotient of two whole numbers, of which the upper one is a few hundred bits at most, is exact enough to tell any two apart
        share = (price[k] + after[d]) / (far[d] - from_)
        first = np.cumsum(count) - count
        least = np.minimum.reduceat(share, first)
        best = np.maximum.reduceat(np.where(share == least[row], d, 0), first)
        out[at] = best
        at = best[~stop[best]]
    for a in at.tolist():
        z = a + 1 + int(np.argmax(stop[a + 1 :]))
        rows, afters, fars = (reach[:, a:z] - a).tolist(), after[a : z + 1].tolist(), (far[a : z + 1] - a).tolist()
        plain, w = bits.tolist(), 0
        while w < z - a:
            choice = None
            top = rows[-1][w]
            if top - w <= 12:  # few ends: plain numbers are faster than arrays
                for d in range(top, w, -1):
                    x, y = label(code, rows, w, d, plain) + afters[d], fars[d] - w
                    if choice is None or x * choice[1] < choice[0] * y:
                        choice = (x, y, d)
                d = choice[2]
            else:
                ends = np.arange(w + 1, top + 1)
                share = (labels(code, reach, bits, np.full(len(ends), a + w), ends + a) + after[ends + a]) / (far[ends + a] - a - w)
                d = int(ends[len(ends) - 1 - np.argmin(share[::-1])])
            out[a + w] = a + d
            w = d
    return out


def least_cover(wide: np.ndarray) -> np.ndarray:
    """For each position the smallest reach, not before it, of the earlier ones; itself if there is none. Any reach is taken, also
    one that falls: each start covers the positions up to its reach, as two spans of a power of two."""
    n = len(wide)
    v = np.arange(n)
    level = np.frexp((wide - v).astype(np.float64))[1] - 1
    low = np.full(n + 1, INF, np.int64)
    for j in range(int(level.max(initial=0)), -1, -1):
        if j < level.max(initial=0):  # a span of the level above is two of this one
            h = 1 << j
            above = low.copy()
            low[h:] = np.minimum(low[h:], above[: n + 1 - h])
        k = v[level == j]
        np.minimum.at(low, k + 1, wide[k])
        np.minimum.at(low, wide[k] - (1 << j) + 1, wide[k])
    return np.where(low[:n] < INF, low[:n], v)


def occurrence_reach(t: bytes, edges: np.ndarray, code: Code, window: int, depth: int, steps: Iterable[tuple[int, np.ndarray, np.ndarray]] | None = None, **options) -> np.ndarray:
    """Like the reach of a text, with a finder's matches as the only pairs: the farthest end by a match of each offset class or a
    nearer one. A match gives pairs of all its lengths, but the ends of neighbours need not rise as those of the whole window do."""
    v = np.arange(len(t))
    out = np.tile(v + 1, (len(code.classes), 1))
    for _, length, dist in steps or finder_steps(t, window, depth, code.max_len, edges, **options):
        for r, bound in zip(out, code.bounds, strict=True):
            near = (dist > 0) & (dist <= bound)
            r[near] = np.maximum(r[near], (v + length)[near])
    return out


def fill_distances(t: bytes, steps: Iterable[tuple[int, int]], window: int) -> list[tuple[int, int, int]]:
    return [(v, d, 0 if d == v + 1 else nearest(t, v, d, window)) for v, d in steps]


def weigh_steps(code: Code, reach: list[list[int]], steps: list[tuple[int, int]]) -> int:
    """Bits of elements (src, dst) with their nearest sources, which the reach lists tell."""
    if not steps:
        return 0
    v, d = np.array(steps, np.int64).T
    bits = np.array(LengthTable(code).upto(int((d - v).max())), np.int64)
    return int(labels(code, [np.asarray(r) for r in reach], bits, v, d).sum())


def walked(link: np.ndarray) -> np.ndarray:
    """The places that walks from each begin come to, of texts in a row; link: where each place leads, never beyond its text. Every walk
    comes to the places that no link passes over, so the walks of all segments between them go on side by side."""
    n = len(link)
    stop, seen = np.append(True, np.maximum.accumulate(link) == np.arange(1, n + 1)), np.zeros(n + 1, bool)
    go, at = ~stop, np.flatnonzero(stop[:-1])
    while len(at) >= LANES:
        seen[at] = True
        at = link.take(at)
        at = at.compress(go.take(at))
    links, stops, marks = memoryview(link), memoryview(stop), memoryview(seen)  # the same numbers, faster one by one
    for v in at.tolist():
        going = True
        while going:
            marks[v] = True
            v = links[v]
            going = not stops[v]
    return np.flatnonzero(seen[:n])


def by_text(edges: np.ndarray, src: np.ndarray, bits: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(bits, elements) of each of the texts in a row, of elements in order."""
    at = np.searchsorted(src, edges)
    return np.diff(np.append(0, np.cumsum(bits))[at]), np.diff(at)


def pair_labels(code: Code, size: np.ndarray, dist: np.ndarray) -> np.ndarray:
    """Bits of elements by their size and the distance of their source; of size 1 they are literals."""
    kind = sum((dist > b for b in code.bounds[:-1]), np.zeros(len(size), np.int64))
    return np.where(size == 1, LITERAL_BITS, _offsets(code)[kind] + length_bits(code, int(size.max(initial=1)))[size])


def weigh(code: Code, elements: Iterable[tuple[int, int, int]]) -> int:
    return sum(LITERAL_BITS if d == v + 1 else code.pair_bits(x, d - v) for v, d, x in elements)


# --- explicit dictionaries ----------------------------------------------------------------------------------------


class Phrases:
    """A finite dictionary: phrase -> (rank, bits). Phrases and texts are strings, or both bytes."""

    def __init__(self, rows: Iterable[tuple[str | bytes, int, int]]) -> None:
        self.entries = {p: (rank, bits) for p, rank, bits in rows}
        self.sizes = sorted({len(p) for p in self.entries})

    def at(self, t: str | bytes, v: int) -> list[tuple[int, int, int]]:
        """(rank, end, bits) of the phrases that begin at v, in rank order."""
        found = ((self.entries.get(t[v : v + k]), v + k) for k in self.sizes if v + k <= len(t))
        return sorted((e[0], d, e[1]) for e, d in found if e)

    def edges(self, t: str | bytes) -> list[dict[int, int]]:
        return [{d: b for _, d, b in self.at(t, v)} for v in range(len(t))]

    def walk(self, t: str | bytes, choose: str = "all", k: int = 1, by: str = "longest") -> list[tuple[int, int, int]] | None:
        """(src, end, bits): the first, the best of the first k, or the best of all phrases that fit."""
        out, v = [], 0
        while v < len(t):
            fits = self.at(t, v)
            if not fits:
                return None
            some = fits[: 1 if choose == "first" else k if choose == "best_of" else len(fits)]
            _, d, b = max(some, key=(lambda x: (x[1], -x[2])) if by == "longest" else (lambda x: ((x[1] - v) / x[2], x[1])))
            out.append((v, d, b))
            v = d
        return out


#: Fewer lanes than this are followed one by one.
LANES = 32


class PhraseArrays:
    """A finite dictionary of strings as a trie in arrays, for texts in a row: the answers of `Phrases`, all texts at once."""

    def __init__(self, rows: Iterable[tuple[str, int, int]]) -> None:
        self.entries = {p: (rank, bits) for p, rank, bits in rows if p}
        self.sizes = sorted({len(p) for p in self.entries})
        letters = sorted({ord(c) for p in self.entries for c in p})
        self.kinds = np.zeros(letters[-1] + 2 if letters else 1, np.int64)  # the last one stands for all beyond
        self.kinds[letters] = np.arange(1, len(letters) + 1)
        self.width = len(letters) + 1
        links: dict[int, int] = {}
        up, depth, names = [0, 0], [0, 0], {}
        for p in self.entries:
            node = 1
            for i, c in enumerate(p, 1):
                key = node * self.width + int(self.kinds[ord(c)])
                if key not in links:
                    links[key] = len(up)
                    up.append(node)
                    depth.append(i)
                node = links[key]
            names[node] = p
        self.up, self.depth = np.array(up, np.int32), np.array(depth, np.int64)
        self.rank, self.bits, self.named = np.full(len(up), INF, np.int64), np.zeros(len(up), np.int64), np.zeros(len(up), bool)
        for node, p in names.items():
            self.rank[node], self.bits[node] = self.entries[p]
            self.named[node] = True
        self.table = None
        if (len(links) + 2) * self.width <= 1 << 22:
            self.table = np.zeros((len(links) + 2) * self.width, np.int32)
            self.table[list(links)] = list(links.values())
        self.keys = np.array(sorted(links), np.int64)
        self.to = np.array([links[k] for k in self.keys.tolist()], np.int32)

    def _step(self, at: np.ndarray) -> np.ndarray:
        if self.table is not None:
            return self.table[at]
        i = np.minimum(np.searchsorted(self.keys, at), len(self.keys) - 1)
        return np.where(self.keys[i] == at, self.to[i], 0)

    def row(self, texts: list[str]) -> PhraseRow:
        return PhraseRow(self, texts)


class PhraseRow:
    """Texts in a row, each followed by one place where nothing begins. The deepest node of the trie that a place leads to tells all
    phrases that begin there, so what is chosen is worked out once for each node that occurs."""

    def __init__(self, words: PhraseArrays, texts: list[str]) -> None:
        self.words = words
        ends = np.cumsum([len(t) + 1 for t in texts], dtype=np.int64)
        self.begin, self.last = np.concatenate([[0], ends[:-1]]), ends - 1
        points = np.frombuffer("".join(t + "\0" for t in texts).encode("utf-32-le"), np.uint32)
        kind = words.kinds[np.minimum(points, len(words.kinds) - 1)]
        kind[self.last] = 0
        n = self.n = len(kind)
        node = np.ones(n, np.int32)
        deep = node.copy()
        for k in range(1, min(max(words.sizes, default=0), n) + 1):
            node = words._step(node[: n - k + 1].astype(np.int64) * words.width + kind[k - 1 :])
            np.maximum(deep[: n - k + 1], node, out=deep[: n - k + 1])  # a node's number is above that of the one before it
        there = np.zeros(len(words.up), bool)
        there[deep] = True
        nodes = np.flatnonzero(there)
        number = np.zeros(len(words.up), np.intp)
        number[nodes] = np.arange(len(nodes))
        self.at = number[deep]
        self.fits = np.zeros((len(words.sizes), len(nodes)), np.int32)  # by node: the phrase of each size, 0 for none
        for k in range(max(words.sizes, default=0), 0, -1):
            here = words.depth[nodes] == k
            if k in words.sizes:
                self.fits[words.sizes.index(k)] = np.where(here & words.named[nodes], nodes, 0)
            nodes = np.where(here, words.up[nodes], nodes)
        v = np.arange(n)
        self.stop = np.append(True, np.maximum.accumulate(v + self._chosen("all", 1)[0][self.at]) == v + 1)  # no phrase passes over
        self.gap = np.zeros(n, bool)
        self.gap[self.last] = True
        self.walks: dict[bytes, tuple[np.ndarray, np.ndarray, np.ndarray]] = {}

    def _chosen(self, choose: str, k: int) -> tuple[np.ndarray, np.ndarray]:
        """(size, phrase) taken at each node; size 1 and phrase 0 where none fits."""
        words = self.words
        size, node = np.ones(self.fits.shape[1], np.int64), np.zeros(self.fits.shape[1], np.int32)
        if choose in ("first", "best_of"):
            ranks, sizes, v = words.rank[self.fits], np.array(words.sizes), np.arange(len(size))
            for _ in range(min(1 if choose == "first" else k, len(sizes))):
                j = np.argmin(ranks, axis=0)  # of equal ranks the shortest phrase
                longer = (ranks[j, v] < INF) & ((node == 0) | (sizes[j] > size))
                size[longer], node[longer] = sizes[j][longer], self.fits[j, v][longer]
                ranks[j, v] = INF
            return size, node
        best = np.full(len(size), -1.0)
        for s, f in zip(words.sizes, self.fits, strict=True):
            better = f > 0
            if choose == "cheapest":
                share = np.where(better, s / np.where(better, words.bits[f], 1), -2.0)
                better = share >= best
                best[better] = share[better]
            size[better], node[better] = s, f[better]
        return size, node

    def walk(self, choose: str = "all", k: int = 1) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(bits, elements, whether it comes to its end) of each text's walk. What a place chooses does not depend on the way to
        it, so the walks of all segments between the places that every cut has go on side by side."""
        size, node = self._chosen(choose, k)
        key = size.tobytes() + node.tobytes()
        if key not in self.walks:  # methods that choose alike at every node that occurs share one walk
            self.walks[key] = self._follow(size, node)
        return self.walks[key]

    def _follow(self, size: np.ndarray, node: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        bits = np.where(node > 0, self.words.bits[node], INF)
        size, stop, seen = size[self.at], self.stop, np.zeros(self.n, bool)
        at, go = np.flatnonzero(stop[:-1]), ~stop
        while len(at) >= LANES:
            seen[at] = True
            at = at + size.take(at)
            at = at.compress(go.take(at))
        sizes, stops, marks = memoryview(size), memoryview(stop), memoryview(seen)  # the same numbers, faster one by one
        for v in at.tolist():
            going = True
            while going:
                marks[v] = True
                v += sizes[v]
                going = not stops[v]
        seen &= ~self.gap
        at = np.flatnonzero(seen)
        ends = np.searchsorted(at, np.append(self.begin, self.n))
        bits = bits[self.at[at]]
        stuck, n = bits == INF, np.diff(ends)
        return _between(np.where(stuck, 0, bits), ends), n, _between(stuck, ends) == 0

    def path(self, fewest: bool = False) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(bits, elements, whether there is one) of each text's cheapest cut; with `fewest` each phrase counts as one bit."""
        return self.paths((fewest,))[0]

    def paths(self, kinds: tuple[bool, ...]) -> list[tuple[np.ndarray, np.ndarray, np.ndarray]]:
        """`path` with `fewest` as each of `kinds` says, in one pass. Segments are lanes, the longest first, and places as far
        from the begin of their lanes lie side by side: those at distance k from cell[k] on, one for each lane that reaches it."""
        words, at = self.words, self.at
        some = np.flatnonzero(self.fits.any(axis=1))
        prices = np.stack([(np.ones(len(words.bits), np.int64) if fewest else words.bits) * ONE + 1 for fewest in kinds], 1)
        prices[0] = INF
        weights = [(words.sizes[i], prices[self.fits[i]]) for i in some.tolist()]
        cut = np.flatnonzero(self.stop)
        lengths = np.diff(cut)
        mine = np.flatnonzero(~self.gap[cut[:-1]])
        begin, lengths = cut[:-1][mine], lengths[mine]
        ends = np.searchsorted(begin, np.append(self.begin, self.n))
        farthest = int(lengths.max(initial=0))
        order = np.argsort((farthest - lengths).astype(np.uint16 if farthest < 1 << 16 else np.int64), kind="stable")
        begin, lengths = begin[order], lengths[order]
        reach = np.searchsorted(-lengths, -np.arange(farthest + 2), "right")  # lanes of that length at least
        cell = np.cumsum(reach) - reach
        best = np.full((int(reach.sum()), len(kinds)), INF, np.int64)
        best[: len(begin)] = 0
        reaches, cells, k = reach.tolist(), cell.tolist(), 0
        while (live := reaches[k + 1]) >= LANES:
            here, now = at[begin[:live] + k], best[cells[k] : cells[k] + live]
            for s, w in weights:
                if k + s > farthest:
                    break
                far = reaches[k + s]  # no phrase passes over the end of a lane
                d = w.take(here[:far], axis=0)
                d += now[:far]  # INF and INF is still a number of 64 bits
                to = best[cells[k + s] : cells[k + s] + far]
                np.minimum(to, d, out=to)
            k += 1
        for kind in range(len(kinds)):
            fit: dict[int, list[tuple[int, int]]] = {}
            for lane, (a, size) in enumerate(zip(begin[:live].tolist(), lengths[:live].tolist(), strict=True)):
                one = best[cell[k : size + 1] + lane, kind].tolist()
                for v, i in enumerate(at[a + k : a + size].tolist()):
                    b = one[v]
                    if b < INF:
                        if i not in fit:
                            fit[i] = [(s, int(w[i, kind])) for s, w in weights if w[i, kind] < INF]
                        for s, w in fit[i]:
                            if (x := b + w) < one[v + s]:
                                one[v + s] = x
                best[cell[size] + lane, kind] = one[-1]
        whole = np.empty((len(begin), len(kinds)), np.int64)
        whole[order] = best[cell[lengths] + np.arange(len(begin))]
        out = []
        for weight in whole.T:
            fine = np.where(weight < INF, weight, 0)
            out.append((_between(fine // ONE, ends), _between(fine % ONE, ends), _between(weight >= INF, ends) == 0))
        return out


def _between(x: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """Sums of x from each of `ends` to the next."""
    return np.diff(np.append(0, np.cumsum(x, dtype=np.int64))[ends])


def gram_counts(texts: Iterable[str | None], max_len: int, least: int = 1) -> Counter:
    """Counts of all substrings of `least`..`max_len` characters."""
    out: Counter = Counter()
    for t in texts:
        for k in range(least, max_len + 1):
            out.update(t[i : i + k] for i in range(len(t) - k + 1)) if t else None
    return out


def summed(keys: np.ndarray, counts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct keys in order, with the sums of their counts."""
    if not len(keys):
        return keys, counts
    order = np.argsort(keys, kind="stable")
    keys = keys[order]
    first = np.flatnonzero(np.append(True, keys[1:] != keys[:-1]))
    return keys[first], np.add.reduceat(counts[order], first)


class GramCounts:
    """What `gram_counts` counts, text group by text group. Substrings of up to PACKED characters below U+10000 are numbers of 16
    bits a character: the longest ones are sorted, and shorter ones are their beginnings and the last ones of each text."""

    PACKED = 4
    HELD = 1 << 20  # distinct substrings of the largest size that are held before they are handed on

    def __init__(self, max_len: int, least: int = 1) -> None:
        self.max_len, self.least = max_len, least
        self.top = min(max_len, self.PACKED)
        self._clear()

    def _clear(self) -> None:
        none = np.zeros(0, np.uint64), np.zeros(0, np.int64)
        self.parts = {k: [none] for k in range(self.least, self.top + 1)}
        self.other: Counter = Counter()
        self.pending = 0

    def add(self, texts: Iterable[str | None]) -> bool:
        """Whether enough is held now to be handed on."""
        plain, sizes = [], []
        for t in texts:
            if not t:
                continue
            data = t.encode("utf-16-le")
            if len(data) != 2 * len(t):
                self.other.update(gram_counts([t], self.max_len, self.least))
                continue
            plain.append(data)
            sizes.append(len(t))
            if self.max_len > self.top:
                self.other.update(gram_counts([t], self.max_len, max(self.least, self.top + 1)))
        if plain and self.parts:
            self._add(np.frombuffer(b"".join(plain), np.uint16), np.array(sizes, np.int64))
        return self.held() + len(self.other) >= self.HELD

    def _add(self, x: np.ndarray, sizes: np.ndarray) -> None:
        kind, shift = (np.uint32, 8) if self.top * 8 <= 32 and x.max() < 256 else (np.uint64, 16)
        end = np.cumsum(sizes)
        inside = np.repeat(end, sizes) - np.arange(len(x))
        whole, x = x.astype(kind), x.astype(kind)
        for k in range(1, self.top + 1):
            if k > 1:
                whole = whole[:-1] << kind(shift) | x[k - 1 :]
            if k < self.least:
                continue
            some = whole[inside[: len(whole)] >= k] if k == self.top else whole[(end - k)[sizes >= k]]
            if len(some):
                keys, counts = np.unique(some, return_counts=True)
                if shift == 8:
                    keys = keys.astype(np.uint64)
                    keys = sum((keys >> np.uint64(8 * i) & np.uint64(255)) << np.uint64(16 * i) for i in range(k))
                self.parts[k].append((keys, counts))
                self.pending += len(keys)

    def held(self) -> int:
        if self.pending > self.HELD:
            for k, parts in self.parts.items():
                self.parts[k] = [summed(np.concatenate([a for a, _ in parts]), np.concatenate([b for _, b in parts]))]
            self.pending = 0
        return len(self.parts[self.top][0][0]) if self.parts else 0

    def take(self) -> tuple[list[str], np.ndarray]:
        """(substrings, counts) of what was added since the last call."""
        words, numbers = list(self.other), [np.array(list(self.other.values()), np.int64)]
        longer = None
        for k in sorted(self.parts, reverse=True):
            parts = self.parts[k] + ([(longer[0] >> np.uint64(16), longer[1])] if longer else [])
            longer = keys, counts = summed(np.concatenate([a for a, _ in parts]), np.concatenate([b for _, b in parts]))
            big = np.stack([(keys >> np.uint64(16 * i)).astype(np.uint16) for i in range(k)][::-1], 1)
            s = big.astype("<u2").tobytes().decode("utf-16-le")
            words += [s[i : i + k] for i in range(0, len(s), k)]
            numbers.append(counts)
        self._clear()
        return words, np.concatenate(numbers)


# --- bits ---------------------------------------------------------------------------------------------------------

_LITERALS = [format(c, "09b") for c in range(256)]


def write_bits(t: bytes, elements: Iterable[tuple[int, int, int]], code: Code) -> tuple[bytes, int]:
    lengths: dict[int, str] = {}
    out = []
    for v, d, x in elements:
        if d == v + 1:
            out.append(_LITERALS[t[v]])
        else:
            n = d - v
            if n not in lengths:
                lengths[n] = code.length_pattern(n)
            out.append(code.offset_pattern(x) + lengths[n])
    bits = "".join(out)
    n = len(bits)
    return (int(bits + "0" * (-n % 8), 2).to_bytes((n + 7) // 8, "big") if n else b""), n


def read_elements(data: bytes, n_bits: int, code: Code) -> tuple[bytes, list[tuple[int, int, int]]]:
    """The text and its elements; sources are copied so that they may run into what they describe."""
    bits = bin(int.from_bytes(b"\x01" + data, "big"))[3:][:n_bits] if n_bits else ""
    out, elements, at = bytearray(), [], 0
    heads = [(c.prefix, c.width, c.base) for c in code.classes]
    while at < n_bits:
        v = len(out)
        if bits[at] == "0":
            out.append(int(bits[at + 1 : at + 9], 2))
            elements.append((v, v + 1, 0))
            at += 9
            continue
        at += 1
        prefix, width, base = next(h for h in heads if bits.startswith(h[0], at))
        at += len(prefix)
        dist = int(bits[at : at + width], 2) + base
        length, at = code.read_length(bits, at + width)
        if dist >= length:
            out += out[v - dist : v - dist + length]
        else:
            out += (out[v - dist :] * (length // dist + 1))[:length]
        elements.append((v, v + length, dist))
    return bytes(out), elements


def follow(link: np.ndarray, at: int, to: int) -> np.ndarray:
    """The places from `at` on, each link leading to the next, before `to`."""
    links, out = memoryview(np.ascontiguousarray(link)), []
    while at != to:
        out.append(at)
        at = links[at]
    return np.array(out, np.int64)


def nearest_arrays(t: bytes, src: np.ndarray, dst: np.ndarray, window: int, edges: np.ndarray, grams: list[np.ndarray]) -> np.ndarray:
    """Distances of the nearest sources of elements (src, dst) of texts in a row, 0 for literals. Of short ones the previous
    place of their bytes is known."""
    dist, size = np.zeros(len(src), np.int64), dst - src
    for m, prev in enumerate(grams, 2):
        at = src[size == m]
        dist[size == m] = at - prev[at]
    far = np.flatnonzero(size > len(grams) + 1 if grams else size > 1)
    first = edges[np.searchsorted(edges, src[far], "right") - 1]
    for i, v, d, a in zip(far.tolist(), src[far].tolist(), dst[far].tolist(), first.tolist(), strict=True):
        dist[i] = v - t.rfind(t[v:d], max(a, v - window), d - 1)
    return dist


#: An element of at most this many bits is written by a shift into one or two words of 64 bits.
WORD_BITS = 56


def write_arrays(t: bytes, edges: np.ndarray, src: np.ndarray, dst: np.ndarray, dist: np.ndarray, code: Code) -> list[tuple[bytes, int, int]]:
    """(payload, bits, elements) of each of the texts in a row: what `write_bits` writes."""
    size = dst - src
    x = np.frombuffer(t, np.uint8)
    bits, value = np.full(len(src), LITERAL_BITS, np.int64), x[src].astype(np.uint64)
    pair = np.flatnonzero(size > 1)
    lengths, which = np.unique(size[pair], return_inverse=True)
    patterns = [code.length_pattern(n) for n in lengths.tolist()]
    long = np.array([len(p) + max(c.bits for c in code.classes) > WORD_BITS for p in patterns], bool)
    values = np.array([0 if z else int(p, 2) for p, z in zip(patterns, long, strict=True)], np.uint64)
    widths = np.array([0 if z else len(p) for p, z in zip(patterns, long, strict=True)], np.int64)
    kind = np.searchsorted(code.bounds, dist[pair])
    head = np.array([int("1" + c.prefix, 2) << c.width for c in code.classes], np.uint64)[kind] | (dist[pair] - np.array([c.base for c in code.classes])[kind]).astype(np.uint64)
    bits[pair] = _offsets(code)[kind] + widths[which]
    value[pair] = head << widths[which].astype(np.uint64) | values[which]
    bounds = np.searchsorted(src, edges)
    before = np.concatenate([[0], np.cumsum(bits)])
    n_bits = before[bounds[1:]] - before[bounds[:-1]]
    words = np.concatenate([[0], np.cumsum(-(-n_bits // 64))])
    at = before[:-1] + np.repeat(words[:-1] * 64 - before[bounds[:-1]], np.diff(bounds))
    word, over = at >> 6, (at & 63) + bits - 64
    out = np.zeros(int(words[-1]) + 1, np.uint64)
    if len(src):
        part = np.where(over > 0, value >> np.maximum(over, 0).astype(np.uint64), value << np.maximum(-over, 0).astype(np.uint64))
        first = np.flatnonzero(np.append(True, word[1:] != word[:-1]))
        out[word[first]] = np.bitwise_or.reduceat(part, first)
        cross = over > 0
        out[word[cross] + 1] |= value[cross] << (64 - over[cross]).astype(np.uint64)
    data = out.astype(">u8").tobytes()
    odd = set((np.searchsorted(edges, src[pair[long[which]]], "right") - 1).tolist()) if long.any() else ()
    done = []
    for i, (a, b) in enumerate(zip(bounds[:-1].tolist(), bounds[1:].tolist(), strict=True)):
        if i in odd:
            lo = int(edges[i])
            own = zip((src[a:b] - lo).tolist(), (dst[a:b] - lo).tolist(), dist[a:b].tolist(), strict=True)
            done.append((*write_bits(t[lo : int(edges[i + 1])], own, code), b - a))
        else:
            n, w = int(n_bits[i]), int(words[i]) * 8
            done.append((data[w : w + (n + 7) // 8], n, b - a))
    return done


PEEK = 16  # bits that are looked up at once


@lru_cache(maxsize=16)
def _reading(code: Code) -> tuple[np.ndarray, ...] | None:
    """By the next PEEK bits: class of the head (0: literal), length and its bits (0 where it takes more). None for heads that do not fit."""
    if max(c.bits for c in code.classes) > PEEK:
        return None
    kind, length, width = np.zeros(1 << PEEK, np.int8), np.zeros(1 << PEEK, np.int64), np.zeros(1 << PEEK, np.int64)

    def span(pattern: str) -> slice:
        rest = PEEK - len(pattern)
        return slice(int(pattern, 2) << rest, (int(pattern, 2) + 1) << rest)

    for k, c in enumerate(code.classes, 1):
        kind[span("1" + c.prefix)] = k
    for n in range(2, (code.max_len or 1 << PEEK) + 1):
        pattern = code.length_pattern(n)
        if len(pattern) > PEEK:
            break
        length[span(pattern)], width[span(pattern)] = n, len(pattern)
    return kind, length, width


def read_arrays(data: list[bytes], n_bits: list[int], code: Code) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(where the elements of each payload begin, and the end of the last; length, distance and literal byte of each element)."""
    kind_of, length_of, width_of = _reading(code)
    starts = np.cumsum([0, *map(len, data)])
    x = np.frombuffer(b"".join(data) + bytes(8), np.uint8).astype(np.uint32)
    m = int(starts[-1]) + 4
    word = x[:m] << np.uint32(24) | x[1 : m + 1] << np.uint32(16) | x[2 : m + 2] << np.uint32(8) | x[3 : m + 3]
    peek = ((word[:, None] >> (np.uint32(16) - np.arange(8, dtype=np.uint32))) & np.uint32(0xFFFF)).astype(np.uint16).ravel()
    heads = np.array([LITERAL_BITS, *(c.bits for c in code.classes)], np.int64)
    last = len(peek) - 1
    head_of, wide_of = np.where(kind_of > 0, heads[kind_of], 0).tolist(), width_of.tolist()
    bits, at, counts, slow = memoryview(peek), [], [0], {}  # numbers one by one are faster so
    for i, n in enumerate(n_bits):
        p = base = int(starts[i]) * 8
        end, text = base + n, None
        while p < end:
            at.append(p)
            h = head_of[bits[p]]
            if not h:
                p += LITERAL_BITS
                continue
            p += h
            s = wide_of[bits[p]]
            if not s:  # a long element
                text = text or bin(int.from_bytes(b"\x01" + data[i], "big"))[3:][:n]
                slow[len(at) - 1], q = code.read_length(text, p - base)
                s = q + base - p
            p += s
        counts.append(len(at))
    at = np.array(at, np.int64)
    seen = peek[at].astype(np.int64)
    kind = kind_of[seen]
    literal = np.where(kind == 0, seen >> (PEEK - LITERAL_BITS) & 255, 0)
    length = np.where(kind == 0, 1, length_of[peek[np.minimum(at + heads[kind], last)]])
    if slow:
        length[list(slow)] = list(slow.values())
    dist = np.zeros(len(at), np.int64)
    for k, c in enumerate(code.classes, 1):
        dist[kind == k] = (seen[kind == k] >> (PEEK - c.bits) & ((1 << c.width) - 1)) + c.base
    return np.array(counts), length, dist, literal


def copied(length: np.ndarray, dist: np.ndarray, literal: np.ndarray) -> bytes:
    """The bytes that elements in a row describe: each place points to its source until all point to literals."""
    end = np.cumsum(length)
    n = int(end[-1]) if len(end) else 0
    kind = np.int32 if n < 1 << 31 else np.int64
    to = np.arange(n, dtype=kind) - np.repeat(dist.astype(kind), length)
    x = np.zeros(n, np.uint8)
    plain = dist == 0
    x[end[plain] - 1] = literal[plain]
    fixed = np.repeat(plain, length)
    open_ = np.flatnonzero(~fixed)
    while len(open_):
        aim = to[open_]
        open_, aim = open_[go := ~fixed[aim]], aim[go]
        to[open_] = to[aim]
    return x[to].tobytes()


def read_texts(data: list[bytes], n_bits: list[int], code: Code, most: int) -> Iterator[tuple[int, list[bytes], list[int]]]:
    """(index of the first, texts, elements of each) of payloads: some at a time, so that those of one step have `most` bytes
    together or are one text."""
    if _reading(code) is None:
        for i, (x, n) in enumerate(zip(data, n_bits, strict=True)):
            t, elements = read_elements(x, n, code)
            yield i, [t], [len(elements)]
        return
    bounds, length, dist, literal = read_arrays(data, n_bits, code)
    size = np.diff(np.concatenate([[0], np.cumsum(length)])[bounds])
    lo = 0
    while lo < len(size):
        hi = max(lo + 1, lo + int(np.searchsorted(np.cumsum(size[lo:]), most, "right")))
        a, b = bounds[lo], bounds[hi]
        t = copied(length[a:b], dist[a:b], literal[a:b])
        cuts = np.concatenate([[0], np.cumsum(size[lo:hi])]).tolist()
        yield lo, [t[u:w] for u, w in zip(cuts[:-1], cuts[1:], strict=True)], np.diff(bounds[lo : hi + 1]).tolist()
        lo = hi
