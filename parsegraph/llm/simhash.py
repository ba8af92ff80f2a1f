"""SimHash near-duplicates: tiled exact comparison of fingerprints by exclusive-or and bit counts.

Only distinct fingerprints are compared. A tile holds the fingerprints whose four 16-bit parts have given population
counts; the distance of two fingerprints is at least the sum of the differences of these counts, so pairs of tiles
whose counts differ by more than the radius are skipped, and the rest are compared in full, in blocks. Each pair of
tiles hands on a spanning set of links, never all pairs, and the components are found on those.

Defined cases: null, empty and white-space texts have fingerprint 0 and are linked like any other; a null doc_id gets a
fingerprint and the component of its class (null if the class has no id); repeated rows stay repeated; an empty table
gives no rows.
"""

from __future__ import annotations

import itertools

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut, spread, text_slices
from .components import connected_components

RADIUS = 2
TILE_ROWS = 32_768
PARTS = 4
_SEED = 42


def fingerprints_of(texts: list, shingle: int = 3) -> np.ndarray:
    """64-bit fingerprints as signed integers."""
    digest, hashes = xxhash.xxh64_intdigest, []
    for t in texts:
        words = t.encode().lower().split() if t else []  # bytes: only A-Z change, only ASCII white space splits
        if len(words) <= shingle:
            mine = [digest(b" ".join(words), _SEED)] if words else []
        else:
            whole = b" ".join(words)
            ends = list(itertools.accumulate(len(w) + 1 for w in words))
            starts = [0, *ends]
            mine = [digest(whole[a : b - 1], _SEED) for a, b in zip(starts, ends[shingle - 1 :], strict=False)]
        hashes.append(np.array(mine, np.uint64))
    return majority(hashes)


def majority(hashes: list[np.ndarray]) -> np.ndarray:
    """For each array of 64-bit hashes the bits that are set in over half of them, as signed integers; 0 for none."""
    n = np.array([len(h) for h in hashes], np.int64)
    out = np.zeros(len(n), np.uint64)
    full = np.flatnonzero(n)
    if len(full):
        at = np.concatenate([[0], np.cumsum(n[full])[:-1]])
        every, one = np.concatenate(hashes), np.uint64(1)
        for k in map(np.uint64, range(64)):  # bit by bit: memory stays at a few numbers for each hash
            counts = np.add.reduceat((every >> k) & one, at).astype(np.int64)
            out[full] |= (counts * 2 > n[full]).astype(np.uint64) << k
    return out.view(np.int64)


def fingerprint(docs: DataFrame, shingle: int = 3) -> DataFrame:
    """doc_id, fp (long)."""

    def run(batches):
        for b in batches:
            f = [fingerprints_of(texts, shingle) for _, _, texts in text_slices(b.column("text"))]
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array(np.concatenate(f) if f else np.zeros(0, np.int64))], names=["doc_id", "fp"])

    d = spread(docs.select(F.col("doc_id").cast("long"), "text"))
    return d.mapInArrow(run, "doc_id long, fp long")


def _steps(radius: int, parts: int) -> list[tuple[int, ...]]:
    """Differences of part counts within the radius, one of each opposite pair, zero first."""
    found = [d for d in itertools.product(range(-radius, radius + 1), repeat=parts) if sum(map(abs, d)) <= radius]
    return [tuple([0] * parts)] + [d for d in found if d > tuple([0] * parts)]


def spanning_links(left: np.ndarray, right: np.ndarray | None, radius: int, block: tuple[int, int] = (512, 4096)) -> tuple[np.ndarray, np.ndarray]:
    """Links that connect what is within the radius across two tiles (or inside one): at most one for each node."""
    nodes = left if right is None else np.concatenate([left, right])
    b0 = 0 if right is None else len(left)
    root = np.arange(len(nodes))
    for i in range(0, len(left), block[0]):
        x = left[i : i + block[0]]
        for j in range(i if right is None else 0, len(nodes) - b0, block[1]):
            y = nodes[b0 + j : b0 + j + block[1]]
            r, c = np.nonzero(np.bitwise_count(x[:, None] ^ y[None, :]) <= radius)
            r, c = r + i, c + j + b0
            while len(r):
                p, q = root[r], root[c]
                apart = p != q
                if not apart.any():
                    break
                r, c, p, q = r[apart], c[apart], p[apart], q[apart]
                np.minimum.at(root, np.maximum(p, q), np.minimum(p, q))
                while not np.array_equal(nxt := root[root], root):
                    root = nxt
    moved = np.flatnonzero(root != np.arange(len(nodes)))
    return nodes[moved], nodes[root[moved]]


def link(fps: DataFrame, radius: int = RADIUS, parts: int = PARTS, most: int = TILE_ROWS) -> DataFrame:
    """Distinct fp (long) -> links (a, b) whose closure is that of all pairs within the radius.

    A tile of more than about `most` fingerprints is cut into blocks, and each pair of blocks is a group of its own, so no task
    takes a whole hot tile. The table of tile sizes has at most (width + 1) ** parts rows (83,521 at 4 parts).
    """
    width = 64 // parts
    base = width + 1 + 2 * radius
    counts = [F.bit_count(F.shiftrightunsigned("fp", width * k).bitwiseAND((1 << width) - 1)) + radius for k in range(parts)]
    tile = sum((c * base**k for k, c in enumerate(counts)), F.lit(0)).cast("long")
    steps = _steps(radius, parts)
    moves = [sum(x * base**k for k, x in enumerate(d)) for d in steps]
    tiled = fps.select("fp", tile.alias("tile"))
    large = tiled.groupBy("tile").agg(F.ceil(F.count("*") / most).cast("int").alias("blocks")).where("blocks > 1").collect()
    blocks = {r.tile: r.blocks for r in large}
    of = lambda t: F.coalesce(F.element_at(sizes, t), F.lit(1)) if blocks else F.lit(1)
    sizes = F.create_map(*[F.lit(x).cast("long") if i % 2 == 0 else F.lit(x) for i, x in enumerate(y for r in blocks.items() for y in r)]) if blocks else None
    mine = F.pmod(F.xxhash64("fp"), of(F.col("tile"))).cast("int")
    tiled = tiled.withColumn("mine", mine)
    # a pair of tiles is named by its first tile and the step to the other, a pair of their blocks by two numbers
    every = lambda n, f: F.transform(F.sequence(F.lit(0), n - 1), f)
    key = lambda pair, i, j, second: F.struct(pair.alias("pair"), i.cast("int").alias("i"), j.cast("int").alias("j"), second.alias("second"))
    own, t = F.col("mine"), F.col("tile")
    as_left = lambda k, m: every(of(t + m), lambda j: key(t * len(steps) + k, own, j, F.lit(False)))
    as_right = lambda k, m: every(of(t - m), lambda i: key((t - m) * len(steps) + k, i, own, F.lit(True)))
    groups = [every(of(t), lambda j: key(t * len(steps), F.least(own, j), F.greatest(own, j), own > j))]
    groups += [f(k, m) for k, m in enumerate(moves) if k for f in (as_left, as_right)]
    if blocks:
        dealt = tiled.select("fp", F.explode(F.concat(*groups)).alias("x")).select("fp", "x.*")
        dealt = dealt.select(F.xxhash64("pair", "i", "j").alias("group"), ((F.col("pair") % len(steps) == 0) & (F.col("i") == F.col("j"))).alias("alone"), "second", "fp")
    else:
        as_first = [F.struct((t * len(steps) + k).alias("group"), F.lit(k == 0).alias("alone"), F.lit(False).alias("second")) for k in range(len(steps))]
        as_second = [F.struct(((t - m) * len(steps) + k).alias("group"), F.lit(False).alias("alone"), F.lit(True).alias("second")) for k, m in enumerate(moves) if k]
        dealt = tiled.select("fp", F.explode(F.array(*as_first, *as_second)).alias("x")).select("x.group", "x.alone", "x.second", "fp")
    n = int(dealt.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    dealt = dealt.repartition(n, "group").sortWithinPartitions("group", "second")

    def compare(group: np.ndarray, alone: np.ndarray, second: np.ndarray, fp: np.ndarray):
        cuts = np.flatnonzero(np.diff(group)) + 1
        out_a, out_b = [], []
        for lo, hi in zip([0, *cuts], [*cuts, len(group)], strict=True):
            m = lo + int(np.searchsorted(second[lo:hi], True))
            if alone[lo]:
                a, b = spanning_links(fp[lo:hi], None, radius) if hi - lo > 1 else (fp[:0], fp[:0])
            elif lo < m < hi:
                a, b = spanning_links(fp[lo:m], fp[m:hi], radius)
            else:
                continue
            out_a.append(a)
            out_b.append(b)
        none = np.zeros(0, np.uint64)
        a, b = (np.concatenate(x) if x else none for x in (out_a, out_b))
        return pa.RecordBatch.from_arrays([pa.array(a.view(np.int64)), pa.array(b.view(np.int64))], names=["a", "b"])

    def run(batches):
        held: list[tuple] = []  # the rows of the pair that the last batch ended in
        for batch in batches:
            if not batch.num_rows:
                continue
            now = (batch.column("group").to_numpy(), batch.column("alone").to_numpy(zero_copy_only=False), batch.column("second").to_numpy(zero_copy_only=False), batch.column("fp").to_numpy().view(np.uint64))
            if held and now[0][-1] == held[0][0][-1]:
                held.append(now)
                continue
            last = int(np.searchsorted(now[0], now[0][-1]))
            yield compare(*(np.concatenate(x) for x in zip(*held, tuple(v[:last] for v in now), strict=True)))
            held = [tuple(v[last:] for v in now)]
        if held:
            yield compare(*(np.concatenate(x) for x in zip(*held, strict=True)))

    return dealt.mapInArrow(run, "a long, b long")


def near_duplicates(docs: DataFrame, radius: int = RADIUS, shingle: int = 3) -> DataFrame:
    """doc_id, fp (long), component_id (smallest doc_id reachable) and class_fp (smallest fingerprint reachable)."""
    marked = cut(fingerprint(docs, shingle))
    classes = cut(marked.groupBy("fp").agg(F.min("doc_id").alias("first_id")))
    joined = connected_components(link(classes.select("fp"), radius)).toDF("fp", "class_fp")
    classes = classes.join(joined, "fp", "left").select("fp", "first_id", F.coalesce("class_fp", "fp").alias("class_fp"))
    smallest = classes.groupBy("class_fp").agg(F.min("first_id").alias("component_id"))
    classes = classes.join(smallest, "class_fp").select("fp", "class_fp", "component_id")
    return marked.join(classes, "fp").select("doc_id", "fp", "component_id", "class_fp")
