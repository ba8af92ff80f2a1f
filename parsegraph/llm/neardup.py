"""Near copies by the Jaccard similarity of word shingles: SimHash groups and banded minima find candidates, an exact
comparison decides.

SimHash within 2 bits finds copies, but few of the pairs at similarity 0.8, whose fingerprints differ in 10 bits or so; a
radius that reached them would compare nearly all pairs. So a SimHash group is one bucket of candidates, and each band of
minima gives another.

Texts with the same shingle set are one class from the start. Classes that share a bucket are compared
by their sets, so no pair below the similarity is ever linked; a pair at exactly 0.8 escapes all bands once in 37,000,
a more similar one less often. A bucket is linked in two rounds: each class with a few others drawn at random, then every pair that is
still apart, in those buckets that hold more than one component by then. Large groups of copies hold together after the first round and cost a few comparisons for each class, and the components are those of all pairs.

Defined cases: null, empty and white-space texts are one class; a text of fewer words than a shingle is one shingle; a
null doc_id is an id like any other for the classes; an empty table gives no rows.
"""

from __future__ import annotations

import itertools
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import alone, carried, cut, others, restored, spread, text_slices, written
from .components import connected_components
from .simhash import link, majority

SHINGLE = 5
SIMILARITY = (4, 5)  # as a fraction, so that the comparison is exact
BANDS, ROWS = 20, 4
NEIGHBOURS = 2
CELLS = 128
BLOCK = 1024  # classes of a bucket that are compared in one go
_SEED = 42
_draw = np.random.default_rng(_SEED)
_XOR = _draw.integers(0, 1 << 63, BANDS * ROWS, np.uint64)
_ODD = _draw.integers(0, 1 << 63, BANDS * ROWS, np.uint64) * np.uint64(2) + np.uint64(1)
_MIX = np.uint64(0x9E3779B97F4A7C15)


def shingle_set(text: str | None, shingle: int = SHINGLE) -> np.ndarray:
    """Sorted distinct hashes of the word shingles."""
    words = text.encode().lower().split() if text else []  # bytes: only A-Z change, only ASCII white space splits
    whole, digest = b" ".join(words), xxhash.xxh64_intdigest
    if len(words) <= shingle:
        return np.array([digest(whole, _SEED)] if words else [], np.uint64)
    ends = list(itertools.accumulate(len(w) + 1 for w in words))
    return np.unique(np.array([digest(whole[a : b - 1], _SEED) for a, b in zip([0, *ends], ends[shingle - 1 :], strict=False)], np.uint64))


def alike(a: np.ndarray, b: np.ndarray) -> bool:
    """Whether two sets have at least the wanted Jaccard similarity."""
    both = len(np.intersect1d(a, b, assume_unique=True))
    return both * SIMILARITY[1] >= (len(a) + len(b) - both) * SIMILARITY[0]


def band_keys(sets: list[np.ndarray]) -> np.ndarray:
    """One row of BANDS keys for each (non-empty) set."""
    hashes = np.concatenate(sets)
    at = np.concatenate([[0], np.cumsum([len(s) for s in sets])[:-1]])
    out = np.empty((len(sets), BANDS), np.uint64)
    for b in range(BANDS):
        key = np.full(len(sets), b + 1, np.uint64)
        for k in range(b * ROWS, (b + 1) * ROWS):
            key = (key ^ np.minimum.reduceat((hashes ^ _XOR[k]) * _ODD[k], at)) * _MIX
            key ^= key >> np.uint64(29)
        out[:, b] = key
    return out


def sketch_of(shingles: np.ndarray) -> bytes:
    """How many of the set's hashes fall into each of CELLS cells, as unsigned 16-bit numbers: two sets have at most the sum
    of the cells' smaller counts in common, so pairs that cannot be alike are told without their texts."""
    if len(shingles) > 1_000_000:
        return b"\xff\xff" * CELLS  # a text of many megabytes bounds nothing
    return np.bincount((shingles >> np.uint64(40)) % np.uint64(CELLS), minlength=CELLS).astype(np.uint16).tobytes()


def mark(docs: DataFrame) -> DataFrame:
    """The rows of docs with set_fp (long, 0 for no words), sim_fp (SimHash fingerprint), set_size, bands and sketch (null where
    no other set can be alike)."""
    least = SIMILARITY[0]  # sets that differ and are alike have at least so many shingles

    def run(batches):
        alone("near_dedup")
        for b in batches:
            fps, sims, sizes, bands, cells = [], [], [], [], []
            for _, _, texts in text_slices(b.column("text")):
                sets = [shingle_set(t) for t in texts]
                fps += [xxhash.xxh64_intdigest(s.tobytes(), _SEED) if len(s) else 0 for s in sets]
                sims.append(majority(sets))
                sizes += [len(s) for s in sets]
                large = [s for s in sets if len(s) >= least]
                keys = iter(band_keys(large).view(np.int64) if large else ())
                bands += [next(keys) if len(s) >= least else None for s in sets]
                cells += [sketch_of(s) if len(s) >= least else None for s in sets]
            more = [pa.array(np.array(fps, np.uint64).view(np.int64)), pa.array(np.concatenate(sims) if sims else np.zeros(0, np.int64)), pa.array(sizes, pa.int64()), pa.array(bands, pa.list_(pa.int64())), pa.array(cells, pa.binary())]
            yield pa.RecordBatch.from_arrays([*b.columns, *more], names=[*b.schema.names, "set_fp", "sim_fp", "set_size", "bands", "sketch"])

    schema = T.StructType([*docs.schema.fields, T.StructField("set_fp", T.LongType()), T.StructField("sim_fp", T.LongType()), T.StructField("set_size", T.LongType()), T.StructField("bands", T.ArrayType(T.LongType())), T.StructField("sketch", T.BinaryType())])
    return spread(docs).mapInArrow(run, schema)


def runs(batches, names: tuple[str, ...]) -> Iterator[list[np.ndarray]]:
    """The rows of each value of the first (sorted) column, one array for each column."""
    held: list[list[np.ndarray]] = []
    for batch in batches:
        if not batch.num_rows:
            continue
        now = [batch.column(n).to_numpy(zero_copy_only=False) for n in names]
        cuts = [0, *(np.flatnonzero(np.diff(now[0])) + 1).tolist(), len(now[0])]
        for lo, hi in itertools.pairwise(cuts):
            if held and held[0][0][-1] != now[0][lo]:
                yield [np.concatenate(x) for x in zip(*held, strict=True)]
                held = []
            held.append([v[lo:hi] for v in now])
    if held:
        yield [np.concatenate(x) for x in zip(*held, strict=True)]


def mixed_buckets(classes: DataFrame) -> DataFrame:
    """set_fp and bands, as (bucket, n) structs, of the classes (set_fp, label, bands) that share a bucket with another label:
    n classes are in the bucket. Only ids and labels are dealt out here; wide columns are joined on once afterwards."""
    each = classes.select(F.explode("bands").alias("bucket"), "set_fp", "label")
    mixed = each.groupBy("bucket").agg(F.min("label").alias("lo"), F.max("label").alias("hi"), F.count("*").alias("n")).where("lo < hi")
    return each.join(mixed.select("bucket", "n"), "bucket").groupBy("set_fp").agg(F.collect_list(F.struct("bucket", "n")).alias("bands"))


def candidates(classes: DataFrame, every: bool) -> DataFrame:
    """Pairs (a, b) of classes (set_fp, set_size, label, bands of mixed_buckets(), sketch) of one bucket that are apart and
    near enough in size: each with the next NEIGHBOURS classes in an order that is drawn anew for each bucket, or every pair.

    A bucket of more than BLOCK classes is cut into blocks by hash. Neighbours are drawn inside a block; every pair is
    found by meeting each block with itself and with each other, so no task holds more than two blocks of a bucket."""
    rows = classes.select(F.explode("bands").alias("in"), "set_fp", "set_size", "label", "sketch")
    rows = rows.select("in.*", "set_fp", "set_size", "label", "sketch").withColumn("blocks", F.ceil(F.col("n") / BLOCK))
    rows = rows.withColumn("own", F.pmod(F.xxhash64("set_fp", "bucket"), "blocks"))
    if every:
        rows = rows.withColumn("met", F.explode(F.sequence(F.lit(0).cast("long"), F.col("blocks") - 1)))
        rows = rows.withColumn("bucket", F.xxhash64("bucket", F.least("own", "met"), F.greatest("own", "met")))
    else:
        rows = rows.withColumn("bucket", F.xxhash64("bucket", "own"))
    rows = rows.select("bucket", "own", "set_fp", "set_size", "label", "sketch")
    low, high = SIMILARITY

    def near(i, j, own, fp, size, label, cells):
        """Of the pairs of positions, those that are apart and may be alike, as two columns."""
        far = (label[i] != label[j]) & (np.minimum(size[i], size[j]) * high >= np.maximum(size[i], size[j]) * low)
        if own[0] != own[-1]:  # two blocks: pairs inside a block are found where it meets itself
            far &= own[i] != own[j]
        i, j = i[far], j[far]
        most = np.minimum(cells[i], cells[j]).sum(axis=1, dtype=np.int64)
        some = most * high >= (size[i] + size[j] - most) * low
        i, j = i[some], j[some]
        return np.stack([np.minimum(fp[i], fp[j]), np.maximum(fp[i], fp[j])])

    def pairs_of(bucket, own, fp, size, label, cells):
        n = len(fp)
        cells = np.frombuffer(b"".join(cells), np.uint16).reshape(n, CELLS)
        if every and n > 64:
            order = np.lexsort((label, own))
            own, fp, size, label, cells = own[order], fp[order], size[order], label[order], cells[order]
            for i in range(n - 1):
                yield near(np.full(n - 1 - i, i), np.arange(i + 1, n), own, fp, size, label, cells)
        elif every:
            order = np.argsort(own, kind="stable")
            yield near(*np.triu_indices(n, 1), own[order], fp[order], size[order], label[order], cells[order])
        else:
            order = np.argsort((fp.view(np.uint64) ^ bucket.view(np.uint64)) * _MIX, kind="stable")
            own, fp, size, label, cells = own[order], fp[order], size[order], label[order], cells[order]
            for k in range(1, min(NEIGHBOURS, n - 1) + 1):
                yield near(np.arange(n), (np.arange(n) + k) % n, own, fp, size, label, cells)

    def run(batches):
        def batch():
            a, b = np.concatenate(held, axis=1)
            return pa.RecordBatch.from_arrays([pa.array(a), pa.array(b)], names=["a", "b"])

        held, n = [], 0
        for group in runs(batches, ("bucket", "own", "set_fp", "set_size", "label", "sketch")):
            if group[4].min() == group[4].max():
                continue
            for found in pairs_of(*group):
                held.append(found)
                n += found.shape[1]
                if n >= 1 << 16 or len(held) >= 1 << 12:
                    yield batch()
                    held, n = [], 0
        if held:
            yield batch()

    n = int(classes.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return rows.repartition(n, "bucket").sortWithinPartitions("bucket").mapInArrow(run, "a long, b long")


def simhash_pairs(classes: DataFrame) -> DataFrame:
    """Pairs (a, b) of classes that SimHash groups: equal fingerprints, and links within its radius."""
    named = classes.where("bands is not null").groupBy("sim_fp").agg(F.min("set_fp").alias("named"), F.count("*").alias("n"))
    equal = classes.where("bands is not null").join(named.where("n > 1"), "sim_fp").where("set_fp <> named").select(F.col("named").alias("a"), F.col("set_fp").alias("b"))
    close = link(named.select(F.col("sim_fp").alias("fp"))).toDF("x", "y")
    ends = named.select("sim_fp", "named")
    linked = close.join(ends.toDF("x", "p"), "x").join(ends.toDF("y", "q"), "y").select(F.least("p", "q").alias("a"), F.greatest("p", "q").alias("b"))
    return equal.union(linked)


def verified(pairs: DataFrame, texts: DataFrame) -> DataFrame:
    """The pairs (a, b) whose sets are alike. texts: set_fp and one text of each class."""
    first, second = texts.toDF("a", "text_a"), texts.toDF("b", "text_b")

    def run(batches):
        known: dict[int, np.ndarray] = {}
        for batch in batches:
            a, b = batch.column("a").to_pylist(), batch.column("b").to_pylist()
            keep = []
            for i in range(batch.num_rows):
                for fp, column in ((a[i], "text_a"), (b[i], "text_b")):
                    if fp not in known:
                        if len(known) >= 1024:
                            known.clear()
                        known[fp] = shingle_set(batch.column(column)[i].as_py())
                x = known.get(a[i])
                x = shingle_set(batch.column("text_a")[i].as_py()) if x is None else x
                keep.append(alike(x, known[b[i]]))
            yield batch.select(["a", "b"]).filter(pa.array(keep, pa.bool_()))

    return pairs.join(first, "a").join(second, "b").select("a", "b", "text_a", "text_b").mapInArrow(run, "a long, b long")


def labelled(marked: DataFrame) -> DataFrame:
    """set_fp, class_fp (the smallest set_fp reachable) and first (the row that comes first) of every class of the
    materialised rows of mark(), which have a unique column _row and a column _order that begins with what rows are
    preferred by and ends with _row."""
    classes = cut(marked.groupBy("set_fp").agg(F.min("_order").alias("first"), F.first("sim_fp").alias("sim_fp"), F.first("set_size").alias("set_size"), F.first("bands").alias("bands"), F.first("sketch").alias("sketch")))
    similar = cut(simhash_pairs(classes))
    named = classes.where("bands is not null").withColumn("label", F.col("set_fp"))
    wide = named.select("set_fp", "set_size", "label", F.col("first._row").alias("_row"), "sketch")
    close = cut(wide.join(mixed_buckets(named), "set_fp"))
    wanted = similar.select(F.explode(F.array("a", "b")).alias("set_fp")).distinct().join(classes.select("set_fp", F.col("first._row").alias("_row")), "set_fp").select("set_fp", "_row")
    wanted = close.select("set_fp", "_row").union(wanted).distinct()
    texts = written(wanted.join(marked.select("_row", "text"), "_row").select("set_fp", "text"), "texts")
    links = cut(verified(candidates(close, every=False).union(similar).distinct(), texts))
    joined = connected_components(links).toDF("set_fp", "class_fp")
    now = close.drop("label").join(joined, "set_fp", "left").withColumn("label", F.coalesce("class_fp", "set_fp"))
    apart = cut(mixed_buckets(now.select("set_fp", "label", F.col("bands.bucket").alias("bands"))))
    more = cut(verified(candidates(now.drop("bands").join(apart, "set_fp"), every=True).distinct(), texts))
    if more.limit(1).count():  # between components: their labels are joined
        labels = joined.toDF("node", "label")
        ends = more.join(labels.toDF("a", "p"), "a", "left").join(labels.toDF("b", "q"), "b", "left").select(F.coalesce("p", "a").alias("a"), F.coalesce("q", "b").alias("b"))
        again = cut(connected_components(ends).toDF("class_fp", "last"))
        whole = joined.union(ends.select(F.explode(F.array("a", "b")).alias("set_fp")).distinct().select("set_fp", F.col("set_fp").alias("class_fp"))).distinct()
        joined = whole.join(again, "class_fp", "left").groupBy("set_fp").agg(F.min(F.coalesce("last", "class_fp")).alias("class_fp"))
    return classes.select("set_fp", "first").join(joined, "set_fp", "left").select("set_fp", F.coalesce("class_fp", "set_fp").alias("class_fp"), "first")


def one_of_each(docs: DataFrame) -> DataFrame:
    """The rows of docs without near copies: of each component the row with the smallest id, ids before nulls. Among rows
    of one id the hash of the whole row decides; rows that are equal in everything are interchangeable."""
    order = F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", F.xxhash64(*[F.col(f"`{c}`") for c in docs.columns]).alias("hash"), "_row")
    numbered = docs.withColumn("_row", F.monotonically_increasing_id()).withColumn("_order", order)
    marked = written(mark(numbered.select("doc_id", "text", "_row", "_order", *carried(others(docs)))), "marked")
    kept = labelled(marked).groupBy("class_fp").agg(F.min("first").alias("first")).select(F.col("first._row").alias("_row"))
    return restored(marked.join(kept, "_row", "left_semi"), docs.columns)
