"""The graph and the finders as plain DataFrames: for inspection, for SQL users and as a second way to the same rows.

Keyed by block, so one shuffle serves all windows of a block. Full edge tables can be quadratic in a text's runs; the
Arrow operators of `engine` never build them.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.codes import Code, bits_column, class_table, get_code


def char_table(df: DataFrame, max_chars: int | None = None) -> DataFrame:
    """(block_id, v, ch): the characters of a block as rows."""
    text = F.col("text") if max_chars is None else F.substring("text", 1, max_chars)
    d = df.where("text is not null").select("block_id", F.length(text).alias("_n"), F.posexplode(F.split(text, "")).alias("_p", "ch"))
    return d.where("_p < _n").select("block_id", (F.col("_p") + 1).cast("int").alias("v"), "ch")


def window_edges_join(df: DataFrame, window: int, max_len: int | None = None) -> DataFrame:
    """The full graph by a self-join on characters and islands of equal distance. Same rows as `engine.window_edges`."""
    a = char_table(df)
    b = a.select("block_id", F.col("v").alias("s"), "ch")
    same = a.join(b, ["block_id", "ch"]).where((F.col("s") < F.col("v")) & (F.col("v") - F.col("s") <= window)).select("block_id", "v", (F.col("v") - F.col("s")).alias("dist"))
    line = Window.partitionBy("block_id", "dist").orderBy("v")
    island = same.withColumn("island", F.col("v") - F.row_number().over(line))
    here = Window.partitionBy("block_id", "dist", "island")
    runs = island.withColumn("top", F.max("v").over(here) - F.col("v") + 1).where("top >= 2")
    top = F.col("top") if max_len is None else F.least("top", F.lit(max_len))
    pairs = runs.select("block_id", F.col("v").alias("src"), "dist", F.explode(F.sequence(F.lit(2), top)).alias("len"))
    near = pairs.groupBy("block_id", "src", "len").agg(F.min("dist").cast("int").alias("dist"))
    literal = a.select("block_id", F.col("v").alias("src"), F.lit(1).alias("len"), F.lit(None).cast("int").alias("dist"))
    return near.unionByName(literal).select("block_id", "src", (F.col("src") + F.col("len")).cast("int").alias("dst"), "dist", F.col("len").cast("int").alias("len"))


def label_edges(edges: DataFrame, code: str | Code) -> DataFrame:
    """Edges inside the code's window with their bits, by an expression."""
    c = get_code(code)
    d = edges.where(F.col("dist").isNull() | (F.col("dist") <= c.window))
    if c.max_len is not None:
        d = d.where(F.col("len") <= c.max_len)
    return d.withColumn("bits", bits_column(c))


def label_edges_by_table(edges: DataFrame, code: str | Code) -> DataFrame:
    """The same by a range join with the code's class table (a few rows, so it is broadcast)."""
    c = get_code(code)
    classes = F.broadcast(class_table(edges.sparkSession, c).select("first", "last", F.col("bits").alias("offset_bits")))
    pairs = edges.where("dist is not null").join(classes, F.col("dist").between(F.col("first"), F.col("last"))).drop("first", "last")
    pairs = pairs.withColumn("bits", (F.col("offset_bits") + F.expr(c.length_sql.replace("{l}", "len"))).cast("int")).drop("offset_bits")
    return pairs.unionByName(edges.where("dist is null").withColumn("bits", F.lit(9)))


def succ_candidates(edges: DataFrame) -> DataFrame:
    return edges.groupBy("block_id", "src").agg(F.sort_array(F.collect_set("dst")).alias("successors"))


def succ_sets(ever: DataFrame, final_only: bool = False) -> DataFrame:
    d = ever.where("kept") if final_only else ever
    return d.groupBy("block_id", "src").agg(F.sort_array(F.collect_set("dst")).alias("successors"))


def pred_sets(ever: DataFrame, final_only: bool = False) -> DataFrame:
    d = ever.where("kept") if final_only else ever
    return d.groupBy("block_id", "dst").agg(F.sort_array(F.collect_set("src")).alias("predecessors"))


def check_contiguity(ever: DataFrame, side: str = "src") -> DataFrame:
    """Vertices whose ever-successors (side src) or ever-predecessors (side dst) have a gap: none for closed dictionaries."""
    other = "dst" if side == "src" else "src"
    g = ever.groupBy("block_id", F.col(side).alias("v")).agg(F.min(other).alias("lo"), F.max(other).alias("hi"), F.count_distinct(other).alias("n"))
    return g.where("hi - lo + 1 <> n")


def reach_by_group(labelled: DataFrame, code: str | Code) -> DataFrame:
    """(block_id, v, reach_1, ...): the reach profile as an aggregate over edges."""
    c = get_code(code)
    far = [F.max(F.when(F.col("dist").isNull() | (F.col("dist") <= x.last), F.col("dst"))).cast("long").alias(f"reach_{k + 1}") for k, x in enumerate(c.classes)]
    return labelled.groupBy("block_id", F.col("src").cast("long").alias("v")).agg(*far)


def lean_vertices_sql(reach: DataFrame) -> DataFrame:
    """Interval form of the filter from (block_id, v, reach): the first vertex that reaches v, by a running maximum.

    Reach never falls, so the first vertex reaching v is one more than the number of vertices whose reach is below v: a
    union of both kinds of rows and one window, instead of a range join.
    """
    ask = reach.select("block_id", F.col("v").alias("at"), F.lit(1).alias("kind"), "v", "reach")
    have = reach.select("block_id", F.col("reach").alias("at"), F.lit(0).alias("kind"), "v", "reach")
    both = have.unionByName(ask)
    # a vertex counts as below v from v = reach + 1 on
    counted = both.withColumn("k", F.when(F.col("kind") == 0, F.col("at") + 1).otherwise(F.col("at")))
    w = Window.partitionBy("block_id").orderBy("k", "kind", "v")
    n = counted.withColumn("below", F.sum(F.when(F.col("kind") == 0, 1).otherwise(0)).over(w.rowsBetween(Window.unboundedPreceding, 0)))
    first = n.where("kind = 1").select("block_id", "v", "reach", (F.col("below") + 1).alias("first"))
    at = reach.select("block_id", F.col("v").alias("first"), F.col("reach").alias("first_reach"))
    d = first.join(at, ["block_id", "first"])
    start = F.col("v") == 1
    low = F.when(start, F.lit(1)).otherwise(F.greatest("v", "first_reach"))
    return d.select("block_id", "v", "reach", (low + 1).cast("long").alias("lo"), F.col("reach").alias("hi"), (start | (F.col("reach") > F.col("first_reach"))).alias("alive"))


def finder_key(finder: str, gram: int = 2, table_bits: int = 12, tags: bool = False) -> Column:
    """Table key over columns c1, c2, c3 (character codes at v, v + 1, v + 2)."""
    c = [F.col(f"c{i}") for i in (1, 2, 3)]
    if finder == "char_ring":
        return c[0]
    if finder == "direct":
        return sum((x * 256**i for i, x in enumerate(c[:gram])), F.lit(0))
    if finder == "truncated":
        key = F.shiftright(c[0], 1) * 128 + F.shiftright(c[1], 1)
        return key * 4 + c[0] % 2 * 2 + c[1] % 2 if tags else key
    return sum((x * m for x, m in zip(c[:gram], (31, 131, 1009))), F.lit(0)) % (1 << table_bits)


def finder_candidates(df: DataFrame, finder: str, depth: int = 1, window: int = 2368, gram: int = 2, table_bits: int = 12, tags: bool = False) -> DataFrame:
    """(block_id, v, key, nth, cand): the last `depth` positions with the same key inside the window."""
    line = Window.partitionBy("block_id").orderBy("v")
    need = 1 if finder == "char_ring" else 2 if finder == "truncated" else gram
    d = char_table(df).select("block_id", "v", F.ascii("ch").alias("c1"))
    d = d.withColumn("c2", F.lead("c1", 1).over(line)).withColumn("c3", F.lead("c1", 2).over(line)).where(F.col(f"c{need}").isNotNull())
    d = d.select("block_id", "v", finder_key(finder, gram, table_bits, tags).alias("key"))
    bucket = Window.partitionBy("block_id", "key").orderBy("v")
    d = d.withColumn("back", F.array(*[F.lag("v", k).over(bucket) for k in range(1, depth + 1)]))
    return d.select("block_id", "v", "key", F.posexplode("back").alias("nth", "cand")).where((F.col("cand").isNotNull()) & (F.col("v") - F.col("cand") <= window)).select("block_id", "v", "key", (F.col("nth") + 1).alias("nth"), "cand")


def finder_stats(df: DataFrame, finder: str, **options) -> DataFrame:
    """(block_id, n_candidates, n_vertices, sum_dist) of a finder over whole texts."""
    c = finder_candidates(df, finder, **options)
    return c.groupBy("block_id").agg(F.count("*").alias("n_candidates"), F.count_distinct("v").alias("n_vertices"), F.sum(F.col("v") - F.col("cand")).cast("long").alias("sum_dist"))


def hash_stats(df: DataFrame, table_bits: int = 12, gram: int = 2) -> DataFrame:
    """Bucket use of the pair table: buckets, largest bucket, and lookups that meet another pair than their own."""
    line = Window.partitionBy("block_id").orderBy("v")
    d = char_table(df).select("block_id", "v", F.ascii("ch").alias("c1"))
    d = d.withColumn("c2", F.lead("c1", 1).over(line)).withColumn("c3", F.lead("c1", 2).over(line)).where(F.col(f"c{gram}").isNotNull())
    d = d.select("block_id", "v", finder_key("hash", gram, table_bits).alias("key"), finder_key("direct", gram).alias("own"))
    bucket = Window.partitionBy("block_id", "key").orderBy("v")
    d = d.withColumn("met", F.lag("own").over(bucket))
    per = d.groupBy("block_id", "key").agg(F.count("*").alias("n"), F.sum((F.col("met") != F.col("own")).cast("long")).alias("bad"))
    return per.groupBy("block_id").agg(F.count("*").alias("n_buckets"), F.max("n").alias("largest"), F.coalesce(F.sum("bad"), F.lit(0)).cast("long").alias("collisions"))


def graph_triangle_violations(labelled: DataFrame) -> DataFrame:
    """Triples of edges (i, k), (k, j), (i, j) whose direct label is dearer than the two together: each edge with its inner
    vertices, the two labels looked up by whole keys, so rows are bounded by the lengths of the edges."""
    e = labelled.select("block_id", F.col("src").alias("i"), F.col("dst").alias("j"), F.col("bits").alias("b"))
    inner = e.where("j > i + 1").select("*", F.explode(F.sequence(F.col("i") + 1, F.col("j") - 1)).alias("k"))
    first = labelled.select("block_id", F.col("src").alias("i"), F.col("dst").alias("k"), F.col("bits").alias("b1"))
    second = labelled.select("block_id", F.col("src").alias("k"), F.col("dst").alias("j"), F.col("bits").alias("b2"))
    return inner.join(first, ["block_id", "i", "k"]).join(second, ["block_id", "k", "j"]).where("b > b1 + b2").select("block_id", "i", "k", "j", (F.col("b") - F.col("b1") - F.col("b2")).cast("long").alias("excess"))


def graph_diff(full: DataFrame, lean: DataFrame) -> DataFrame:
    keys = ["block_id", "src", "dst"]
    return full.select(*keys).exceptAll(lean.select(*keys))


def graph_common(a: DataFrame, b: DataFrame) -> DataFrame:
    keys = ["block_id", "src", "dst"]
    return a.select(*keys).intersect(b.select(*keys))


def path_by_fold(labelled: DataFrame) -> DataFrame:
    """(block_id, n_bits, n_elements) by a fold over each block's vertices: for short blocks, bounded by their edges."""
    unit = 1 << 20
    into = labelled.groupBy("block_id", "dst").agg(F.collect_list(F.struct("src", "bits")).alias("into"))
    block = into.groupBy("block_id").agg(F.array_sort(F.collect_list(F.struct("dst", "into"))).alias("g"))

    def step(best, x):
        costs = F.transform(x["into"], lambda e: F.coalesce(F.element_at(best, e["src"]), F.lit(1 << 60)) + e["bits"].cast("long") * unit + 1)
        return F.concat(best, F.array(F.array_min(costs)))

    d = block.select("block_id", F.element_at(F.aggregate("g", F.array(F.lit(0).cast("long")), step), -1).alias("w"))
    return d.select("block_id", F.floor(F.col("w") / unit).cast("long").alias("n_bits"), (F.col("w") % unit).alias("n_elements"))


def phrase_at(parse: DataFrame, positions: DataFrame) -> DataFrame:
    """The element that covers each asked position (block_id, p)."""
    return positions.join(parse, "block_id").where((F.col("src") <= F.col("p")) & (F.col("p") < F.col("dst")))


def bit_offsets(parse: DataFrame) -> DataFrame:
    """Where each element starts in its block's bit string."""
    w = Window.partitionBy("block_id").orderBy("seq").rowsBetween(Window.unboundedPreceding, 0)
    return parse.withColumn("bit_offset", F.sum(F.col("bits").cast("long")).over(w) - F.col("bits"))
