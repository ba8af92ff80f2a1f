"""Registry of the engine's queries, each over whole tables and whole texts, and of the SQL that checks them."""

from __future__ import annotations

from collections.abc import Callable
from functools import partial

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import oracles as O
from .functions import codes as C
from .functions import sqlfuncs
from .operators import dictionary as D
from .operators import engine as E
from .operators import metrics as M
from .operators import recompress as R
from .operators import relational as Q
from .sources import tables as T
from .streaming import streams as S

Query = Callable[[SparkSession, str], DataFrame]
FIXED = "fixed_4096_17"
ALL_CODES = ("nibble", "gamma", "gamma_wide", FIXED)
FIGURE = "abbaabbabab"
TOY = ("abc", "ab", "cdef", "d", "de", "ef", "f")
TOY_BITS = {"abc": 1, "d": 2, "de": 3, "ef": 4, "f": 5, "ab": 6, "cdef": 6}

_queries: dict[str, Query] = {}
_sql: dict[str, str] = {}


def add(name: str, query: Query, sql: str | None = None) -> None:
    _queries[name] = query
    if sql is not None:
        _sql[name] = sql


def queries() -> dict[str, Query]:
    return dict(_queries)


def oracle_sql() -> dict[str, str]:
    return dict(_sql)


# --- inputs -----------------------------------------------------------------------------------------------------


def docs(spark, d, attrs=()):
    return T.blocks(T.table(spark, d, "documents"), "doc_id", attrs=attrs)


def bench(spark, d):
    return T.blocks(T.table(spark, d, "benchmark"), "item_id")


def grouped_bench(spark, d):
    """Items of benchmark in groups made from their ids: the table has no attributes of its own."""
    t = bench(spark, d)
    return t.withColumns({"lang": F.concat(F.lit("l"), F.col("block_id") % 3), "source": F.concat(F.lit("s"), F.col("block_id") % 2)})


def pages(spark, d):
    return T.blocks(T.table(spark, d, "pages"), "page_id", "html")


def turns(spark, d, column="text", span=4096):
    """Conversations as blocks; a very long one is several blocks of `span` turns."""
    t = T.table(spark, d, "conversations")
    rows = F.array_sort(F.collect_list(F.struct("turn", column)))
    block = t.groupBy(F.col("conv_id").cast("long").alias("block_id"), F.floor(F.col("turn") / span).alias("part"))
    return block.agg(F.array_join(F.transform(rows, lambda x: F.coalesce(x[column], F.lit(""))), "\n").alias("text"))


def literal(spark, *texts):
    return spark.createDataFrame(list(enumerate(texts, 1)), "block_id long, text string")


def toy(spark, bits=None):
    d = spark.createDataFrame([(p, i + 1) for i, p in enumerate(TOY)], "phrase string, rank int")
    return D.with_uniform_code(d) if bits is None else D.with_table_code(d, bits)


def wide_text() -> str:
    """abcd, then 340 letters e..z in which every pair is distinct (a walk over all pairs), then ab!cd?abcd."""
    letters = "efghijklmnopqrstuvwxyz"
    out = []
    for i, a in enumerate(letters):  # the Lyndon words of length 1 and 2, in order
        out.append(a)
        out += [a + b for b in letters[i + 1 :]]
    return "abcd" + "".join(out)[:340] + "ab!cd?abcd"


def sizes_only(df: DataFrame) -> DataFrame:
    return df.select("block_id", "n_chars", "n_bits", "n_elements")


def entry(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sizes_only(E.optimal_bits(docs(spark, sf_dir), "gamma"))


# --- worked examples: fixed answers -------------------------------------------------------------------------------


def _toy_bits(method, bits, spark, d):
    return D.dict_bits(literal(spark, "abcdef"), toy(spark, bits), (method,)).select("n_bits", "n_elements")


add("toy_uniform_greedy", partial(_toy_bits, "all", None), O.values("n_bits, n_elements", [(9, 3)]))
add("toy_uniform_optimal", partial(_toy_bits, "optimal", None), O.values("n_bits, n_elements", [(6, 2)]))
add("toy_weighted_greedy", partial(_toy_bits, "all", TOY_BITS), O.values("n_bits, n_elements", [(9, 3)]))
add("toy_weighted_optimal", partial(_toy_bits, "optimal", TOY_BITS), O.values("n_bits, n_elements", [(7, 3)]))


def _toy_paths(spark, d):
    """All parses of the weighted toy, by a recursive query over the dictionary's edges."""
    D.dict_edges(literal(spark, "abcdef"), toy(spark, TOY_BITS)).createOrReplaceTempView("toy_edges")
    return spark.sql("""WITH RECURSIVE p AS (SELECT 1 AS v, CAST('' AS STRING) AS cut, 0 AS bits UNION ALL
        SELECT e.dst, concat(p.cut, substring('abcdef', e.src, e.dst - e.src), '|'), p.bits + e.bits FROM p JOIN toy_edges e ON e.src = p.v)
        SELECT cut, CAST(bits AS BIGINT) AS bits FROM p WHERE v = 7""")


add("toy_weighted_all_parses", _toy_paths, """WITH RECURSIVE d(phrase, bits) AS (VALUES ('abc', 1), ('d', 2), ('de', 3), ('ef', 4), ('f', 5), ('ab', 6), ('cdef', 6)),
p AS (SELECT 1 AS v, '' AS cut, 0 AS bits UNION ALL SELECT p.v + length(phrase), cut || phrase || '|', p.bits + d.bits FROM p JOIN d ON substr('abcdef', p.v::INT, length(phrase)::INT) = phrase)
SELECT cut, bits::BIGINT AS bits FROM p WHERE v = 7""")

_FULL = [(v, v + 1) for v in range(1, 12)] + [(5, 7), (5, 8), (5, 9), (6, 8), (6, 9), (7, 9), (8, 10), (9, 11), (9, 12), (10, 12)]
_LEAN = [(1, 2), (2, 3), (3, 4), (4, 5), (5, 8), (5, 9), (8, 10), (9, 10), (9, 12), (10, 12)]
_figure = lambda s, tighten=False: E.lean_graph(literal(s, FIGURE), "gamma", tighten=tighten)
add("fig1_full_edges", lambda s, d: E.window_edges(literal(s, FIGURE), 2368).select("src", "dst"), O.values("src, dst", _FULL))
add("fig2_lean_edges", lambda s, d: _figure(s).where("kept").select("src", "dst"), O.values("src, dst", _LEAN))
add("fig2_deleted_edges", lambda s, d: Q.graph_diff(_figure(s), _figure(s).where("kept")).select("src", "dst"), O.values("src, dst", [(5, 6), (5, 7), (9, 11), (10, 11)]))
add("fig2_tight_edges", lambda s, d: _figure(s, True).where("kept").select("src", "dst"), O.values("src, dst", [x for x in _LEAN if x != (9, 10)]))
add("fig2_dropped_vertices", lambda s, d: E.lean_vertices(literal(s, FIGURE), "gamma").where("not alive").select("v"), O.values("v", [(6,), (7,), (11,)]))
add("fig_optimal_bits", lambda s, d: M.pivot_by_code(E.measure_codes(literal(s, FIGURE), ("nibble", "gamma", "gamma_wide"), ("optimal",)), ("optimal",), ("nibble", "gamma", "gamma_wide")), O.values("method, nibble, gamma, gamma_wide", [("optimal", 58, 58, 58)]))
add("hash_misses_longer_match", lambda s, d: _miss(s), O.values("last_pair, longest", [(3, 5)]))


def _miss(spark):
    t = literal(spark, "abcdeQabcxabcde")
    far = E.window_edges(t, 2047).where("src = 11").agg(F.max("len").cast("long").alias("longest"))
    last = Q.finder_candidates(t, "direct", window=2047).where("v = 11")
    edge = last.join(E.window_edges(t, 2047).select("block_id", F.col("src").alias("v"), "dist", "len"), ["block_id", "v"]).where("dist = v - cand").agg(F.max("len").cast("long").alias("last_pair"))
    return edge.join(far)


def _runs(spark, d):
    t = literal(spark, *["a" * m for m in (10, 50, 200)])
    full = E.graph_stats(t, "gamma").select("block_id", F.col("n_edges").alias("full"), F.col("n_edges_kept").alias("lean"))
    both = E.measure(t, "nibble", ["optimal"]).select("block_id", F.col("bits_optimal").alias("nibble")).join(E.measure(t, "gamma", ["optimal"]).select("block_id", F.col("bits_optimal").alias("gamma")), "block_id")
    return full.join(both, "block_id").select("full", "lean", "nibble", "gamma")


add("run_edges", _runs, O.values('"full", lean, nibble, gamma', [(46, 2, 26, 23), (1226, 2, 34, 29), (19901, 2, 74, 33)]))


def _wide(spark, d):
    t = literal(spark, wide_text())
    parts = None
    for code in ("gamma_wide", "gamma"):
        for m in ("unfiltered", "triangle", "guarded"):
            rule = m if m != "unfiltered" else "none"
            x = E.optimal_bits(t, code, m).select(F.lit(code).alias("code"), F.lit(rule).alias("rule"), "n_bits")
            parts = x if parts is None else parts.unionByName(x)
    return parts


add("wide_counterexample", _wide, O.values("code, rule, n_bits", [("gamma_wide", "none", 3164), ("gamma_wide", "triangle", 3165), ("gamma_wide", "guarded", 3164), *[("gamma", r, 3162) for r in ("none", "triangle", "guarded")]]))

# --- codes --------------------------------------------------------------------------------------------------------

for _c in ("nibble", "gamma", "gamma_wide"):
    add(f"triangle_grid_{_c}", lambda s, d, c=_c: C.triangle_grid(s, c), O.triangle_grid(_c))
    add(f"prefix_check_{_c}", lambda s, d, c=_c: C.prefix_conflicts(C.codeword_frame(s, c)), O.empty("part, shorter, longer").replace("0 AS", "'' AS"))


def _code_lengths(spark, d):
    """Bits of every length that a document or a line of one has."""
    text = docs(spark, d).select("text")
    lens = text.select(F.explode(F.concat(F.array("text"), F.split("text", "\n"))).alias("x")).select(F.length("x").cast("long").alias("len")).where("len >= 2").distinct()
    return C.coded_lengths(lens, "nibble").union(C.coded_lengths(lens, "gamma"))


add("code_lengths", _code_lengths, O.code_lengths())
#: Sum of 2 ** -length over the offsets (without flag) and the lengths 2..60 of each code.
add("kraft_sum", lambda s, d: _kraft(s), "SELECT * FROM (VALUES ('nibble', true), ('gamma', true)) t(code, at_most_one)")


def _kraft(spark):
    parts = [C.kraft_sum(C.codeword_frame(spark, c)).agg(F.bool_and(F.col("kraft") <= 1).alias("at_most_one")).select(F.lit(c).alias("code"), "at_most_one") for c in ("nibble", "gamma")]
    return parts[0].union(parts[1])


# --- graph over the whole benchmark table: every row has an independent SQL answer ---------------------------------------

_long = lambda df: df.select(*[F.col(c).cast("long").alias(c) if t == "int" else F.col(c) for c, t in df.dtypes])
add("char_table", lambda s, d: _long(Q.char_table(docs(s, d)).groupBy("block_id", "ch").agg(F.count("*").alias("n"), F.sum(F.col("v").cast("long")).alias("sum_v"))),
    f"WITH {O.DOCS}, c AS (SELECT block_id, unnest(range(1, n + 1)) AS v, unnest(string_split(text, '')) AS ch FROM blk WHERE n > 0) SELECT block_id, ch, count(*) AS n, sum(v)::BIGINT AS sum_v FROM c GROUP BY block_id, ch")
add("window_edges_full", lambda s, d: _long(E.window_edges(bench(s, d), 2368)), O.edge_table(2368))
add("window_edges_join", lambda s, d: _long(Q.window_edges_join(bench(s, d), 2368)), O.edge_table(2368))
add("window_edges_no_overlap", lambda s, d: _long(E.window_edges(bench(s, d), 2368, allow_overlap=False)), O.edge_table(2368, overlap=False))
add("window_edges_narrow", lambda s, d: _long(E.window_edges(bench(s, d), 64, max_len=8)), O.edge_table(64, max_len=8))
for _c in ALL_CODES:
    add(f"edge_labels_{_c.split('_4096')[0]}", lambda s, d, c=_c: _long(Q.label_edges(E.window_edges(bench(s, d), C.get_code(c).window, max_len=C.get_code(c).max_len), c)), O.labels(_c))
add("edge_labels_by_table", lambda s, d: _long(Q.label_edges_by_table(E.window_edges(bench(s, d), 2368), "gamma")), O.labels("gamma"))
for _c in ("nibble", "gamma"):
    add(f"reach_by_group_{_c}", lambda s, d, c=_c: Q.reach_by_group(E.window_edges(bench(s, d), C.get_code(c).window), c), O.reach(_c))
    add(f"reach_profile_{_c}", lambda s, d, c=_c: E.reach_rows(bench(s, d), c), O.reach(_c))

add("lean_intervals", lambda s, d: _long(E.lean_vertices(bench(s, d), "gamma")), O.lean("gamma", True))
add("lean_intervals_sql", lambda s, d: Q.lean_vertices_sql(Q.reach_by_group(E.window_edges(bench(s, d), 2368), "gamma").select("block_id", "v", F.col("reach_3").alias("reach"))), O.lean("gamma", False))
add("graph_stats", lambda s, d: E.graph_stats(bench(s, d), "gamma").drop("candidate_tests", "predecessor_scans"), O.graph_stats("gamma"))
add("graph_stats_sequential", lambda s, d: E.graph_stats(bench(s, d), "gamma", sequential=True).drop("candidate_tests", "predecessor_scans"), O.graph_stats("gamma"))
add("cut_points", lambda s, d: _long(E.cut_points(bench(s, d), "gamma")), O.cuts("gamma"))
add("contiguity_succ", lambda s, d: Q.check_contiguity(E.lean_graph(bench(s, d), "gamma")), O.empty("block_id, v, lo, hi, n"))
add("contiguity_pred", lambda s, d: Q.check_contiguity(E.lean_graph(bench(s, d), "gamma"), "dst"), O.empty("block_id, v, lo, hi, n"))
add("contiguity_documents", lambda s, d: E.ever_intervals(docs(s, d), "gamma").where("faults > 0 or gaps > 0").select("block_id"), O.empty("block_id"))
for _c in ("gamma", "gamma_wide"):
    add(f"graph_triangle_violations_{_c}", lambda s, d, c=_c: _long(Q.graph_triangle_violations(Q.label_edges(E.window_edges(bench(s, d), C.get_code(c).window), c))), O.violations(_c))
    add(f"violation_counts_{_c}", lambda s, d, c=_c: E.triangle_violations(bench(s, d), c), O.violation_counts(_c))
    add(f"violation_counts_{_c}_documents", lambda s, d, c=_c: E.triangle_violations(docs(s, d), c).agg(F.sum("n_violations").alias("n_violations"), F.sum("n_edges").alias("n_edges")))
add("succ_candidates", lambda s, d: _long(Q.succ_candidates(E.window_edges(bench(s, d), 2368)).select("block_id", "src", F.size("successors").cast("long").alias("n"), F.array_max("successors").alias("last"))),
    f"WITH {O.edges_cte(2368)} SELECT block_id, src, count(*) AS n, max(dst) AS last FROM e0 GROUP BY block_id, src")
add("predecessor_block_scan", lambda s, d: E.predecessor_scans(bench(s, d), "gamma"), O.block_scans())
add("predecessor_blocks_complete", lambda s, d: E.predecessor_scans(bench(s, d), "gamma").where("wrong > 0 or looked > all_earlier").select("block_id"), O.empty("block_id"))
_span = lambda df, key, sets: _long(df.select("block_id", key, F.size(sets).cast("long").alias("n"), F.array_min(sets).alias("first"), F.array_max(sets).alias("last")))
add("pred_sets_final", lambda s, d: _span(Q.pred_sets(E.lean_graph(bench(s, d), "gamma"), final_only=True), "dst", "predecessors"), O.pred_sets())
add("succ_sets_ever", lambda s, d: _span(Q.succ_sets(E.lean_graph(bench(s, d), "gamma")), "src", "successors"), O.succ_sets())
add("lean_graph_sequential", lambda s, d: _long(E.lean_graph(bench(s, d), "gamma")), O.ever_edges("gamma", "triangle"))
add("lean_graph_guarded", lambda s, d: _long(E.lean_graph(bench(s, d), "gamma_wide")), O.ever_edges("gamma_wide", "guarded"))
add("guarded_edges", lambda s, d: _long(E.lean_edges(bench(s, d), "gamma_wide")), O.guarded("gamma_wide"))
add("lean_edge_counts", lambda s, d: E.graph_stats(bench(s, d), "gamma").agg(F.sum("n_edges_ever").alias("n")), f"SELECT sum(n_edges_ever)::BIGINT AS n FROM ({O.graph_stats('gamma')})")
add("tight_edge_counts", lambda s, d: E.lean_graph(bench(s, d), "gamma", tighten=True).where("kept").agg(F.count("*").alias("n")),
    f"""WITH RECURSIVE {O.sequential('gamma')}, r AS (SELECT block_id, src AS v, max(dst) AS far FROM final GROUP BY block_id, src)
    SELECT count(*) AS n FROM final x LEFT JOIN r a ON a.block_id = x.block_id AND a.v = x.src LEFT JOIN r b ON b.block_id = x.block_id AND b.v = x.dst WHERE x.src = 0 OR b.far IS NULL OR b.far > a.far""")
add("lean_subset_of_full", lambda s, d: Q.graph_diff(E.lean_graph(bench(s, d), "gamma"), E.window_edges(bench(s, d), 2368)), O.empty("block_id, src, dst"))

# --- paths and walks over the whole benchmark table --------------------------------------------------------------------

for _c in ALL_CODES:
    add(f"optimal_bits_{_c.split('_4096')[0]}", lambda s, d, c=_c: sizes_only(E.optimal_bits(bench(s, d), c)), O.optimal(_c))
    add(f"greedy_bits_{_c.split('_4096')[0]}", lambda s, d, c=_c: sizes_only(E.greedy_bits(bench(s, d), c, "greedy")), O.greedy(_c))
for _m in ("unfiltered", "tightened", "guarded", "scan", "segments", "dijkstra_heap", "dijkstra_array"):
    add(f"optimal_bits_{_m}", lambda s, d, m=_m: sizes_only(E.optimal_bits(bench(s, d), "gamma", m)), O.optimal("gamma"))
for _m in ("guarded", "scan", "unfiltered"):
    add(f"optimal_bits_{_m}_gamma_wide", lambda s, d, m=_m: sizes_only(E.optimal_bits(bench(s, d), "gamma_wide", m)), O.optimal("gamma_wide"))
add("optimal_bits_fold", lambda s, d: Q.path_by_fold(Q.label_edges(E.window_edges(bench(s, d), 2368), "gamma")), f"SELECT block_id, n_bits, n_elements FROM ({O.optimal('gamma')})")


def _fewest(spark, d):
    edges = E.window_edges(bench(spark, d), 2368).withColumn("bits", F.lit(1))
    n = bench(spark, d).select("block_id", F.length("text").cast("long").alias("n_chars"))
    return Q.path_by_fold(edges).join(n, "block_id").select("block_id", "n_chars", "n_bits", "n_elements")


add("optimal_elements_min", _fewest, O.fewest())
for _m, _o in E.FINDERS.items():
    add(f"fly_bits_{_m}", lambda s, d, m=_m: sizes_only(E.greedy_bits(bench(s, d), "gamma", m)), O.fly("gamma", **_o))
    add(f"finder_{_m}", lambda s, d, o=_o: E.finder_stats(docs(s, d), **o), O.finder_stats(**(_o | {"finder": "hash"} if _o["finder"] == "chain" else _o)))
    add(f"finder_relational_{_m}", lambda s, d, o=_o: Q.finder_stats(bench(s, d), **o), O.finder_stats(**(_o | {"finder": "hash"} if _o["finder"] == "chain" else _o)).replace(O.DOCS, O.BLK))
    add(f"missed_{_m}", lambda s, d, m=_m: E.missed_matches(bench(s, d), "gamma", (m,)), O.missed("gamma", _m, **_o))
add("fly_bits_nibble", lambda s, d: sizes_only(E.greedy_bits(bench(s, d), "nibble", "fly")), O.fly("nibble"))
for _b in (8, 12, 16):
    add(f"hash_stats_{_b}", lambda s, d, b=_b: E.hash_stats(docs(s, d), b), O.hash_stats(_b))
    add(f"hash_stats_relational_{_b}", lambda s, d, b=_b: Q.hash_stats(bench(s, d), b), O.hash_stats(_b).replace(O.DOCS, O.BLK))
add("missed_documents", lambda s, d: E.missed_matches(docs(s, d), "gamma", tuple(E.FINDERS)).groupBy("method").agg(F.sum("n_missed").alias("n_missed"), F.sum("missed_chars").alias("missed_chars")))

# --- the interval and linear forms over whole documents: no SQL, since DuckDB would need the quadratic edge table ----------

for _c in ("nibble", "gamma"):
    add(f"reach_profile_{_c}_documents", lambda s, d, c=_c: E.reach_rows(docs(s, d), c))
add("lean_intervals_documents", lambda s, d: _long(E.lean_vertices(docs(s, d), "gamma")))
add("graph_stats_documents", lambda s, d: E.graph_stats(docs(s, d), "gamma").drop("candidate_tests", "predecessor_scans"))
add("cut_points_documents", lambda s, d: _long(E.cut_points(docs(s, d), "gamma")))
for _c in ALL_CODES:
    add(f"optimal_bits_{_c.split('_4096')[0]}_documents", lambda s, d, c=_c: sizes_only(E.optimal_bits(docs(s, d), c)))
    add(f"greedy_bits_{_c.split('_4096')[0]}_documents", lambda s, d, c=_c: sizes_only(E.greedy_bits(docs(s, d), c, "greedy")))
add("optimal_bits_guarded_gamma_wide_documents", lambda s, d: sizes_only(E.optimal_bits(docs(s, d), "gamma_wide", "guarded")))
for _m in ("unfiltered", "tightened", "segments"):
    add(f"optimal_bits_{_m}_documents", lambda s, d, m=_m: sizes_only(E.optimal_bits(docs(s, d), "gamma", m)))
for _m in E.FINDERS:
    add(f"fly_bits_{_m}_documents", lambda s, d, m=_m: sizes_only(E.greedy_bits(docs(s, d), "gamma", m)))
add("fly_bits_nibble_documents", lambda s, d: sizes_only(E.greedy_bits(docs(s, d), "nibble", "fly")))

# --- explicit dictionaries ----------------------------------------------------------------------------------------------

_dict = lambda s, d: D.build_dictionary(bench(s, d))
add("dict_build_ngrams", lambda s, d: _long(_dict(s, d)), O.dictionary())
add("dict_edges", lambda s, d: _long(D.dict_edges(bench(s, d), D.with_uniform_code(_dict(s, d)))), O.dict_edges())


def _dict_bits(method, spark, d, code=D.with_uniform_code, k=2):
    t = bench(spark, d)
    n = t.select("block_id", F.length("text").cast("long").alias("n_chars"))
    return D.dict_bits(t, code(_dict(spark, d)), (method,), k).join(n, "block_id").select("block_id", "n_chars", "n_bits", "n_elements")


add("dict_optimal_bits", partial(_dict_bits, "optimal"), O.dict_optimal())
add("dict_filtered_bits", partial(_dict_bits, "filtered"), O.dict_optimal())
add("dict_first_bits", partial(_dict_bits, "first"), O.dict_walk("first"))
add("dict_best_of_k_bits", partial(_dict_bits, "best_of", k=3), O.dict_walk("best_of", 3))
add("dict_all_bits", partial(_dict_bits, "all"), O.dict_walk("all"))
add("dict_fewest_elements", lambda s, d: _dict_bits("fewest", s, d).select("block_id", "n_elements"), f"SELECT block_id, n_elements FROM ({O.dict_optimal()})")
add("huffman_total_bits", lambda s, d: D.with_huffman_code(_dict(s, d)).agg(F.sum(F.col("n") * F.col("bits")).alias("n_bits")), O.huffman_total(O.dictionary()))


def _type_blocks(spark, d):
    return T.blocks(T.table(spark, d, "part"), "p_partkey", "p_type")


def _toy_types(method, spark, d):
    """The toy dictionary, with every character of the column so that each value can be cut, over part.p_type."""
    t = _type_blocks(spark, d)
    singles = t.select(F.explode(F.split("text", "")).alias("phrase")).where("phrase <> ''").distinct()
    toy_words = spark.createDataFrame([(p, i + 1) for i, p in enumerate(TOY)], "phrase string, rank int")
    rest = singles.join(toy_words.select("phrase"), "phrase", "left_anti").select("phrase", (F.xxhash64("phrase") % 1000 + 5000).cast("int").alias("rank"))
    words = D.with_uniform_code(toy_words.unionByName(rest))
    return D.dict_bits(t, words, (method,)).select("block_id", "n_bits", "n_elements")


_TYPES = "SELECT p_partkey AS block_id, p_type AS text FROM part"
add("toy_part_type_optimal", partial(_toy_types, "optimal"), f"SELECT block_id, n_bits, n_elements FROM (WITH RECURSIVE {O.toy_dictionary_edges(TOY, _TYPES)}{O.PATH})")
add("toy_part_type_greedy", partial(_toy_types, "all"), f"SELECT block_id, n_bits, n_elements FROM (WITH RECURSIVE {O.toy_dictionary_edges(TOY, _TYPES)}, choice AS MATERIALIZED (SELECT block_id, src, max(dst) AS dst, any_value(bits) AS bits FROM e GROUP BY block_id, src){O.WALK})")
_doc_dict = lambda s, d: D.settled(D.build_dictionary(docs(s, d), 4, 512))
add("dict_tradeoff", lambda s, d: _tradeoff(docs(s, d), D.with_uniform_code(_doc_dict(s, d))))
add("dict_tradeoff_huffman", lambda s, d: _tradeoff(docs(s, d), D.with_huffman_code(_doc_dict(s, d))))
add("dict_tradeoff_benchmark", lambda s, d: _tradeoff(bench(s, d), D.with_uniform_code(_dict(s, d))).where("method <> 'fewest'"),
    " UNION ALL ".join(f"SELECT '{m}' AS method, {k} AS k, sum(n_bits)::BIGINT AS n_bits, sum(n_elements)::BIGINT AS n_elements FROM ({q})" for m, k, q in (
        ("first", "NULL", O.dict_walk("first")), ("best_of", "2", O.dict_walk("best_of", 2)), ("best_of", "8", O.dict_walk("best_of", 8)), ("all", "NULL", O.dict_walk("all")), ("cheapest", "NULL", O.dict_cheapest()), ("optimal", "NULL", O.dict_optimal()))))


def _tradeoff(t, words):
    """First, best of 2 and 8, all, cheapest, optimal and fewest over whole texts: bits and elements in all."""
    x = D.dict_bits(t, words, ("first", "best_of:2", "best_of:8", "all", "cheapest", "optimal", "fewest"))
    name = F.split("method", ":")
    parts = x.withColumns({"method": name[0], "k": F.when(F.size(name) > 1, F.get(name, F.lit(1)).cast("int"))})
    return parts.groupBy("method", "k").agg(F.sum("n_bits").alias("n_bits"), F.sum("n_elements").alias("n_elements"))


# --- sizes over whole documents, pages, conversations and columns ---------------------------------------------------------

CORE = ("fly", "greedy", "optimal")


def _doc_sizes(spark, d, code="gamma", methods=CORE):
    return E.measure(docs(spark, d, ("lang", "source")), code, methods, keep=("lang", "source"))


def _bench_sizes(spark, d, code="gamma", methods=CORE):
    return E.measure(grouped_bench(spark, d), code, methods, keep=("lang", "source"))


_gap = lambda x: x.withColumn("gap", F.col("bits_fly") - F.col("bits_optimal"))
_saved = lambda x: M.ranked(x.withColumn("saved", M.saving(F.col("bits_fly"), F.col("bits_optimal"))).select("block_id", "lang", "saved"), "lang", "saved").select("block_id", "lang", "saved", "rank", "quartile", "percent_rank")
for _where, _sizes in (("", _doc_sizes), ("_benchmark", _bench_sizes)):
    _has = lambda q, w=_where: q if w else None
    for _c in ("nibble", "gamma"):
        add(f"savings_by_lang_{_c}{_where}", lambda s, d, c=_c, f=_sizes: M.summarise(f(s, d, c), ["lang"]), _has(O.summary(O.core(_c), CORE, "GROUP BY lang", "lang")))
    add(f"savings_by_source_rollup{_where}", lambda s, d, f=_sizes: M.summarise(f(s, d), ["lang", "source"], "rollup"), _has(O.summary(O.core("gamma"), CORE, "GROUP BY ROLLUP (lang, source)", "lang, source")))
    add(f"savings_cube{_where}", lambda s, d, f=_sizes: M.summarise(f(s, d, "nibble"), ["lang", "source"], "cube"), _has(O.summary(O.core("nibble"), CORE, "GROUP BY CUBE (lang, source)", "lang, source")))
    add(f"savings_topk{_where}", lambda s, d, f=_sizes: M.topk(_gap(f(s, d)), "gap", 5, "lang"),
        _has(f"SELECT *, bits_fly - bits_optimal AS gap, row_number() OVER (PARTITION BY lang ORDER BY bits_fly - bits_optimal DESC, block_id)::INT AS rank FROM ({O.core('gamma')}) QUALIFY rank <= 5"))
    add(f"gap_report{_where}", lambda s, d, f=_sizes: M.gap_report(f(s, d), ["lang"]),
        _has(f"""SELECT lang, count(*) AS n_blocks, sum(g)::BIGINT AS gap_bits, max(g) AS largest_gap, quantile_cont(g, 0.5)::DOUBLE AS gap_median, quantile_cont(g, 0.9)::DOUBLE AS gap_90,
             round(avg((g = 0)::INT), 6) AS share_already_optimal, bool_and(g >= 0) AS never_worse FROM (SELECT lang, bits_greedy - bits_optimal AS g FROM ({O.core('gamma')})) GROUP BY lang"""))
    add(f"savings_ranked{_where}", lambda s, d, f=_sizes: _saved(f(s, d)),
        _has(f"""SELECT block_id, lang, saved, r AS rank, CASE WHEN t > 1 THEN (r - 1)::DOUBLE / (t - 1) ELSE 0.0 END AS percent_rank, floor(4 * (r - 1)::DOUBLE / t)::BIGINT + 1 AS quartile
             FROM (SELECT *, rank() OVER (PARTITION BY lang ORDER BY saved DESC) AS r, count(*) OVER (PARTITION BY lang) AS t FROM (SELECT *, {O.saving('bits_fly', 'bits_optimal')} AS saved FROM ({O.core('gamma')})))"""))
add("never_larger_than_greedy", lambda s, d: E.measure(docs(s, d), "nibble", CORE + ("lookahead", "occurrences")).where("bits_optimal > least(bits_fly, bits_greedy, bits_lookahead, bits_occurrences)").select("block_id"), O.empty("block_id"))
add("filter_keeps_optimum", lambda s, d: E.measure(docs(s, d), "gamma", ("optimal", "tightened", "unfiltered", "segments")).where("not (bits_optimal = bits_unfiltered and bits_tightened = bits_unfiltered and bits_segments = bits_unfiltered and elements_optimal = elements_unfiltered and elements_tightened = elements_unfiltered)").select("block_id"), O.empty("block_id"))
_effect = lambda x: x.agg(*[F.sum(c).alias(c) for c in ("n_vertices", "n_vertices_kept", "n_edges", "n_edges_kept", "n_edges_ever")])
for _c in ("gamma", "gamma_wide"):
    add("filter_effect" if _c == "gamma" else f"filter_effect_{_c}", lambda s, d, c=_c: _effect(E.graph_stats(docs(s, d), c)))
add("filter_effect_benchmark", lambda s, d: _effect(E.graph_stats(bench(s, d), "gamma")), "SELECT " + ", ".join(f"sum({c})::BIGINT AS {c}" for c in ("n_vertices", "n_vertices_kept", "n_edges", "n_edges_kept", "n_edges_ever")) + f" FROM ({O.graph_stats('gamma')})")
add("filter_effect_gamma_wide_benchmark", lambda s, d: _effect(E.graph_stats(bench(s, d), "gamma_wide")).select("n_edges", "n_edges_ever", "n_edges_kept", (F.col("n_vertices") - F.col("n_vertices_kept")).alias("n_dropped")), O.guarded("gamma_wide", aggregate=True))
add("filter_operation_counts", lambda s, d: E.graph_stats(bench(s, d), "gamma_wide", sequential=True), O.operation_counts("gamma_wide", "guarded"))
add("filter_operation_counts_gamma", lambda s, d: E.graph_stats(bench(s, d), "gamma", sequential=True), O.operation_counts("gamma", "triangle"))
_BY_CODE = ("nibble", "gamma", FIXED)
add("methods_by_code", lambda s, d: M.pivot_by_code(E.measure_codes(docs(s, d), _BY_CODE, CORE + ("lookahead",)), CORE + ("lookahead",), _BY_CODE))
_ways = lambda c: {"fly": O.fly(c), "greedy": O.greedy(c), "optimal": O.optimal(c), "lookahead": O.lookahead(c)}
add("methods_by_code_benchmark", lambda s, d: M.pivot_by_code(E.measure_codes(bench(s, d), _BY_CODE, CORE + ("lookahead",)), CORE + ("lookahead",), _BY_CODE),
    " UNION ALL ".join(f"SELECT '{m}' AS method, " + ", ".join(f"(SELECT sum(n_bits)::BIGINT FROM ({_ways(c)[m]})) AS {c}" for c in _BY_CODE) for m in CORE + ("lookahead",)))
SUBOPTIMAL = ("fly", "fly3", "direct", "ring", "hash_ring", "chain", "truncated", "tagged", "lookahead", "occurrences", "greedy", "optimal")
add("suboptimal_methods", lambda s, d: M.summarise(E.measure(docs(s, d), "gamma", SUBOPTIMAL), []))
for _m in ("lookahead", "occurrences"):
    add(f"{_m}_bits", lambda s, d, m=_m: sizes_only(E.optimal_bits(bench(s, d), "gamma", m)), O.lookahead("gamma") if _m == "lookahead" else O.occurrences("gamma"))
add("suboptimal_methods_benchmark", lambda s, d: M.summarise(E.measure(grouped_bench(s, d), "gamma", SUBOPTIMAL), []),
    O.summary(O.sizes("gamma", {**{m: O.fly("gamma", **o) for m, o in E.FINDERS.items()}, "lookahead": O.lookahead("gamma"), "occurrences": O.occurrences("gamma"), "greedy": O.greedy("gamma"), "optimal": O.optimal("gamma")}), SUBOPTIMAL))
add("element_hist", lambda s, d: M.element_histogram(E.parse(docs(s, d), "gamma"), "gamma"))
_walk = lambda s, d: E.parse(bench(s, d), "gamma", "greedy")
_EL = O.greedy_elements("gamma")
add("element_hist_greedy", lambda s, d: _long(M.element_histogram(_walk(s, d), "gamma")),
    f"SELECT CASE WHEN dist IS NULL THEN 0 WHEN dist <= 64 THEN 1 WHEN dist <= 320 THEN 2 ELSE 3 END::BIGINT AS offset_class, len, count(*) AS n, sum(bits)::BIGINT AS bits FROM ({_EL}) GROUP BY 1, 2")
add("greedy_elements", lambda s, d: _long(Q.bit_offsets(_walk(s, d)).select("block_id", "seq", "src", "dst", "dist", "len", "bits", "bit_offset")), f"SELECT block_id, seq, src, dst, dist, len, bits, bit_offset FROM ({_EL})")
add("phrase_at_middle_greedy", lambda s, d: _long(Q.phrase_at(_walk(s, d), bench(s, d).select("block_id", F.ceil(F.length("text") / 2).cast("int").alias("p"))).select("block_id", "p", "seq", "src", "dst")),
    f"SELECT block_id, ceil(n / 2.0)::BIGINT AS p, seq, src, dst FROM ({_EL}) WHERE src <= ceil(n / 2.0) AND ceil(n / 2.0) < dst")
add("pair_huffman", lambda s, d: M.pair_huffman(E.parse(docs(s, d), "gamma", "greedy")))
_SYMBOLS = {"first": f"SELECT count(*) AS n FROM ({_EL}) JOIN (SELECT item_id AS block_id, text FROM benchmark) USING (block_id) GROUP BY CASE WHEN dist IS NULL THEN 'c' || substr(text, src::INT, 1) ELSE 'l' || len END",
            "distance": f"SELECT count(*) AS n FROM ({_EL}) WHERE dist IS NOT NULL GROUP BY dist"}
add("pair_huffman_benchmark", lambda s, d: M.pair_huffman(_walk(s, d)),
    " UNION ALL ".join(f"SELECT '{k}' AS symbols, (SELECT count(*) FROM ({q})) AS n_symbols, (SELECT sum(n)::BIGINT FROM ({q})) AS n, (SELECT n_bits::BIGINT FROM ({O.huffman_total(q)})) AS n_bits" for k, q in _SYMBOLS.items()))
add("parse_covers_text", lambda s, d: _parse_faults(s, d), O.empty("block_id"))
add("phrase_at_middle", lambda s, d: Q.phrase_at(E.parse(docs(s, d), "gamma"), docs(s, d).select("block_id", F.ceil(F.length("text") / 2).cast("int").alias("p"))))
add("bit_offsets", lambda s, d: Q.bit_offsets(E.parse(docs(s, d), "gamma")))


def _parse_faults(spark, d):
    """Blocks whose elements do not add up to the text or to the path's bits."""
    got = E.parse(docs(spark, d), "gamma").groupBy("block_id").agg(F.sum(F.col("len").cast("long")).alias("n"), F.sum(F.col("bits").cast("long")).alias("b"), F.max(F.col("seq").cast("long")).alias("k"))
    return E.optimal_bits(docs(spark, d), "gamma").where("n_chars > 0").join(got, "block_id", "left").where("n is null or n <> n_chars or b <> n_bits or k <> n_elements").select("block_id")


#: Windows of the sweep: powers of two and the windows of the three codes.
WINDOWS = (128, 512, 2047, 2368, 4096, 4416)
_sized = [f"fixed_{w}_17" for w in WINDOWS]


def _window_sweep(t):
    x = E.window_sweep(t, tuple(_sized)).groupBy("code").agg(F.sum("n_chars").alias("n_chars"), F.sum("n_bits").alias("bits_greedy"))
    return x.select(F.split("code", "_")[1].cast("int").alias("window"), "n_chars", "bits_greedy", F.round(F.col("bits_greedy") / F.col("n_chars"), 4).alias("bits_per_char"))


def _sweep(t, method, name, values):
    return E.sweep(t, "gamma", method, name, values).groupBy(name).agg(F.sum("n_bits").alias("n_bits"), F.sum("n_elements").alias("n_elements"))


add("window_sweep", lambda s, d: _window_sweep(docs(s, d)))
add("window_sweep_benchmark", lambda s, d: _window_sweep(bench(s, d)),
    " UNION ALL ".join(f"SELECT {w}::INT AS \"window\", sum(n_chars)::BIGINT AS n_chars, sum(n_bits)::BIGINT AS bits_greedy, round(sum(n_bits)::DOUBLE / sum(n_chars), 4) AS bits_per_char FROM ({O.greedy(f'fixed_{w}_17')})" for w in WINDOWS))
for _n, _m, _o, _v in (("depth_sweep", "ring", "depth", (1, 2, 4, 8)), ("hash_depth_sweep", "hash_ring", "depth", (1, 2, 4, 8)), ("table_bits_sweep", "fly", "table_bits", (8, 10, 12, 14, 16))):
    add(_n, lambda s, d, m=_m, o=_o, v=_v: _sweep(docs(s, d), m, o, v))
    add(f"{_n}_benchmark", lambda s, d, m=_m, o=_o, v=_v: _sweep(bench(s, d), m, o, v), " UNION ALL ".join(O.total(O.fly("gamma", **E.FINDERS[_m] | {_o: x}), f"{x}::INT AS {_o}") for x in _v))
add("pages_bits", lambda s, d: M.summarise(E.measure(pages(s, d), "gamma", CORE), []))
add("page_urls_bits", lambda s, d: M.summarise(E.measure(T.blocks(T.table(s, d, "pages"), "page_id", "url"), "gamma", CORE), []), O.summary(O.core_over("gamma", "SELECT page_id AS block_id, url AS text FROM pages"), CORE))
add("conversations_bits", lambda s, d: M.summarise(E.measure(turns(s, d), "gamma", CORE), []))
add("conversation_roles_bits", lambda s, d: M.summarise(E.measure(turns(s, d, "role"), "gamma", CORE), []),
    O.summary(O.core_over("gamma", "SELECT conv_id AS block_id, string_agg(coalesce(role, ''), chr(10) ORDER BY turn) AS text FROM conversations GROUP BY conv_id"), CORE))
add("part_types_bits", lambda s, d: M.summarise(E.measure(_type_blocks(s, d), "gamma", CORE), []), O.summary(O.core_over("gamma", _TYPES), CORE))


def _packed_bits(t, key):
    t = t.select(F.xxhash64(key, "part").alias("block_id"), "text", key)
    return M.summarise(E.measure(t, "gamma", CORE, keep=(key,)), [key])


def _part_bits(spark, d):
    return _packed_bits(T.pack_rows(T.table(spark, d, "part"), ["p_brand"], "p_partkey", ["p_name", "p_type"], 2048), "p_brand")


def _region_bits(spark, d):
    c, n, r = (T.table(spark, d, x) for x in ("customer", "nation", "region"))
    named = c.join(n, c.c_nationkey == n.n_nationkey).join(r, n.n_regionkey == r.r_regionkey).select("r_name", "c_custkey", "c_name", "c_mktsegment")
    return _packed_bits(T.pack_rows(named, ["r_name"], "c_custkey", ["c_name", "c_mktsegment"], 512), "r_name")


def _nation_bits(spark, d):
    n, r = (T.table(spark, d, x) for x in ("nation", "region"))
    return _packed_bits(T.pack_rows(n.join(r, n.n_regionkey == r.r_regionkey), ["r_name"], "n_nationkey", ["n_name"]), "r_name")


_NATIONS = "SELECT r_regionkey AS block_id, r_name, string_agg(n_name, chr(10) ORDER BY n_nationkey) AS text FROM nation JOIN region ON n_regionkey = r_regionkey GROUP BY r_regionkey, r_name"
add("nation_bits", _nation_bits, O.summary(O.core_over("gamma", _NATIONS, ", r_name"), CORE, "GROUP BY r_name", "r_name"))


def _embedding_bits(spark, d):
    t = T.table(spark, d, "embeddings").select(F.col("vec_id").cast("long").alias("block_id"), F.array_join(F.transform("embedding", lambda x: F.format_number(x, 4)), " ").alias("text"))
    return M.summarise(E.measure(t, "gamma", CORE), [])


def _density(spark, d):
    x = _doc_sizes(spark, d).where("n_chars > 0").withColumn("bpc", F.col("bits_optimal") / F.col("n_chars"))
    return x.groupBy("lang").agg(F.corr("n_chars", "bpc").alias("corr_length_density"), F.percentile_approx("bpc", [0.1, 0.5, 0.9]).alias("bpc_quantiles"), F.stddev("bpc").alias("bpc_stddev"), F.histogram_numeric("bpc", F.lit(8)).alias("bpc_histogram"))


add("embeddings_bits", _embedding_bits)
add("density_by_lang", _density)
add("part_column_bits", _part_bits)
add("region_bits", _region_bits)
add("bits_by_quality", lambda s, d: M.summarise(_doc_sizes(s, d).join(T.table(s, d, "labels").withColumnRenamed("doc_id", "block_id"), "block_id", "left"), ["quality"]))
add("unlabelled_chars", lambda s, d: docs(s, d).join(T.table(s, d, "labels").select(F.col("doc_id").alias("block_id")), "block_id", "left_anti").agg(F.count("*").alias("n"), F.sum(F.length("text").cast("long")).alias("n_chars")),
    "SELECT count(*) AS n, sum(length(text))::BIGINT AS n_chars FROM documents d WHERE NOT EXISTS (SELECT 1 FROM labels l WHERE l.doc_id = d.doc_id)")
add("ngram_cardinality", lambda s, d: M.ngram_cardinality(docs(s, d)).select("n_exact"), "SELECT count(DISTINCT substr(text, i::INT, 2)) AS n_exact FROM (SELECT text, unnest(range(1, length(text))) AS i FROM documents WHERE length(text) >= 2)")
add("split_blocks_bits", lambda s, d: E.split_bits(T.split_blocks(docs(s, d), 8192, 2368), "gamma"))
add("split_blocks_bits_benchmark", lambda s, d: E.split_bits(T.split_blocks(bench(s, d), 128, 64), "gamma"), O.split(128, 64))

# --- stored blocks ------------------------------------------------------------------------------------------------------------

for _c in ("nibble", "gamma", "gamma_wide"):
    add(f"roundtrip_{_c}", lambda s, d, c=_c: R.roundtrip_report(docs(s, d), R.compress(docs(s, d), c)), O.empty("block_id, form"))


def _stored(spark, d, code="gamma", source=docs):
    path = T.shared_folder(spark, "blocks")
    T.write_blocks(R.compress(source(spark, d), code), path)
    return T.load_blocks(spark, path)


def _rewritten(spark, d, source=docs):
    old = _stored(spark, d, source=source)
    return old, R.recompress(old)


add("recompress_roundtrip", lambda s, d: R.roundtrip_report(docs(s, d), _rewritten(s, d)[1]), O.empty("block_id, form"))
add("recompress_never_larger", lambda s, d: M.compare(*_rewritten(s, d)).where("gap < 0").select("block_id"), O.empty("block_id"))
add("recompress_savings", lambda s, d: _rewrite_totals(*_rewritten(s, d)))
add("recompress_savings_benchmark", lambda s, d: _rewrite_totals(*_rewritten(s, d, bench)), f"SELECT count(*) AS n_blocks, sum(bits_fly)::BIGINT AS bits_fly, sum(bits_optimal)::BIGINT AS bits_optimal, {O.saving('sum(bits_fly)', 'sum(bits_optimal)')} AS saving_pct FROM ({O.core('gamma')})")
add("recompress_bits_benchmark", lambda s, d: _rewritten(s, d, bench)[1].select("block_id", "n_bits"), f"SELECT block_id, bits_optimal AS n_bits FROM ({O.core('gamma')})")
add("search_compressed", lambda s, d: R.search(_stored(s, d), "License"), "SELECT doc_id AS block_id FROM documents WHERE contains(text, 'License')")


def _rewrite_totals(old, new):
    x = M.compare(old, new, "full")
    return x.agg(F.count("*").alias("n_blocks"), F.sum("bits_a").alias("bits_fly"), F.sum("bits_b").alias("bits_optimal"), M.saving(F.sum("bits_a"), F.sum("bits_b")).alias("saving_pct"))


# --- SQL functions --------------------------------------------------------------------------------------------------------------


def _sql_functions(spark, d, text):
    sqlfuncs.register_all(spark)
    bench(spark, d).createOrReplaceTempView("pg_blocks")
    return spark.sql(text)


add("sql_bits", lambda s, d: _sql_functions(s, d, "SELECT block_id, CAST(length(text) AS BIGINT) AS n_chars, pg_bits(text, 'gamma', 'optimal') AS n_bits FROM pg_blocks"), f"SELECT block_id, n_chars, n_bits FROM ({O.optimal('gamma')})")
add("sql_decode", lambda s, d: _sql_functions(s, d, "SELECT block_id, pg_decode(p.payload, p.n_bits, p.n_chars, 'nibble') AS text FROM (SELECT block_id, pg_encode(text, 'nibble', 'optimal') AS p FROM pg_blocks)"), "SELECT item_id AS block_id, text FROM benchmark")
add("sql_elements", lambda s, d: _sql_functions(s, d, "SELECT block_id, sum(CAST(bits AS BIGINT)) AS n_bits, count(*) AS n_elements FROM pg_blocks, LATERAL pg_elements(text, 'gamma') GROUP BY block_id"), f"SELECT block_id, n_bits, n_elements FROM ({O.optimal('gamma')})")
add("sql_edges", lambda s, d: _sql_functions(s, d, "SELECT block_id, count(*) AS n_edges FROM pg_blocks, LATERAL pg_edges(text, 'gamma', false) GROUP BY block_id"), f"SELECT block_id, n_edges FROM ({O.graph_stats('gamma')})")
add("sql_group_bits", lambda s, d: _sql_group(s, d))


def _sql_group(spark, d):
    """Groups of bounded size: a brand's types in blocks of 2,048 part keys, then added up."""
    sqlfuncs.register_all(spark)
    T.table(spark, d, "part").createOrReplaceTempView("pg_part")
    return spark.sql("SELECT p_brand, sum(n_bits) AS n_bits FROM (SELECT p_brand, pg_group_bits(p_type) AS n_bits FROM pg_part GROUP BY p_brand, p_partkey div 2048) GROUP BY p_brand")


def _sql_group_nation(spark, d):
    sqlfuncs.register_all(spark)
    T.table(spark, d, "nation").createOrReplaceTempView("pg_nation")
    return spark.sql("SELECT n_regionkey, pg_group_bits(n_name) AS n_bits FROM pg_nation GROUP BY n_regionkey")


_BY_NAME = "SELECT n_regionkey AS block_id, string_agg(n_name, chr(10) ORDER BY n_name) AS text FROM nation GROUP BY n_regionkey"
add("sql_group_bits_nation", _sql_group_nation, f"SELECT block_id AS n_regionkey, n_bits FROM ({O.over(O.optimal('gamma'), _BY_NAME)})")


# --- streams ----------------------------------------------------------------------------------------------------------------------


def _streamed(spark, d, name, build):
    """Run a query over the table as a stream into the shared folder and read what it wrote."""
    static = T.table(spark, d, name)
    out = T.shared_folder(spark, f"stream-{name}")
    S.run_to_end(build(S.file_stream(spark, f"{d.rstrip('/')}/{name}.parquet", static.schema)), f"{out}/data", f"{out}/progress")
    return spark.read.parquet(f"{out}/data")


def _ingest(spark, d):
    got = _streamed(spark, d, "documents", lambda x: R.compress(T.blocks(x, "doc_id"), "gamma"))
    want = R.compress(docs(spark, d), "gamma")
    keys = ["block_id", "n_bits", "payload"]
    return want.select(*keys).exceptAll(got.select(*keys)).union(got.select(*keys).exceptAll(want.select(*keys))).select("block_id")


add("stream_ingest_equals_batch", _ingest, O.empty("block_id"))
add("stream_tumbling", lambda s, d: _streamed(s, d, "events", lambda x: S.windowed_sizes(x, "1 hour")), O.windows(60, 60, 10))
add("stream_sliding", lambda s, d: _streamed(s, d, "events", lambda x: S.windowed_sizes(x, "2 hours", "30 minutes")), O.windows(120, 30, 10))
add("stream_session", lambda s, d: _streamed(s, d, "events", lambda x: S.session_sizes(x, "45 minutes")), O.sessions(45, 10))
add("stream_window_bits", lambda s, d: S.window_bits(_streamed(s, d, "events", lambda x: S.windowed_text(x, "6 hours", shards=4))).groupBy("block_id").agg(F.sum("n_chars").alias("n_chars"), F.sum("n_bits").alias("n_bits")))
add("stream_dedup", lambda s, d: _streamed(s, d, "events", lambda x: S.dedup(x.withColumn("ts", F.col("ts").cast("timestamp")).withColumn("text", F.concat_ws("|", "event_type", "props")), "ts", "60 days").select("text")).groupBy("text").agg(F.count("*").alias("n")),
    "SELECT text, 1::BIGINT AS n FROM (SELECT DISTINCT concat_ws('|', event_type, props) AS text FROM events)")
add("stream_enrich", lambda s, d: _streamed(s, d, "documents", lambda x: S.enrich(x.select("doc_id", "lang"), T.table(s, d, "labels").select("doc_id", "quality"), "doc_id")).groupBy("quality").agg(F.count("*").alias("n")),
    "SELECT quality, count(*) AS n FROM documents LEFT JOIN labels USING (doc_id) GROUP BY quality")


def _late(spark, d):
    """Three arrivals of a fixed example; the row that comes after the watermark has passed its window is dropped."""
    out = T.shared_folder(spark, "late")
    for part in ([(1, "2024-01-01 00:05:00", "a"), (2, "2024-01-01 00:50:00", "b")], [(3, "2024-01-01 03:00:00", "c")], [(4, "2024-01-01 00:20:00", "late"), (5, "2024-01-01 04:30:00", "d")]):
        spark.createDataFrame(part, "event_id long, ts string, props string").withColumn("ts", F.to_timestamp_ntz("ts")).coalesce(1).write.mode("append").parquet(f"{out}/in")
        S.run_to_end(S.windowed_text(S.file_stream(spark, f"{out}/in", "event_id long, ts timestamp_ntz, props string"), "1 hour"), f"{out}/data", f"{out}/progress")
    return spark.read.parquet(f"{out}/data").select("n_events", "text")


add("stream_late_drop", _late, O.values("n_events, text", [(2, "a\nb"), (1, "c")]))


def _appended(spark, d):
    return _streamed(spark, d, "conversations", lambda x: S.append_compressor(x.select("conv_id", "turn", "text"), "conv_id", "turn"))


add("stream_stateful_append", lambda s, d: _appended(s, d).groupBy("conv_id").agg(F.count("*").alias("n_turns"), F.sum("n_chars").alias("n_chars")), "SELECT conv_id, count(*) AS n_turns, sum(length(coalesce(text, '')))::BIGINT AS n_chars FROM conversations GROUP BY conv_id")
add("stream_append_bits", lambda s, d: _appended(s, d).agg(F.sum("n_chars").alias("n_chars"), F.sum("n_bits").alias("n_bits")))
