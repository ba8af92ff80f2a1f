"""The engine's operators on small frames: odd inputs, agreement of the ways to the same rows, stored blocks and streams."""

import random

import duckdb
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from parsegraph import catalog, oracles
from parsegraph.functions import codes as C
from parsegraph.functions import sqlfuncs
from parsegraph.operators import dictionary as D
from parsegraph.operators import engine as E
from parsegraph.operators import kernels as K
from parsegraph.operators import metrics as M
from parsegraph.operators import recompress as R
from parsegraph.operators import relational as Q
from parsegraph.plans.planner import choose_rule, explain_recompress
from parsegraph.sources import tables as T
from parsegraph.streaming import streams as S

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def texts(spark):
    r = random.Random(5)
    rows = [(i, "".join(r.choice("abc é"[: r.randint(2, 5)]) for _ in range(r.randint(0, 80)))) for i in range(40)] + [(100, ""), (101, "a"), (102, "ab"), (103, None)]
    return spark.createDataFrame(rows, "block_id long, text string").cache()


def test_edge_cases(texts):
    got = {r.block_id: (r.n_chars, r.n_bits, r.n_elements) for r in E.optimal_bits(texts, "gamma").collect()}
    assert [got[i] for i in (100, 101, 102, 103)] == [(0, 0, 0), (1, 9, 1), (2, 18, 2), (None, None, None)]
    assert E.parse(texts, "nibble").where("block_id in (100, 103)").count() == 0
    assert E.optimal_bits(texts.limit(0), "gamma").count() == 0


def test_methods_agree(texts):
    ways = ("optimal", "tightened", "unfiltered", "guarded", "segments", "dijkstra_heap", "dijkstra_array")
    for code in ("gamma", "nibble"):
        for r in E.measure(texts, code, ways).collect():
            assert len({(r[f"bits_{m}"], r[f"elements_{m}"]) for m in ways}) == 1
    wide = E.measure(texts, "gamma_wide", ("optimal", "unfiltered")).where("bits_optimal <> bits_unfiltered")
    assert wide.count() == 0
    others = [m for m in E.METHODS if m not in ways]
    worse = E.measure(texts, "gamma", ("optimal", *others)).where(" or ".join(f"bits_{m} < bits_optimal" for m in others))
    assert worse.count() == 0


def test_join_twin_and_fold(texts):
    a, b = E.window_edges(texts, 2368), Q.window_edges_join(texts, 2368)
    assert a.exceptAll(b).count() == b.exceptAll(a).count() == 0
    fold = Q.path_by_fold(Q.label_edges(a, "gamma"))
    assert fold.exceptAll(E.optimal_bits(texts, "gamma").select("block_id", "n_bits", "n_elements")).count() == 0
    by_table = Q.label_edges_by_table(a, "gamma").select("block_id", "src", "dst", "bits")
    assert by_table.exceptAll(Q.label_edges(a, "gamma").select("block_id", "src", "dst", "bits")).count() == 0
    ever = E.lean_graph(texts, "gamma")
    for side in ("src", "dst"):
        assert Q.check_contiguity(ever, side).count() == 0
    assert Q.graph_common(ever, a).count() == ever.count()
    assert Q.pred_sets(ever).count() > 0 and Q.succ_sets(ever, final_only=True).count() > 0


@pytest.mark.parametrize("code", ["nibble", "gamma", "gamma_wide", "fixed_64_9"])
def test_stored_blocks(spark, texts, code, tmp_path):
    R.compress(texts, code, "ring").write.parquet(str(tmp_path / "raw"))
    T.write_blocks(spark.read.parquet(str(tmp_path / "raw")), str(tmp_path / "s"))
    old = T.load_blocks(spark, str(tmp_path / "s"))
    new = R.recompress(old)
    assert R.roundtrip_report(texts, old.where("code is not null"), new).where("block_id <> 103").count() == 0
    assert M.compare(old, new).where("gap < 0").count() == 0
    assert R.search(old, "ab").count() == texts.where(F.col("text").contains("ab")).count()


def test_split_blocks_bound(texts):
    whole = E.optimal_bits(texts, "gamma").select("block_id", F.col("n_bits").alias("best"))
    pieces = E.split_bits(T.split_blocks(texts, 16, 2368), "gamma")
    d = pieces.join(whole, "block_id")
    assert d.where("n_bits < best").count() == 0 and d.where("n_parts = 1 and n_bits <> best").count() == 0


def test_dictionaries(spark, texts):
    words = D.with_huffman_code(D.build_dictionary(texts, 3, 30))
    edges = D.dict_edges(texts, words)
    got = Q.path_by_fold(edges)
    want = D.dict_bits(texts, words, ("optimal", "filtered"))
    for m in ("optimal", "filtered"):
        assert got.exceptAll(want.where(F.col("method") == m).select("block_id", "n_bits", "n_elements")).count() == 0
    few = spark.createDataFrame([("a", 1, 3)], "phrase string, rank int, bits int")
    r = {x.block_id: x.n_bits for x in D.dict_bits(texts, few).collect()}
    assert r[101] == 3 and r[102] is None


def test_planner(texts):
    assert [choose_rule(c) for c in ("nibble", "gamma", "gamma_wide", "fixed_4096_17")] == ["triangle", "triangle", "guarded", "triangle"]
    assert "triangle" in explain_recompress(texts, "gamma") and "guarded" in explain_recompress(texts, "gamma_wide")
    with pytest.raises(ValueError):
        E.lean_vertices(texts, "gamma_wide")


def test_no_shuffle_of_text(spark):
    d = spark.read.parquet(f"{SF}/documents.parquet")
    plan = R.recompress(R.compress(T.blocks(d, "doc_id").coalesce(4), "gamma"))._jdf.queryExecution().executedPlan().toString()
    assert "MapInArrow" in plan and "hashpartitioning" not in plan


def test_late_rows_are_dropped(spark, tmp_path):
    rows = [(1, "2024-01-01 00:05:00", "a"), (2, "2024-01-01 00:50:00", "b")], [(3, "2024-01-01 03:00:00", "c")], [(4, "2024-01-01 00:20:00", "late"), (5, "2024-01-01 04:30:00", "d")]
    for k, part in enumerate(rows):
        spark.createDataFrame(part, "event_id long, ts string, props string").withColumn("ts", F.to_timestamp_ntz("ts")).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
        S.run_to_end(S.windowed_text(S.file_stream(spark, str(tmp_path / "in"), spark.read.parquet(str(tmp_path / "in")).schema), "1 hour"), str(tmp_path / "out"), str(tmp_path / "c"))
    got = spark.read.parquet(str(tmp_path / "out")).orderBy("window_start").collect()
    assert [(r.n_events, r.text) for r in got] == [(2, "a\nb"), (1, "c")]


def test_stateful_append_decodes(spark, tmp_path):
    turns = [(k, t, f"turn {t} of talk {k}, turn after turn é " * (t % 3)) for k in range(3) for t in range(5)]
    spark.createDataFrame(turns, "conv_id long, turn long, text string").coalesce(1).write.parquet(str(tmp_path / "in"))
    stream = S.file_stream(spark, str(tmp_path / "in"), "conv_id long, turn long, text string")
    S.run_to_end(S.append_compressor(stream, "conv_id", "turn"), str(tmp_path / "out"), str(tmp_path / "c"))
    tail = {}
    for r in spark.read.parquet(str(tmp_path / "out")).orderBy("conv_id", "turn").collect():
        new = S.read_appended(tail.get(r.conv_id, b""), bytes(r.payload), r.n_bits, C.GAMMA)
        assert new.decode("latin-1") == dict(((k, t), x) for k, t, x in turns)[r.conv_id, r.turn]
        tail[r.conv_id] = (tail.get(r.conv_id, b"") + new)[-C.GAMMA.window :]


def test_sql_functions(spark, texts):
    sqlfuncs.register_all(spark)
    texts.createOrReplaceTempView("t_blocks")
    r = spark.sql("SELECT block_id, text, pg_decode(p.payload, p.n_bits, p.n_chars, 'gamma') AS back FROM (SELECT *, pg_encode(text, 'gamma', 'optimal') AS p FROM t_blocks)")
    assert r.where("not (text <=> back)").count() == 0


def test_readers_and_blocks(spark, texts, tmp_path):
    texts.where("text is not null").write.json(str(tmp_path / "j"))
    assert T.read_blocks(spark, str(tmp_path / "j"), "json", schema="block_id long, text string").count() == 43
    assert T.sample_blocks(texts, 0.5).count() == T.sample_blocks(texts.repartition(3), 0.5).count()
    packed = T.pack_rows(spark.read.parquet(f"{SF}/part.parquet"), ["p_brand"], "p_partkey", ["p_name", "p_type"], 100)
    assert packed.groupBy("p_brand", "part").count().where("count > 1").count() == 0 and packed.agg(F.max(F.size(F.split("text", "\n")))).first()[0] <= 100
    assert T.balance(texts, 3).count() == texts.count() and T.prefix(texts, 2).agg(F.max(F.length("text"))).first()[0] == 2


@pytest.mark.parametrize("name", ["fig2_lean_edges", "wide_counterexample", "optimal_bits_gamma", "greedy_bits_nibble", "lean_intervals_sql", "graph_stats", "fly_bits_hash_ring", "dict_best_of_k_bits", "finder_tagged", "stream_session"])
def test_catalogue_against_sql(spark, name):
    con = duckdb.connect()
    for t in ("documents", "benchmark", "events", "conversations", "labels", "part"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    df = catalog.queries()[name](spark, SF)
    cols = ", ".join(f'"{c}"' for c in sorted(df.columns))
    want = con.execute(f"SELECT {cols} FROM ({catalog.oracle_sql()[name]})").fetchall()
    got = [tuple(r) for r in df.select(*sorted(df.columns)).collect()]
    assert sorted(map(str, got)) == sorted(map(str, want))


def test_any_text_through_store_rewrite_sql_and_split(spark, tmp_path):
    odd = ["日本語 and 日本語 again 日本語 “quoted” 😀", "\x1b\x00 begins oddly", "plain é", "", None, "\x1b日\x1b"]
    t = spark.createDataFrame(list(enumerate(odd)), "block_id long, text string")
    T.write_blocks(R.compress(t.where("text is not null"), "gamma", "fly"), str(tmp_path / "s"))
    old = T.load_blocks(spark, str(tmp_path / "s"))
    for stored in (old, R.recompress(old)):
        assert {r.block_id: r.text for r in R.decompress(stored).collect()} == {i: x for i, x in enumerate(odd) if x is not None}
    sqlfuncs.register_all(spark)
    t.createOrReplaceTempView("odd_blocks")
    r = spark.sql("SELECT text, pg_decode(p.payload, p.n_bits, p.n_chars, 'gamma') AS back, pg_bits(text, 'gamma_wide', 'optimal') AS n FROM (SELECT *, pg_encode(text, 'gamma', 'optimal') AS p FROM odd_blocks)")
    assert r.where("not (text <=> back) or (text is not null and n is null)").count() == 0
    split = E.split_bits(T.split_blocks(t, 8, 16), "gamma")
    assert {r.block_id for r in split.collect()} == {0, 1, 2, 3, 5}
    assert {r.block_id: r.n_chars for r in E.measure(t, "nibble", E.METHODS).collect()} == {i: None if x is None else len(x) for i, x in enumerate(odd)}
    words = D.with_uniform_code(D.build_dictionary(t, 3, 30))
    assert D.dict_bits(t, words).where("n_bits is null").count() == 0


def test_every_oracle_has_a_query():
    assert set(catalog.oracle_sql()) <= set(catalog.queries()) and oracles.UNIT > 1 << 16 and K.ONE > 1 << 20


def test_linear_forms_cover_documents(spark, tmp_path):
    """Queries over documents, on texts with offsets of all classes, against a path over all pairs."""
    import random

    from parsegraph import catalog
    from parsegraph.functions import codes as C

    rng = random.Random(3)
    head = "".join(rng.choice("abcdef") for _ in range(40))
    texts = [head + "".join(rng.choice("ghijklmnop") for _ in range(n)) + head for n in (30, 700, 2200)] + ["a" * 50, "", None]
    spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").write.parquet(str(tmp_path / "documents.parquet"))
    run = lambda name: catalog.queries()[name](spark, str(tmp_path))

    def cheapest(t, code):
        best = [0] + [10**9] * len(t)
        for v in range(len(t)):
            best[v + 1] = min(best[v + 1], best[v] + 9)
            for d in range(v + 2, min(len(t), v + (code.max_len or len(t))) + 1):
                u = t.rfind(t[v:d], max(0, v - code.window), d - 1)
                if u < 0:
                    break
                best[d] = min(best[d], best[v] + code.pair_bits(v - u, d - v))
        return best[-1]

    for name, code in (("gamma", "gamma"), ("nibble", "nibble"), ("tightened", "gamma"), ("segments", "gamma")):
        got = {r.block_id: r.n_bits for r in run(f"optimal_bits_{name}_documents").collect()}
        assert got == {i: None if t is None else cheapest(t, C.get_code(code)) for i, t in enumerate(texts)}
    for name in ("greedy_bits_gamma_documents", "fly_bits_fly_documents"):
        assert all(r.n_chars is None or r.n_chars == len(texts[r.block_id]) and r.n_bits >= cheapest(texts[r.block_id], C.get_code("gamma")) for r in run(name).collect())
    assert {r.block_id for r in run("phrase_at_middle").select("block_id").collect()} >= {0, 1, 2, 3}
    assert {r.block_id for r in run("bit_offsets").select("block_id").distinct().collect()} == {0, 1, 2, 3}
    assert run("contiguity_documents").count() == 0
    for name in ("reach_profile_gamma", "lean_intervals", "graph_stats", "cut_points"):
        assert {r.block_id for r in run(f"{name}_documents").select("block_id").collect()} >= {2}


def test_segments_are_solved_one_by_one(monkeypatch):
    from parsegraph.operators.engine import Parsed

    solved, whole = [], K.shortest_arrays
    monkeypatch.setattr(K, "shortest_arrays", lambda reach, edges, *a, **k: solved.append(edges.tolist()) or whole(reach, edges, *a, **k))
    rng = random.Random(2)
    for _ in range(40):
        t = "".join(rng.choice("abcdefgh") for _ in range(rng.randint(1, 120)))
        for name in ("nibble", "gamma", "gamma_wide", "fixed_4096_17"):
            p = Parsed(t, C.get_code(name))
            want = p.size("unfiltered")[:2]
            solved.clear()
            assert p.size("segments")[:2] == want
            assert solved == [[0, *K.cut_vertices(p.reach[-1]), len(t)]]


def test_guarded_gamma_wide_on_a_table(spark):
    from parsegraph import catalog

    q = catalog.queries()
    rows = lambda name: sorted(map(tuple, q[name](spark, "/root/testdata/sf0.001").select("block_id", "n_bits").collect()))
    assert rows("optimal_bits_guarded_gamma_wide") == rows("optimal_bits_gamma_wide")


def test_reach_rows_come_in_bounded_batches(spark, texts):
    import pyarrow as pa

    rng = random.Random(4)
    given = ["".join(rng.choice("abc é日"[: rng.randint(2, 6)]) for _ in range(rng.randint(0, 900))) for _ in range(600)] + [None, "", "x" * 70_000]
    batch = pa.RecordBatch.from_pydict({"block_id": pa.array(range(len(given)), pa.int64()), "text": pa.array(given, pa.string())})
    for code in (C.GAMMA, C.get_code("nibble")):
        out = list(E.reach_batches([batch], code))
        assert max(b.num_rows for b in out) <= E.ROWS
        got = pa.Table.from_batches(out).to_pydict()
        assert set(got["block_id"]) == {i for i, t in enumerate(given) if t}
        want = []
        for i, t in enumerate(given):
            ends = K.reach_profile(K.to_bytes(t), code.bounds) if t else [[]]
            want += [(i, v + 1, *[e[v] + 1 for e in ends]) for v in range(len(ends[0]))]
        assert list(zip(*got.values(), strict=True)) == want
    rows = sorted(map(tuple, E.reach_rows(texts, "gamma").collect()))
    assert rows == sorted((r.block_id, v + 1, *[e[v] for e in r.reach]) for r in E.reach_profile(texts, "gamma").collect() for v in range(len(r.reach[0])))
    for name in ("reach_profile_gamma_documents", "reach_profile_nibble_documents"):
        assert "Generate" not in catalog.queries()[name](spark, SF)._jdf.queryExecution().executedPlan().toString()


def test_code_lengths_are_of_documents(spark, tmp_path):
    texts = ["a" * 70_000 + "\n" + "b" * 300 + "\n\nccc", "é日😀\nx", "", None, "dd"]
    spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").write.parquet(str(tmp_path / "documents.parquet"))
    df = catalog.queries()["code_lengths"](spark, str(tmp_path))
    lengths = {n for t in texts if t for n in (len(t), *map(len, t.split("\n"))) if n >= 2}
    got = sorted(map(tuple, df.collect()))
    assert got == sorted((c, n, C.get_code(c).length_bits(n)) for c in ("nibble", "gamma") for n in lengths)
    con = duckdb.connect()
    con.execute(f"CREATE VIEW documents AS SELECT * FROM '{tmp_path}/documents.parquet/*.parquet'")
    assert sorted(con.execute(f"SELECT code, len, bits FROM ({catalog.oracle_sql()['code_lengths']})").fetchall()) == got


def test_texts_in_a_row_walk_as_alone():
    """Lookahead, finders and finder paths of many texts at once against the plain walks of each; long runs in few steps."""
    import time

    rng = random.Random(12)
    for _ in range(12):
        parts = ["".join(rng.choice("abcd é") for _ in range(rng.randint(1, 60))) for _ in range(3)]
        texts = ["".join(rng.choice(parts)[rng.randint(0, 20) :] + rng.choice("xyz日") for _ in range(rng.randint(0, 14))) for _ in range(8)] + ["", "a", "a" * 90]
        for name in ("nibble", "gamma", "gamma_wide", "fixed_64_9"):
            code = C.get_code(name)
            for p in E.Group(texts, code):
                assert p.steps("lookahead") == (K.lookahead(p.t, code, p.reach) if p.t else [])
                old = K.trace(K.occurrence_path(p.t, code, K.found_matches(p.t, finder="hash", window=code.window, depth=4)), len(p.t)) if p.t else []
                assert p.steps("occurrences") == old
                assert p.size("occurrences")[0] == K.weigh(code, K.fill_distances(p.t, old, code.window))
                assert all(p.elements(m) == K.greedy_fly(p.t, code, **o) for m, o in E.FINDERS.items())
    p = E.Parsed("a" * 20_000 + "b", C.GAMMA)
    began = time.process_time()
    sizes = {m: p.size(m)[:2] for m in ("optimal", "unfiltered", "occurrences")}
    assert len(set(sizes.values())) == 1 and time.process_time() - began < 12  # 200 million edges


@pytest.mark.parametrize(("query", "code"), [("dict_tradeoff", D.with_uniform_code), ("dict_tradeoff_huffman", D.with_huffman_code)])
def test_dict_tradeoff_totals(spark, tmp_path, query, code):
    texts = ["abab cabab", "", None, "cab" * 40, "x"]
    spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    words = code(catalog._doc_dict(spark, str(tmp_path)))
    assert "MapInArrow" not in words._jdf.queryExecution().toString()  # what is asked of the dictionary does not count the texts again
    plain = K.Phrases(D.collect_dictionary(words))
    got = {(r.method, r.k): (r.n_bits, r.n_elements) for r in catalog.queries()[query](spark, str(tmp_path)).collect()}
    walks = {m: [plain.walk(t, *how) for t in texts if t] for m, how in {("first", None): ("first",), ("best_of", 2): ("best_of", 2), ("best_of", 8): ("best_of", 8), ("all", None): ("all",), ("cheapest", None): ("all", 1, "cheapest")}.items()}
    want = {m: (sum(b for w in ws for *_, b in w), sum(map(len, ws))) for m, ws in walks.items()}
    best = [divmod(K.acyclic_path(plain.edges(t), len(t))[0][-1], K.ONE) for t in texts if t]
    want["optimal", None] = tuple(map(sum, zip(*best, strict=True)))
    fewest = sum(K.acyclic_path([dict.fromkeys(e, 1) for e in plain.edges(t)], len(t))[0][-1] for t in texts if t) // K.ONE
    want["fewest", None] = fewest, fewest
    assert got == want


def test_stored_blocks_are_rewritten_in_groups(spark, monkeypatch):
    rows = [(1, "abab" * 50, "gamma"), (2, None, "gamma"), (3, "", "nibble"), (4, "xyz" * 30, "nibble"), (5, "\u0431" * 40, "gamma"), (6, "no", "gamma")]
    df = spark.createDataFrame([r[:2] for r in rows], "block_id long, text string").coalesce(1)
    parts = [R.compress(df.where(F.col("block_id").isin([i for i, _, c in rows if c == code])), code) for code in ("gamma", "nibble")]
    old = parts[0].unionByName(parts[1]).orderBy("block_id").coalesce(1)
    new = R.recompress(old)
    assert {r.block_id: r.text for r in R.decompress(new).collect()} == {i: t for i, t, _ in rows}
    assert R.roundtrip_report(df, old, new).count() == 0
    a, b = ({r.block_id: r for r in x.collect()} for x in (old, new))
    assert all(b[i].n_bits <= a[i].n_bits and b[i].n_chars == a[i].n_chars and b[i].code == c for i, t, c in rows if t is not None)
    assert b[6].method == "kept" and b[6].payload == a[6].payload and b[6].n_elements == a[6].n_elements
    stored = spark.createDataFrame(old.collect(), old.schema).coalesce(1).collect()
    batch = pa.RecordBatch.from_pylist([r.asDict() for r in stored])
    made = []
    monkeypatch.setattr(R, "Group", lambda texts, code: made.append(len(texts)) or E.Group(texts, code))
    run = _python_side(monkeypatch, lambda df: R.recompress(df), old)
    assert sum(x.num_rows for x in run([batch])) == len(rows)
    assert sum(made) == len(rows) - 1 and len(made) == 3  # runs of one code: blocks 1 (2 is null), 3 and 4, 5 and 6


def _python_side(monkeypatch, make, df):
    """The function that an operator hands to mapInArrow."""
    held = []
    with monkeypatch.context() as m:
        m.setattr(type(df), "mapInArrow", lambda self, f, *a, **k: held.append(f) or self)
        make(df)
    return held[-1]


def test_recompress_savings_totals(spark, tmp_path, monkeypatch):
    texts = ["abab cabab" * 20, "", None, "cab" * 40, "x", "\u0431a" * 30]
    spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").coalesce(1).write.parquet(f"{tmp_path}/documents.parquet")
    held = []
    monkeypatch.setattr(R, "_over_payload", lambda *a, real=R._over_payload: held.append(a[1]) or real(*a))
    got = catalog.queries()["recompress_savings"](spark, str(tmp_path)).collect()[0]
    code = C.get_code("gamma")
    fly, best = ([E.Parsed(t, code).size(m)[0] for t in texts if t is not None] for m in ("fly", "optimal"))
    assert (got.n_blocks, got.bits_fly, got.bits_optimal) == (len(texts), sum(fly), sum(map(min, fly, best)))
    t = [K.to_bytes(x) for x in texts if x]
    old = [K.write_bits(x, E.Parsed(x, code).elements("fly"), code) for x in t]
    made = list(held[0](code, [x for x, _ in old], [n for _, n in old], t, [0] * len(t)))  # the blocks of a group together
    assert [n for _, _, _, n, _, _ in made] == [b for b in map(min, fly, best) if b]


def test_ranked_runs_its_rows_once_and_keeps_null_and_empty(spark):
    made = spark.sparkContext.accumulator(0)

    def counted(batches):
        for b in batches:
            made.add(b.num_rows)
            yield b

    rows = [(1, "a", 10, 5), (2, "a", 10, 8), (3, "a", 10, 5), (4, "a", 0, 0), (5, None, 4, 3), (6, "b", None, None)]
    d = spark.createDataFrame(rows, "block_id long, lang string, x long, y long")
    d = d.mapInArrow(counted, d.schema)
    got = M.ranked(d.withColumn("saved", M.saving(d.x, d.y)).select("block_id", "lang", "saved"), "lang", "saved")
    assert {(r.block_id, r.saved, r["rank"], r.quartile) for r in got.collect()} == {(1, 50.0, 1, 1), (2, 20.0, 3, 3), (3, 50.0, 1, 1), (4, None, 4, 4), (5, 25.0, 1, 1), (6, None, 1, 1)}
    assert made.value == len(rows)


def test_codes_in_one_pass_over_the_texts(spark, tmp_path):
    import __spark_entry__ as entry

    texts = [catalog.FIGURE * 9, None, "", "abc" * 400 + "ł", "no match"]
    spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").write.parquet(str(tmp_path / "documents.parquet"))
    methods, codes = ("fly", "greedy", "optimal", "lookahead"), ("nibble", "gamma", "fixed_4096_17")
    got = entry.queries()["methods_by_code"](spark, str(tmp_path))
    assert got._jdf.queryExecution().executedPlan().toString().count("MapInArrow") == 1
    want = {m: tuple(sum(E.Parsed(t, E.get_code(c)).size(m)[0] for t in texts if t) for c in codes) for m in methods}
    assert {r[0]: tuple(r)[1:] for r in got.collect()} == want and got.columns == ["method", *codes]


def test_finders_of_one_table_share_their_walk(monkeypatch):
    begun, steps = [], K.finder_steps
    monkeypatch.setattr(K, "finder_steps", lambda *a, **k: begun.append(a[1]) or steps(*a, **k))
    texts = [catalog.FIGURE * 9, "", "abc" * 50 + catalog.FIGURE, "abcabd" * 30]
    code = E.get_code("gamma")
    shared = [[p.size(m) for m in (*E.FINDERS, "occurrences")] for p in E.Group(texts, code)]
    assert len(begun) <= 5  # pairs by hash, three characters by hash, exact pairs, single characters, halved pairs
    monkeypatch.setattr(K, "finder_steps", steps)
    for t, got in zip(texts, shared, strict=True):
        p = E.Parsed(t, code)
        assert got[:-1] == [(K.weigh(code, e), len(e), 0) for e in (K.greedy_fly(p.t, code, **o) for o in E.FINDERS.values())]
        assert got[-1] == E.Parsed(t, code).size("occurrences")
