"""Every stage of the pipeline on its own input, against plain versions."""

import os

import numpy as np
import pytest

from parsegraph.llm import decontam, neardup, simhash

SF = "/root/testdata/sf0.001"


def test_stages(spark):
    import corpus_pipeline as P

    docs = spark.read.parquet(f"{SF}/documents.parquet")
    names = [n for n, _ in P.STAGES]
    assert names == ["quality", "near_dedup", "decontamination", "secrets", "packing"]
    after = [docs]
    for _, stage in P.STAGES[:-1]:
        after.append(stage(spark, after[-1], SF).cache())
        assert after[-1].columns == docs.columns
    sets = [{r.doc_id: r.text for r in d.select("doc_id", "text").collect()} for d in after]
    assert len(sets[1]) < len(sets[0]) and len(sets[2]) < len(sets[1])
    fps = dict(zip(sets[1], simhash.fingerprints_of(list(sets[1].values())).view(np.uint64).tolist()))
    kept = sorted(sets[2])
    assert all((fps[a] ^ fps[b]).bit_count() > 2 for i, a in enumerate(kept) for b in kept[:i])
    bench = spark.read.parquet(f"{SF}/benchmark.parquet").collect()
    patterns = decontam.Patterns([(str(r.item_id), decontam.words_of(r.text)) for r in bench])
    clean = {i for i, (ranges, _) in zip(sets[2], patterns.search([decontam.words_of(t) for t in sets[2].values()])) if not ranges}
    assert clean == set(sets[3])
    assert set(sets[4]) == set(sets[3])
    pieces = P.run(spark, SF)
    assert {r.doc_id for r in pieces.select("doc_id").distinct().collect()} == set(sets[4])


def test_nothing_else_imports_the_subpackage():
    root = os.path.dirname(os.path.dirname(os.path.dirname(os.path.abspath(__file__))))
    for folder, _, files in os.walk(os.path.join(root, "parsegraph")):
        if "llm" not in folder:
            for f in files:
                if f.endswith(".py"):
                    assert "llm" not in open(os.path.join(folder, f)).read()


def test_repeated_and_null_ids(spark):
    import corpus_pipeline as P

    rows = [(1, "a b c d e"), (1, "a b c d e"), (2, "a b c d e"), (None, "lonely words in a text"), (None, "a b c d e")]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = sorted((str(r.doc_id), r.text) for r in P.near_dedup_stage(spark, docs, SF).collect())
    assert got == [("1", "a b c d e"), ("None", "lonely words in a text")]


@pytest.mark.parametrize("block", [2, 1024])
def test_near_copies_go_at_the_similarity(spark, monkeypatch, block):
    """Against every pair compared by its word shingles, closed over chains; and copies that the 2-bit rule leaves."""
    import corpus_pipeline as P

    monkeypatch.setattr(neardup, "BLOCK", block)
    rng = np.random.default_rng(5)
    texts = []
    for _ in range(12):
        words = [f"w{x}" for x in rng.integers(0, 5000, int(rng.integers(5, 300)))]
        texts += [" ".join(words), " ".join(words).upper()]
        for n in (1, 2, 4, 6, 9):
            copy = list(words)
            for at in rng.integers(0, len(words), n):
                copy[at] = f"x{rng.integers(0, 10**6)}"
            texts.append(" ".join(copy))
    texts += [None, "", " \n", "few words", "few other"]

    def shingles(t):
        w = (t or "").lower().split()
        return {tuple(w[i : i + 5]) for i in range(max(len(w) - 4, min(len(w), 1)))}

    sets, group = [shingles(t) for t in texts], list(range(len(texts)))
    same = lambda a, b: a == b or (a and b and len(a & b) * 5 >= len(a | b) * 4)
    for i in range(len(texts)):
        for j in range(i):
            if same(sets[i], sets[j]):
                group = [min(group[i], group[j]) if g in (group[i], group[j]) else g for g in group]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(3)
    got = {r.doc_id for r in P.near_dedup_stage(spark, docs, SF).collect()}
    assert got == set(group)
    fps = simhash.fingerprints_of(texts).view(np.uint64).tolist()
    assert any((fps[i] ^ fps[g]).bit_count() > 2 and sets[i] and i != g for i, g in enumerate(group))


def test_a_class_is_kept_whatever_its_ids(spark):
    import corpus_pipeline as P

    a, b, c, d, e = (" ".join(f"{x}{i}" for i in range(40)) for x in "abcde")
    rows = [(None, a), (None, b), (5, c), (5, d), (1, c + " more"), (7, e), (7, e), (None, e)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    for n in (1, 5):
        got = sorted((str(r.doc_id), r.text) for r in P.near_dedup_stage(spark, docs.repartition(n), SF).collect())
        assert got == sorted([("None", a), ("None", b), ("1", c + " more"), ("5", d), ("7", e)])


@pytest.mark.parametrize("block", [1, 40, 1000])
def test_pairs_of_a_bucket(spark, monkeypatch, block):
    """Every pair that is apart and near in size is a candidate, whatever the blocks; in the first round each class has a few."""
    monkeypatch.setattr(neardup, "BLOCK", block)
    rng = np.random.default_rng(8)
    rows = []
    for fp in range(150):
        size = int(rng.integers(90, 130))
        rows.append((fp, size, int(rng.integers(0, 4)), [1, 2] if fp < 120 else [2, 3 + fp], bytearray(neardup.sketch_of(np.full(size, 7, np.uint64)))))
    flat = spark.createDataFrame(rows, "set_fp long, set_size long, label long, bands array<long>, sketch binary")
    classes = flat.drop("bands").join(neardup.mixed_buckets(flat), "set_fp")
    assert {b.bucket for r in classes.select("bands").collect() for b in r.bands} == {1, 2}
    got = sorted((r.a, r.b) for r in neardup.candidates(classes, every=True).distinct().collect())
    near = [(x, y) for x in rows for y in rows if x[0] < y[0] and x[2] != y[2] and min(x[1], y[1]) * 5 >= max(x[1], y[1]) * 4]
    assert got == [(x[0], y[0]) for x, y in near]
    few = {(r.a, r.b) for r in neardup.candidates(classes, every=False).collect()}
    assert few and few <= set(got)
