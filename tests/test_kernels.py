import random
from collections import Counter

import numpy as np
import pytest

from parsegraph.functions import codes as C
from parsegraph.operators import engine as E
from parsegraph.operators import kernels as K

FIG = b"abbaabbabab"


def _wide_text():
    """abcd, 340 letters with all pairs distinct, ab!cd?abcd."""
    letters = "efghijklmnopqrstuvwxyz"
    k, seq, a = len(letters), [], [0] * (len(letters) * 2)

    def db(t, p):
        if t > 2:
            if 2 % p == 0:
                seq.extend(a[1 : p + 1])
            return
        a[t] = a[t - p]
        db(t + 1, p)
        for j in range(a[t - p] + 1, k):
            a[t] = j
            db(t + 1, t)

    db(1, 1)
    return ("abcd" + "".join(letters[i] for i in seq)[:340] + "ab!cd?abcd").encode()


def _optimal(t, code, rule="triangle", **kw):
    best, _, reads = K.shortest(t, code, K.reach_profile(t, code.bounds, max_len=code.max_len), rule, **kw)
    return best[-1] // K.ONE, best[-1] % K.ONE, reads


def _brute_edges(t, window, overlap=True):
    n, out = len(t), {}
    for v in range(n):
        out[v, v + 1] = 0
        for d in range(v + 2, n + 1):
            for x in range(1, min(v, window) + 1):
                if (overlap or v - x + d - v <= v) and t[v - x : d - x] == t[v:d]:
                    out[v, d] = x
                    break
    return out


def test_figure_one():
    e = [(a + 1, b + 1) for a, b, _ in K.edges_of(FIG, 2047)]
    assert len(e) == 21 and {x for x in e if x[1] > x[0] + 1} == {(5, 7), (5, 8), (5, 9), (6, 8), (6, 9), (7, 9), (8, 10), (9, 11), (9, 12), (10, 12)}
    assert len(K.edges_of(FIG, 2047, overlap=False)) == 20
    assert [r + 1 for r in K.reach_profile(FIG, (2047,))[0]] == [2, 3, 4, 5, 9, 9, 9, 10, 12, 12, 12]


def test_figure_two():
    code = C.GAMMA
    reach = K.reach_profile(FIG, code.bounds)
    bits = K.LengthTable(code).upto(12)
    cand = [{d: K.label(code, reach, v, d, bits) for d in range(v + 1, reach[-1][v] + 1)} for v in range(len(FIG))]
    f = K.general_filter(cand, len(FIG))
    assert [v + 1 for v, a in enumerate(f.alive) if not a] == [6, 7, 11]
    left = {(v + 1, d + 1) for v, out in enumerate(f.kept) for d in out}
    assert left == {(1, 2), (2, 3), (3, 4), (4, 5), (5, 8), (5, 9), (8, 10), (9, 10), (9, 12), (10, 12)}
    assert {(a + 1, b + 1) for a, b, _ in f.ever} - left == {(5, 6), (5, 7), (9, 11), (10, 11)}
    tight = K.general_filter(cand, len(FIG), tighten=True)
    assert left - {(v + 1, d + 1) for v, out in enumerate(tight.kept) for d in out} == {(9, 10)}
    for c in (C.NIBBLE, C.GAMMA, C.GAMMA_WIDE):
        assert _optimal(FIG, c)[0] == 58


@pytest.mark.parametrize(("m", "full", "nib", "gam"), [(10, 46, 26, 23), (50, 1226, 34, 29), (200, 19901, 74, 33)])
def test_runs(m, full, nib, gam):
    t = b"a" * m
    assert len(K.edges_of(t, 2047)) == full
    bits, _, reads = _optimal(t, C.GAMMA)
    assert (bits, reads) == (gam, 2)
    assert _optimal(t, C.NIBBLE)[0] == nib


def test_wide_window_counterexample():
    t = _wide_text()
    assert len(t) == 354
    wide, gamma = C.GAMMA_WIDE, C.GAMMA
    assert wide.pair_bits(340, 4) > 0 and wide.pair_bits(321, 4) == 19
    assert _optimal(t, wide, "none")[0] == 3164
    assert _optimal(t, wide, "triangle")[0] == 3165
    assert _optimal(t, wide, "guarded")[0] == 3164
    assert [_optimal(t, gamma, r)[0] for r in ("none", "triangle", "guarded")] == [3162] * 3


def test_length_and_offset_grids():
    grid = [2, 4, 5, 7, 8, 22, 23, 37, 38]
    assert [C.NIBBLE.length_bits(x) for x in grid] == [2, 2, 4, 4, 8, 8, 12, 12, 16]
    assert [C.GAMMA.length_bits(x) for x in grid] == [1, 4, 4, 6, 6, 10, 10, 12, 12]
    assert [C.NIBBLE.offset_bits(d) for d in (1, 64, 65, 127, 128, 320, 321, 2047)] == [9, 9, 9, 9, 13, 13, 13, 13]
    assert [C.GAMMA.offset_bits(d) for d in (1, 64, 65, 320, 321, 2368)] == [8, 8, 11, 11, 14, 14]
    for c in (C.NIBBLE, C.GAMMA):
        for n in range(2, 3000):
            p = c.length_pattern(n)
            assert len(p) == c.length_bits(n) and c.read_length(p, 0) == (n, len(p))


def test_slacks():
    assert C.min_slack("nibble") == (3, 1, 1) and C.min_slack("gamma") == (3, 1, 0) and C.min_slack("gamma_wide") == (2, 0, -1)
    assert [C.satisfies_triangle(c) for c in ("nibble", "gamma", "gamma_wide", "fixed_4096_17")] == [True, True, False, True]
    assert C.clashes("gamma_wide") == ((2, 2), (3, 3)) and not C.clashes("gamma") and not C.clashes("nibble")


def test_toy_dictionaries():
    words = [b"abc", b"ab", b"cdef", b"d", b"de", b"ef", b"f"]
    same = K.Phrases((w, i, C.uniform_bits(7)) for i, w in enumerate(words))
    assert [b for *_, b in same.walk(b"abcdef")] == [3, 3, 3]
    assert divmod(K.acyclic_path(same.edges(b"abcdef"), 6)[0][-1], K.ONE) == (6, 2)
    assert [(v + 1, d + 1) for v, out in enumerate(same.edges(b"abcdef")) for d in sorted(out)] == [(1, 3), (1, 4), (3, 7), (4, 5), (4, 6), (5, 7), (6, 7)]
    bits = dict(zip([b"abc", b"d", b"de", b"ef", b"f", b"ab", b"cdef"], (1, 2, 3, 4, 5, 6, 6), strict=True))
    own = K.Phrases((w, i, bits[w]) for i, w in enumerate(words))
    assert sum(b for *_, b in own.walk(b"abcdef")) == 9
    best, back = K.acyclic_path(own.edges(b"abcdef"), 6)
    assert best[-1] // K.ONE == 7 and K.trace(back, 6) == [(0, 3), (3, 4), (4, 6)]
    assert sum(own.edges(b"abcdef")[a][b] for a, b in ((0, 2), (2, 6))) == 12


def test_last_occurrence_misses():
    t = b"abcdeQabcxabcde"
    assert K.found_matches(t, "direct", 2047)[10] == [(4, 3)]
    reach = K.reach_profile(t, (2047,))[0]
    assert reach[10] - 10 == 5 and K.nearest(t, 10, 15, 2047) == 10


def test_random_texts_against_brute_force():
    r = random.Random(3)
    tiny = C.Code("tiny", (C.OffsetClass(1, 5, 8, "1", 6, 1), C.OffsetClass(6, 15, 11, "01", 8, 6), C.OffsetClass(16, 40, 14, "00", 11, 16)), C.GAMMA.length_bits, C.GAMMA.length_pattern, C.GAMMA.read_length, C.GAMMA.length_sql)
    for _ in range(150):
        t = bytes(r.choice(b"abcd"[: r.randint(1, 4)]) for _ in range(r.randint(0, 50)))
        n = len(t)
        for overlap in (True, False):
            assert {(a, b): d for a, b, d in K.edges_of(t, 40, overlap)} == _brute_edges(t, 40, overlap)
        for code in (C.GAMMA, C.NIBBLE, tiny):
            reach = K.reach_profile(t, code.bounds)
            brute = _brute_edges(t, code.window)
            full = [{} for _ in range(n)]
            for (a, b), x in brute.items():
                full[a][b] = 9 if b == a + 1 else code.pair_bits(x, b - a)
            bits = K.LengthTable(code).upto(n)
            assert full == [{d: K.label(code, reach, v, d, bits) for d in range(v + 1, reach[-1][v] + 1)} for v in range(n)]
            want = K.acyclic_path(full, n)[0][-1]
            assert K.dijkstra(full, n) == K.dijkstra(full, n, "array") == want
            f = K.general_filter(full, n)
            assert K.acyclic_path(f.kept, n)[0][-1] == want == K.shortest(t, code, reach)[0][-1] == K.shortest(t, code, reach, tighten=True)[0][-1]
            assert K.acyclic_path(K.general_filter(full, n, tighten=True).kept, n)[0][-1] == want
            looked, every, wrong = K.scan_counts(full, n)
            assert wrong == 0 and looked <= max(every, 1)
            K.drop_dead_ends(f.kept, n)
            assert K.acyclic_path(f.kept, n)[0][-1] == want
            low, alive = K.lean_bounds(reach[-1])
            if n:
                assert alive[1:n] == f.alive[1:n]
                assert {(v, d) for v in range(n) for d in range(low[v] + 1, reach[-1][v] + 1)} == {(a, b) for a, b, _ in f.ever}
            for side in (0, 1):  # ever-sets have no gaps
                groups = {}
                for e in f.ever:
                    groups.setdefault(e[side], []).append(e[1 - side])
                assert all(max(g) - min(g) + 1 == len(g) for g in groups.values())
            _, back, _ = K.shortest(t, code, reach)
            el = K.fill_distances(t, K.trace(back, n), code.window)
            assert K.weigh(code, el) == want // K.ONE if n else True
            data, size = K.write_bits(t, el, code)
            assert size == want // K.ONE and K.read_elements(data, size, code) == (t, el)
            cuts = [0, *K.cut_vertices(reach[-1]), n] if n else []
            assert sum(_between(full, a, b) for a, b in zip(cuts, cuts[1:])) == want or n == 0
            for depth, finder in ((1, "hash"), (4, "char_ring"), (2, "truncated"), (1, "direct")):
                el = K.greedy_fly(t, code, finder, depth, table_bits=4)
                data, size = K.write_bits(t, el, code)
                assert size >= want // K.ONE and K.read_elements(data, size, code)[0] == t
            assert K.weigh(code, K.fill_distances(t, K.greedy_exhaustive(t, code, reach), code.window)) >= want // K.ONE
            assert K.weigh(code, K.fill_distances(t, K.lookahead(t, code, reach), code.window)) >= want // K.ONE


def _between(full, a, b):
    best = {a: 0}
    for v in range(a, b):
        if v in best:
            for d, w in full[v].items():
                if d <= b:
                    best[d] = min(best.get(d, K.INF), best[v] + w * K.ONE + 1)
    return best[b]


def test_explicit_dictionaries_need_the_guard():
    r = random.Random(8)
    worse = 0
    for _ in range(300):
        n = r.randint(3, 10)
        full = [{v + 1: r.randint(1, 9)} | {d: r.randint(1, 12) for d in range(v + 2, n + 1) if r.random() < 0.5} for v in range(n)]
        want = K.acyclic_path(full, n)[0][-1] // K.ONE
        assert K.acyclic_path(K.general_filter(full, n, "guarded").kept, n)[0][-1] // K.ONE == want
        worse += K.acyclic_path(K.general_filter(full, n).kept, n)[0][-1] // K.ONE > want
    assert worse


def test_prefix_codes_and_printed_ambiguity():
    for c in (C.NIBBLE, C.GAMMA, C.GAMMA_WIDE):
        for part in ("offset", "length"):
            words = sorted(p for k, p in C.codewords(c, 300) if k == part)
            assert not any(b.startswith(a) for a, b in zip(words, words[1:]))
    lengths = C.huffman_lengths({"a": 5, "b": 2, "c": 1, "d": 1})
    words = sorted(C.canonical_codewords(lengths).values())
    assert not any(b.startswith(a) for a, b in zip(words, words[1:])) and sum(2.0 ** -len(w) for w in words) == 1


def test_any_alphabet():
    for s in ("aé日本\x1b z😀", "\x1b\x00plain", "plain \x1b é", "", "\x1b", "\x1b\x1b日"):
        assert K.from_bytes(K.to_bytes(s)) == s
    assert K.to_bytes("é \x1b") == "é \x1b".encode("latin-1") and K.to_bytes("ß", "strict") == b"\xdf"
    with pytest.raises(UnicodeEncodeError):
        K.to_bytes("日", "strict")


def _texts(rng, count):
    for _ in range(count):
        parts = ["".join(rng.choice("abcdefgh"[: rng.randint(1, 8)]) for _ in range(rng.randint(1, 40))) for _ in range(4)]
        yield "".join(rng.choice(parts)[rng.randint(0, 5) :] * rng.randint(1, 3) + rng.choice(["", "x", "yz"]) for _ in range(rng.randint(0, 14))).encode()


def _reach_by_search(t, bounds):
    out = []
    for bound in bounds:
        r = []
        for v in range(len(t)):
            e = v + 1
            while e < len(t) and t.rfind(t[v : e + 1], max(0, v - bound), e) >= 0:
                e += 1
            r.append(e)
        out.append(r)
    return out


def test_reach_of_texts_in_a_row():
    rng = random.Random(21)
    texts = [*_texts(rng, 120), b"", b"a" * 70, b"ab" * 40 + b"x"]
    edges = np.concatenate([[0], np.cumsum([len(t) for t in texts])])
    for bounds in ((5, 15, 40), (64, 320, 2368), (1,)):
        got = K.reach_arrays(b"".join(texts), edges, bounds)
        for t, a, b in zip(texts, edges, edges[1:], strict=False):
            assert (got[:, a:b] - a).tolist() == _reach_by_search(t, bounds)


def _tiny(name, far_bits):
    return C.Code(name, (C.OffsetClass(1, 4, 8, "1", 6, 1), C.OffsetClass(5, 8, 11, "01", 8, 5), C.OffsetClass(9, 99, far_bits, "00", 12, 9)), C.GAMMA.length_bits, C.GAMMA.length_pattern, C.GAMMA.read_length, C.GAMMA.length_sql, proven=True)


def test_paths_of_texts_in_a_row():
    """Every rule, side by side and one by one, with codes that break the inequality often; against all edges."""
    rng = random.Random(22)
    texts = [*_texts(rng, 50), b"", b"a" * 300 + b"x"]
    edges = np.concatenate([[0], np.cumsum([len(t) for t in texts])])
    lost = 0
    for code in (C.NIBBLE, C.GAMMA, C.GAMMA_WIDE, C.fixed_pair(64, 9), _tiny("t15", 15), _tiny("t18", 18)):
        reach = K.reach_arrays(b"".join(texts), edges, code.bounds, code.max_len)
        want, back, _ = K.shortest_arrays(reach, edges, code, K.all_edges(reach))
        clashes = C.clashes(code)
        lean = K.lean_arrays(reach, edges, code, clashes)
        got, back2, read = K.shortest_arrays(reach, edges, code, lean)
        assert got.tolist() == want.tolist()
        plain = K.shortest_arrays(reach, edges, code, K.lean_arrays(reach, edges))[0]
        lost += int((plain > want).sum()) if clashes else 0
        assert clashes or plain.tolist() == want.tolist() == K.shortest_arrays(reach, edges, code, lean, True)[0].tolist()
        for i, t in enumerate(texts):
            a, b = int(edges[i]), int(edges[i + 1])
            alone = [[x - a for x in r[a:b].tolist()] for r in reach]
            assert K.shortest(t, code, alone, "guarded")[0][-1] == want[i] == K.shortest(t, code, alone, "scan")[0][-1]
            el = K.fill_distances(t, K.trace((back2[a : b + 1] - a).tolist(), b - a), code.window)
            assert (K.weigh(code, el), len(el)) == divmod(int(want[i]), K.ONE)
            assert K.weigh_steps(code, [np.array(r) for r in alone], [(v, d) for v, d, _ in el]) == K.weigh(code, el)
            if len(t) < 120:  # the array form of the guarded filter, from its definition over all edges
                bits = K.LengthTable(code).upto(len(t))
                full = [{d: K.label(code, alone, v, d, bits) for d in range(v + 1, alone[-1][v] + 1)} for v in range(len(t))]
                into = [[k for k in range(v) if v in full[k]] for v in range(len(t))]
                kept = {(v, d) for v in range(len(t)) for d, w in full[v].items() if v == 0 or any(d not in full[k] or full[k][d] > full[k][v] + w for k in into[v])}
                low = lean.low[a:b] - a
                mine = {(v, d) for v in range(len(t)) for d in range(int(low[v]) + 1, alone[-1][v] + 1)} | {(v - a, d - a) for v, d in lean.more.tolist() if a <= v < b}
                assert mine == kept
    assert lost  # without the label comparisons some texts lose their optimum


@pytest.mark.parametrize("unit", [b"a", b"the quick brown fox jumps over the lazy dog, 60 characters in all\n"])
def test_runs_and_repeated_lines_take_linear_time(unit):
    import time

    took = []
    for n in (50_000, 200_000, 800_000):
        t = (unit * (n // len(unit) + 1))[:n] + b"\x01"
        began = time.time()
        reach = K.reach_arrays(t, np.array([0, len(t)]), C.GAMMA_WIDE.bounds)
        lean = K.lean_arrays(reach, np.array([0, len(t)]), C.GAMMA_WIDE, C.clashes("gamma_wide"))
        _, _, read = K.shortest_arrays(reach, np.array([0, len(t)]), C.GAMMA_WIDE, lean)
        took.append(time.time() - began)
        assert read[0] < 400
    assert took[2] < 20 and took[2] < 16 * took[0] + 5


def test_finder_steps_against_plain_walks():
    rng = random.Random(23)
    for t in _texts(rng, 60):
        for finder, depth in (("hash", 1), ("char_ring", 4), ("truncated", 2), ("direct", 1), ("chain", 8)):
            found = K.found_matches(t, finder, 30, depth, table_bits=4)
            *_, (_, length, dist) = K.finder_steps(t, 30, depth, None, finder=finder, gram=2, table_bits=4)
            want = [max(f, key=lambda x: (x[1], -x[0]), default=(0, 1)) for f in found]
            assert list(zip(dist.tolist(), length.tolist(), strict=True)) == want


def _lookahead_all_ends(t, code, reach):
    n, wide, out, v = len(t), reach[-1], [], 0
    bits = K.LengthTable(code).upto(max((wide[v] - v for v in range(n)), default=1))
    while v < n:
        best = None
        for d in range(wide[v], v, -1):
            end = wide[d] if d < n else d
            cost = K.label(code, reach, v, d, bits) + (K.label(code, reach, d, end, bits) if d < n else 0)
            if best is None or cost * (best[1] - v) < best[0] * (end - v):
                best = (cost, end, d)
        out.append((v, best[2]))
        v = best[2]
    return out


def test_lookahead_scores_every_end():
    rng, short = random.Random(11), 0
    for _ in range(60):
        parts = ["".join(rng.choice("abcd") for _ in range(rng.randint(5, 60))) for _ in range(3)]
        t = "".join(rng.choice(parts)[rng.randint(0, 20) :] + rng.choice("xyz") for _ in range(12)).encode()
        for name in ("nibble", "gamma", "gamma_wide", "fixed_4096_17"):
            code = C.get_code(name)
            reach = K.reach_profile(t, code.bounds, max_len=code.max_len)
            got = K.lookahead(t, code, reach)
            assert got == _lookahead_all_ends(t, code, reach)
            short += sum(1 for v, d in got if v + 1 < d < reach[-1][v] - 8)
    assert short  # ends that lie far before the longest one are taken


def _cut_alone(words, t, method, k):
    if method in ("optimal", "fewest"):
        w = K.acyclic_path([dict.fromkeys(e, 1) if method == "fewest" else e for e in words.edges(t)], len(t))[0][-1]
        return divmod(w, K.ONE) if w < K.INF else None
    got = words.walk(t, "all" if method == "cheapest" else method, k, "cheapest" if method == "cheapest" else "longest")
    return got if got is None else (sum(b for *_, b in got), len(got))


def test_dictionary_cuts_of_texts_in_a_row():
    r = random.Random(3)
    for case in range(80):
        letters = r.choice(["ab", "abc", "ab\0é", "aб😀b"])
        found = {"".join(r.choices(letters, k=r.randint(1, 5))) for _ in range(9)} | (set(letters) if case % 2 else set())
        rows = [(w, r.choice([i, r.randint(1, 5)]), r.randint(1, 9)) for i, w in enumerate(sorted(found))]
        texts = ["".join(r.choices(letters, k=r.choice([0, 1, 3, 10, 200]))) for _ in range(r.choice([1, 50]))] + [letters[0] * 99]
        arrays = K.PhraseArrays(rows)
        if case % 3 == 0:
            arrays.table = None  # as for a dictionary too large for a table
        row = arrays.row(texts)
        for method, k in (("first", 1), ("best_of", 2), ("best_of", 8), ("all", 1), ("cheapest", 1), ("optimal", 1), ("fewest", 1)):
            bits, n, ok = row.path(method == "fewest") if method in ("optimal", "fewest") else row.walk(method, k)
            got = [(b, m) if fine else None for b, m, fine in zip(bits.tolist(), n.tolist(), ok.tolist(), strict=True)]
            assert got == [_cut_alone(K.Phrases(rows), t, method, k) for t in texts]


def test_dictionary_cuts_in_one_pass(monkeypatch):
    """Both cheapest cuts together and walks that choose alike once, with segments of all lengths, without end or without a cut."""
    r = random.Random(8)
    rows = [(w, i, r.randint(1, 9)) for i, w in enumerate(["ab", "ba", "aba", "bbbb", "cd", "ce", "ced", "a", "b", "c", "d", "e", " "])]
    texts = [" ".join("".join(r.choices(some, k=r.choice([1, 2, 5, 30]))) for _ in range(20)) for some in ("ab", "cde", "abe") for _ in range(9)]
    texts += ["", "x", "ab" * 700, "ab" * 40 + "x", "b" * 999 + " " + "a" * 90, "e" * 70]
    for LANES in (1, 32, 1 << 20):  # all side by side, some one by one, all one by one
        monkeypatch.setattr(K, "LANES", LANES)
        for words in (rows, rows[:-3], rows[:2], [("q", 1, 1)], []):
            plain, row, followed = K.Phrases(words), K.PhraseArrays(words).row(texts), []
            monkeypatch.setattr(row, "_follow", lambda *a, real=row._follow, made=followed: made.append(1) or real(*a))
            for method, got in zip(("optimal", "fewest"), row.paths((False, True)), strict=True):
                assert [(b, m) if fine else None for b, m, fine in zip(*map(np.ndarray.tolist, got), strict=True)] == [_cut_alone(plain, t, method, 1) for t in texts]
            first = row.walk("all")
            assert all(a is b for a, b in zip(first, row.walk("best_of", 8), strict=True)) and len(followed) == 1
            assert [(b, m) if fine else None for b, m, fine in zip(*map(np.ndarray.tolist, first), strict=True)] == [_cut_alone(plain, t, "all", 1) for t in texts]


@pytest.mark.parametrize("texts", [[""], ["", ""], ["", "a"]])
def test_empty_dictionary(texts):
    row = K.PhraseArrays([]).row(texts)
    for got in (row.walk("first"), row.walk("best_of", 2), row.walk("all"), row.walk("cheapest"), *row.paths((False, True))):
        assert [(b, m) if fine else None for b, m, fine in zip(*map(np.ndarray.tolist, got), strict=True)] == [None if t else (0, 0) for t in texts]


@pytest.mark.parametrize(("max_len", "least"), [(1, 1), (2, 2), (4, 1), (6, 1), (6, 5)])
def test_substrings_counted_in_groups(max_len, least):
    r = random.Random(5)
    texts = ["".join(r.choices("ab\0é" if i < 30 else "aбb😀", k=r.choice([0, 1, 2, 3, 40]))) for i in range(60)] + [None]
    held, got, handed = K.GramCounts(max_len, least), Counter(), 0
    held.HELD = 20
    for i in range(0, len(texts), 7):
        if held.add(texts[i : i + 7]) or i + 7 >= len(texts):
            words, counts = held.take()
            handed += 1
            for w, c in zip(words, counts.tolist(), strict=True):
                got[w] += c
    assert got == K.gram_counts(texts, max_len, least)
    assert handed > 1 or max_len == 1


@pytest.mark.parametrize("name", ["nibble", "gamma", "gamma_wide", "fixed_4096_17", "fixed_70000_17"])
def test_stored_texts_in_a_row(name):
    """Written and read together as one by one: empty texts, runs, long elements (more bits than a word), noise, wide heads."""
    code, r = C.get_code(name), random.Random(6)
    texts = ["".join(r.choices("abcdé"[: r.randint(1, 5)], k=r.choice([0, 1, 2, 50, 400]))) for _ in range(25)]
    texts += ["ab" * 3000 + "x", "q" * 5000, "".join(map(chr, r.choices(range(256), k=900))) * 2, ""]
    group = E.Group(texts, code)
    for method in ("fly", "chain", "optimal", "greedy"):
        stored = group.stored(method)
        for t, data, (payload, n, count) in zip(texts, group.data, stored, strict=True):
            alone = E.Parsed(t, code).elements(method)
            assert (payload, n, count) == (*K.write_bits(data, alone, code), len(alone))
            assert K.read_elements(payload, n, code)[0] == data
        for most in (100, 200_000):
            got, counts = [], []
            for first, some, c in K.read_texts([x for x, *_ in stored], [n for _, n, _ in stored], code, most):
                assert first == len(got) and (len(some) == 1 or sum(map(len, some)) <= most)
                got, counts = got + some, counts + c
            assert got == group.data and counts == [c for *_, c in stored]
