"""SQL for DuckDB that repeats the queries of `catalog` independently: string search for edges, recursion for paths and walks."""

from __future__ import annotations

from .functions.codes import Code, duck, get_code

UNIT = 1 << 20  # weights are bits * UNIT + elements

BLK = "blk AS (SELECT item_id AS block_id, text, length(text)::BIGINT AS n FROM benchmark)"


def edges_cte(window: int, overlap: bool = True, max_len: int | None = None) -> str:
    """blk, chars, e0(block_id, src, dst, dist, len, n): pairs of equal characters, joined into runs of one distance; the nearest
    source of each length is the least distance whose run is long enough."""
    top = "least(" + ", ".join(["top", *([] if overlap else ["dist"]), *([] if max_len is None else [str(max_len)])]) + ")"
    return f"""{BLK},
chars AS (SELECT block_id, text, n, v, substr(text, v::INT, 1) AS ch FROM (SELECT *, unnest(range(1, n + 1)) AS v FROM blk)),
same AS (SELECT a.block_id, a.n, a.v, a.v - b.v AS dist FROM chars a JOIN chars b ON a.block_id = b.block_id AND a.ch = b.ch AND b.v < a.v AND b.v >= a.v - {window}),
isl AS (SELECT *, v - row_number() OVER (PARTITION BY block_id, dist ORDER BY v) AS g FROM same),
run AS (SELECT block_id, n, v, dist, max(v) OVER (PARTITION BY block_id, dist, g) - v + 1 AS top FROM isl),
e0 AS MATERIALIZED (SELECT block_id, v AS src, v + 1 AS dst, NULL::BIGINT AS dist, 1::BIGINT AS len, n FROM chars UNION ALL
       SELECT block_id, v, v + l, min(dist), l, n FROM (SELECT block_id, n, v, unnest(range(2, {top} + 1)) AS l, dist FROM run WHERE top >= 2) GROUP BY block_id, n, v, l)"""


def code_edges(code: str | Code) -> str:
    c = get_code(code)
    return edges_cte(c.window, True, c.max_len) + f",\ne AS (SELECT *, ({duck(c.edge_sql())})::BIGINT AS bits FROM e0)"


PATH = f""",
inc AS MATERIALIZED (SELECT block_id, dst, list({{'s': src, 'w': bits * {UNIT} + 1}}) AS l FROM e GROUP BY block_id, dst),
p AS (SELECT block_id, 1::BIGINT AS v, [0::BIGINT] AS best, n FROM blk WHERE n IS NOT NULL UNION ALL
      SELECT p.block_id, p.v + 1, list_append(p.best, list_min(list_transform(i.l, lambda x: p.best[x.s] + x.w))), p.n
      FROM p JOIN inc i ON i.block_id = p.block_id AND i.dst = p.v + 1 WHERE p.v <= p.n)
SELECT block_id, n AS n_chars, best[n + 1] // {UNIT} AS n_bits, best[n + 1] % {UNIT} AS n_elements FROM p WHERE v = n + 1"""


def optimal(code: str | Code) -> str:
    return f"WITH RECURSIVE {code_edges(code)}{PATH}"


def fewest() -> str:
    return f"WITH RECURSIVE {edges_cte(2368)}, e AS MATERIALIZED (SELECT *, 1::BIGINT AS bits FROM e0){PATH}"


WALK = """,
w AS (SELECT block_id, 1::BIGINT AS v, 0::BIGINT AS bits, 0::BIGINT AS k, n FROM blk WHERE n IS NOT NULL UNION ALL
      SELECT w.block_id, c.dst, w.bits + c.bits, w.k + 1, w.n FROM w JOIN choice c ON c.block_id = w.block_id AND c.src = w.v WHERE w.v <= w.n)
SELECT block_id, n AS n_chars, bits AS n_bits, k AS n_elements FROM w WHERE v = n + 1"""


def _greedy_choice(code: str | Code) -> str:
    return f"{code_edges(code)}, choice AS MATERIALIZED (SELECT block_id, src, max(dst) AS dst, arg_max(bits, dst) AS bits, arg_max(coalesce(dist, 0), dst) AS dist FROM e GROUP BY block_id, src)"


def greedy_elements(code: str | Code) -> str:
    """The elements of the exact greedy walk; dist is null for literals."""
    return f"""WITH RECURSIVE {_greedy_choice(code)},
w AS (SELECT block_id, 1::BIGINT AS v, 0::BIGINT AS seq, n FROM blk WHERE n IS NOT NULL UNION ALL
      SELECT w.block_id, c.dst, w.seq + 1, w.n FROM w JOIN choice c ON c.block_id = w.block_id AND c.src = w.v WHERE w.v <= w.n)
SELECT block_id, seq + 1 AS seq, src, dst, nullif(dist, 0) AS dist, dst - src AS len, bits, sum(bits) OVER (PARTITION BY block_id ORDER BY seq)::BIGINT - bits AS bit_offset, n
FROM w JOIN choice c USING (block_id) WHERE c.src = w.v"""


def lookahead(code: str | Code) -> str:
    """The element that, with the longest one after it, costs least a character; of equal ones the longest."""
    return f"""WITH RECURSIVE {code_edges(code)}, far AS MATERIALIZED (SELECT block_id, src, max(dst) AS dst, arg_max(bits, dst) AS bits FROM e GROUP BY block_id, src),
two AS (SELECT e.block_id, e.src, e.dst, e.bits, (e.bits + coalesce(f.bits, 0))::DOUBLE / (coalesce(f.dst, e.dst) - e.src) AS share FROM e LEFT JOIN far f ON f.block_id = e.block_id AND f.src = e.dst),
choice AS MATERIALIZED (SELECT block_id, src, dst, bits FROM two QUALIFY row_number() OVER (PARTITION BY block_id, src ORDER BY share, dst DESC) = 1){WALK}"""


def greedy(code: str | Code) -> str:
    return f"WITH RECURSIVE {code_edges(code)}, choice AS MATERIALIZED (SELECT block_id, src, max(dst) AS dst, arg_max(bits, dst) AS bits FROM e GROUP BY block_id, src){WALK}"


def key_sql(finder: str, gram: int = 2, table_bits: int = 12, tags: bool = False) -> str:
    if finder == "char_ring":
        return "c1"
    if finder == "direct":
        return " + ".join(f"c{i + 1} * {256**i}" for i in range(gram))
    if finder == "truncated":
        key = "((c1 >> 1) * 128 + (c2 >> 1))"
        return f"({key} * 4 + c1 % 2 * 2 + c2 % 2)" if tags else key
    return "(" + " + ".join(f"c{i + 1} * {m}" for i, m in enumerate((31, 131, 1009)[:gram])) + f") % {1 << table_bits}"


def finder_cte(source: str, window: int, depth: int = 1, finder: str = "hash", gram: int = 2, table_bits: int = 12, tags: bool = False) -> str:
    """cand(block_id, v, nth, cand) from `source`, a CTE text that defines blk."""
    need = 1 if finder == "char_ring" else 2 if finder == "truncated" else gram
    lags = ", ".join(f"lag(v, {k}) OVER b AS s{k}" for k in range(1, depth + 1))
    parts = " UNION ALL ".join(f"SELECT block_id, v, {k}::BIGINT AS nth, s{k} AS cand FROM back WHERE v - s{k} <= {window}" for k in range(1, depth + 1))
    return f"""{source},
ch AS (SELECT block_id, v, unicode(c)::BIGINT AS c1 FROM (SELECT block_id, unnest(range(1, n + 1)) AS v, unnest(string_split(text, '')) AS c FROM blk WHERE n > 0)),
nx AS (SELECT *, lead(c1, 1) OVER o AS c2, lead(c1, 2) OVER o AS c3 FROM ch WINDOW o AS (PARTITION BY block_id ORDER BY v)),
ky AS (SELECT block_id, v, {key_sql(finder, gram, table_bits, tags)} AS key FROM nx WHERE c{need} IS NOT NULL),
back AS (SELECT block_id, v, {lags} FROM ky WINDOW b AS (PARTITION BY block_id, key ORDER BY v)),
cand AS ({parts})"""


DOCS = "blk AS (SELECT doc_id AS block_id, text, length(text)::BIGINT AS n FROM documents)"


def finder_stats(**options) -> str:
    return f"WITH {finder_cte(DOCS, 2368, **options)} SELECT block_id, count(*) AS n_candidates, count(DISTINCT v) AS n_vertices, sum(v - cand)::BIGINT AS sum_dist FROM cand GROUP BY block_id"


def hash_stats(table_bits: int, gram: int = 2) -> str:
    base = finder_cte(DOCS, 2368, table_bits=table_bits, gram=gram)
    own = key_sql("direct", gram)
    return f"""WITH {base},
k2 AS (SELECT block_id, v, {key_sql("hash", gram, table_bits)} AS key, {own} AS own FROM nx WHERE c{gram} IS NOT NULL),
m AS (SELECT *, lag(own) OVER (PARTITION BY block_id, key ORDER BY v) AS met FROM k2),
per AS (SELECT block_id, key, count(*) AS n, sum((met <> own)::BIGINT) AS bad FROM m GROUP BY block_id, key)
SELECT block_id, count(*) AS n_buckets, max(n) AS largest, coalesce(sum(bad), 0)::BIGINT AS collisions FROM per GROUP BY block_id"""


def _fly_edges(code: str | Code, **options) -> str:
    c = get_code(code)
    window = min(c.window, 1 << 14) if options.get("tags") else c.window
    if options.get("finder") == "chain":
        options = options | {"finder": "hash"}
    most = "n - v + 1" if c.max_len is None else f"least(n - v + 1, {c.max_len})"
    return f"""{finder_cte(BLK, window, **options)},
m AS (SELECT cand.block_id, v, v - cand AS dist, coalesce(list_max(list_filter(range(1, {most} + 1), lambda l: substr(text, v::INT, l::INT) = substr(text, cand::INT, l::INT))), 0) AS len
      FROM cand JOIN blk USING (block_id)),
e0 AS MATERIALIZED (SELECT block_id, v AS src, v + 1 AS dst, NULL::BIGINT AS dist, 1::BIGINT AS len FROM ch UNION ALL
       SELECT block_id, v, v + len, dist, len FROM m WHERE len >= 2),
e1 AS MATERIALIZED (SELECT *, ({duck(c.edge_sql())})::BIGINT AS bits FROM e0)"""


def fly(code: str | Code, **options) -> str:
    return f"""WITH RECURSIVE {_fly_edges(code, **options)},
choice AS MATERIALIZED (SELECT block_id, src, max(dst) AS dst, arg_max(bits, len * 100000 - coalesce(dist, 0)) AS bits FROM e1 GROUP BY block_id, src){WALK}"""


def occurrences(code: str | Code, depth: int = 4) -> str:
    """The cheapest path when the matches of a finder, at all their lengths, are the only pairs."""
    c = get_code(code)
    return f"""WITH RECURSIVE {_fly_edges(code, finder="hash", depth=depth)},
s AS (SELECT block_id, src, len, dist FROM e1 WHERE len = 1 UNION ALL SELECT block_id, src, unnest(range(2, len + 1)), dist FROM e1 WHERE len > 1),
e AS MATERIALIZED (SELECT block_id, src, src + len AS dst, min({duck(c.edge_sql())})::BIGINT AS bits FROM s GROUP BY block_id, src, len){PATH}"""


def missed(code: str | Code, method: str, **options) -> str:
    return f"""WITH {_fly_edges(code, **options)}, f AS (SELECT block_id, src, max(len) AS len FROM e1 GROUP BY block_id, src),
r AS (SELECT block_id, src, max(len) AS best FROM ({labels(code)}) GROUP BY block_id, src)
SELECT block_id, '{method}' AS method, sum((best > len)::BIGINT)::BIGINT AS n_missed, sum(best - len)::BIGINT AS missed_chars FROM f JOIN r USING (block_id, src) GROUP BY block_id"""


def sizes(code: str | Code, methods: dict[str, str]) -> str:
    """block_id, lang, source, n_chars, bits_<method> over benchmark. lang and source are made from the id, to have groups."""
    parts = " ".join(f"JOIN (SELECT block_id, n_bits AS bits_{m}, n_elements AS elements_{m} FROM ({q})) USING (block_id)" for m, q in methods.items())
    return f"SELECT * FROM (SELECT item_id AS block_id, 'l' || (item_id % 3) AS lang, 's' || (item_id % 2) AS source, length(text)::BIGINT AS n_chars FROM benchmark) {parts}"


def core(code: str | Code) -> str:
    return sizes(code, {"fly": fly(code), "greedy": greedy(code), "optimal": optimal(code)})


def saving(a: str, b: str) -> str:
    return f"round(100.0::DOUBLE * ({a} - {b}) / {a}, 4)"


def summary(source: str, methods: tuple[str, ...], grouping: str = "", columns: str = "", pairs: tuple[tuple[str, str], ...] = (("fly", "optimal"), ("greedy", "optimal"))) -> str:
    sums = ", ".join(f"sum(bits_{m})::BIGINT AS bits_{m}" for m in methods)
    more = "".join(f", {saving(f'sum(bits_{a})', f'sum(bits_{b})')} AS saving_{b}_over_{a}_pct" for a, b in pairs if {a, b} <= set(methods))
    return f"SELECT {columns}{', ' if columns else ''}count(*) AS n_blocks, sum(n_chars)::BIGINT AS n_chars, {sums}{more}, round(sum(bits_{methods[-1]})::DOUBLE / sum(n_chars), 4) AS bits_per_char FROM ({source}) {grouping}"


def total(query: str, columns: str) -> str:
    return f"SELECT {columns}, sum(n_bits)::BIGINT AS n_bits, sum(n_elements)::BIGINT AS n_elements FROM ({query})"


def guarded(code: str | Code, aggregate: bool = False) -> str:
    """The array form of the guarded filter, from its definition over all edges."""
    q = f"""WITH {code_edges(code)}, e1 AS MATERIALIZED (SELECT block_id, src, dst, bits FROM e),
kept AS (SELECT x.block_id, x.src, x.dst, x.bits FROM e1 x WHERE x.src = 1 UNION
         SELECT x.block_id, x.src, x.dst, x.bits FROM e1 p JOIN e1 x ON x.block_id = p.block_id AND x.src = p.dst LEFT JOIN e1 k ON k.block_id = p.block_id AND k.src = p.src AND k.dst = x.dst
         WHERE k.bits IS NULL OR k.bits > p.bits + x.bits)"""
    if not aggregate:
        return f"{q} SELECT * FROM kept"
    return f"""{q}, dead AS (SELECT DISTINCT block_id, src AS v FROM e1 EXCEPT SELECT DISTINCT block_id, src FROM kept)
SELECT (SELECT count(*) FROM e1) AS n_edges, (SELECT count(*) FROM kept) AS n_edges_ever,
       (SELECT count(*) FROM kept k WHERE NOT EXISTS (SELECT 1 FROM dead d WHERE d.block_id = k.block_id AND d.v = k.dst)) AS n_edges_kept, (SELECT count(*) FROM dead)::BIGINT AS n_dropped"""


def sequential(code: str | Code, rule: str = "triangle") -> str:
    """f(block_id, v, chosen, preds, tests, scans): the filter vertex by vertex, by recursion; live holds the edges that end later."""
    dear = " AND y.w <= p.w + x.w" if rule == "guarded" else ""
    return f"""{code_edges(code)},
cand AS MATERIALIZED (SELECT block_id, src, list({{'d': dst, 'w': bits}} ORDER BY dst) AS c FROM e GROUP BY block_id, src),
f0 AS (SELECT block_id, 0::BIGINT AS v, n, CAST([] AS STRUCT(s BIGINT, d BIGINT, w BIGINT)[]) AS live, CAST([] AS STRUCT(s BIGINT, d BIGINT, w BIGINT)[]) AS preds,
       CAST([] AS STRUCT(d BIGINT, w BIGINT, k BIGINT)[]) AS tested FROM blk WHERE n > 0 UNION ALL
  SELECT block_id, v, n, list_concat(list_filter(live, lambda y: y.d > v), list_transform(list_filter(tested, lambda x: x.k > 0), lambda x: {{'s': v, 'd': x.d, 'w': x.w}})), preds, tested FROM (
    SELECT block_id, v, n, live, preds, list_transform(c, lambda x: {{'d': x.d, 'w': x.w, 'k': CASE WHEN v = 1 THEN 1 ELSE coalesce(list_position(list_transform(preds, lambda p: len(list_filter(live, lambda y: y.s = p.s AND y.d = x.d{dear})) = 0), true), 0) END::BIGINT}}) AS tested FROM (
      SELECT f0.block_id, f0.v + 1 AS v, n, live, list_reverse_sort(list_filter(live, lambda y: y.d = f0.v + 1)) AS preds, cand.c
      FROM f0 JOIN cand ON cand.block_id = f0.block_id AND cand.src = f0.v + 1 WHERE f0.v < n))),
f AS MATERIALIZED (SELECT block_id, v, n, preds, list_filter(tested, lambda x: x.k > 0) AS chosen, len(tested) AS tests,
      CASE WHEN v = 1 THEN 0 ELSE list_sum(list_transform(tested, lambda x: CASE WHEN x.k > 0 THEN x.k ELSE len(preds) END)) END AS scans FROM f0 WHERE v > 0),
ever AS (SELECT block_id, v AS src, x.d AS dst, x.w AS bits FROM (SELECT block_id, v, unnest(chosen) AS x FROM f)),
dead AS (SELECT block_id, v FROM f WHERE len(chosen) = 0),
final AS (SELECT * FROM ever WHERE NOT EXISTS (SELECT 1 FROM dead d WHERE d.block_id = ever.block_id AND d.v = ever.dst))"""


def pred_sets() -> str:
    return f"WITH RECURSIVE {sequential('gamma')} SELECT block_id, dst, count(*) AS n, min(src) AS first, max(src) AS last FROM final GROUP BY block_id, dst"


def succ_sets() -> str:
    return f"WITH RECURSIVE {sequential('gamma')} SELECT block_id, src, count(*) AS n, min(dst) AS first, max(dst) AS last FROM ever GROUP BY block_id, src"


def ever_edges(code: str | Code, rule: str) -> str:
    return f"""WITH RECURSIVE {sequential(code, rule)} SELECT e.block_id, e.src, e.dst, e.bits, NOT EXISTS (SELECT 1 FROM dead d WHERE d.block_id = e.block_id AND d.v = e.dst) AS kept FROM ever e"""


def block_scans() -> str:
    return f"""WITH RECURSIVE {sequential('gamma')}
SELECT block_id, sum(CASE WHEN v = 1 THEN 0 WHEN len(preds) = 0 THEN v - 1 ELSE v - preds[len(preds)].s + (preds[len(preds)].s > 1)::BIGINT END)::BIGINT AS looked, (max(n) * (max(n) - 1) // 2)::BIGINT AS all_earlier, 0::BIGINT AS wrong FROM f GROUP BY block_id"""


def operation_counts(code: str | Code, rule: str) -> str:
    return f"""WITH RECURSIVE {sequential(code, rule)},
a AS (SELECT block_id, max(n) + 1 AS n_vertices, max(n) + 1 - sum((len(chosen) = 0)::BIGINT) AS kept_v, sum(tests)::BIGINT AS n_edges, sum(tests)::BIGINT AS candidate_tests, sum(scans)::BIGINT AS predecessor_scans, sum(len(chosen))::BIGINT AS n_edges_ever FROM f GROUP BY block_id),
k AS (SELECT block_id, count(*) AS n_edges_kept FROM final GROUP BY block_id)
SELECT block_id, n_vertices::BIGINT AS n_vertices, kept_v::BIGINT AS n_vertices_kept, n_edges, n_edges_kept, n_edges_ever, candidate_tests, predecessor_scans FROM a JOIN k USING (block_id)"""


def split(chunk: int, halo: int, code: str = "gamma") -> str:
    """Pieces with a halo: inside the halo a free step leads on, elements start behind it."""
    pieces = f"""blk AS (SELECT item_id * 1000 + part AS block_id, item_id, substr(text, (part * {chunk} - least({halo}, part * {chunk}) + 1)::INT, ({chunk} + least({halo}, part * {chunk}))::INT) AS text, least({halo}, part * {chunk}) AS skip, 0 AS n
       FROM (SELECT item_id, text, unnest(range(0, greatest(ceil(length(text) / {chunk}.0)::BIGINT, 1))) AS part FROM benchmark WHERE text IS NOT NULL))"""
    edges = code_edges(code).replace(BLK, pieces.replace("0 AS n", "0 AS unused") + ", blk0 AS (SELECT *, length(text)::BIGINT AS n FROM blk)").replace("FROM blk))", "FROM blk0))").replace("\ne AS (SELECT *, ", "\ne2 AS (SELECT e0.*, skip, ").replace(" AS bits FROM e0)", " AS b FROM e0 JOIN blk0 USING (block_id)),\ne AS (SELECT block_id, src, dst, n, CASE WHEN src <= skip THEN 0 ELSE b END::BIGINT AS bits FROM e2 WHERE src > skip OR len = 1)")
    path = PATH.replace("FROM blk WHERE", "FROM blk0 WHERE")
    return f"SELECT block_id // 1000 AS block_id, sum(n_bits)::BIGINT AS n_bits, count(*) AS n_parts FROM (WITH RECURSIVE {edges.replace('e0.*, skip, ', 'e0.block_id, e0.src, e0.dst, e0.dist, e0.len, e0.n, skip, ')}{path}) GROUP BY block_id // 1000"


def huffman_total(counts: str, key: str = "") -> str:
    """Bits of all symbols under an optimal prefix code: the sum of the merged counts. counts: a query with a column n."""
    return f"""WITH RECURSIVE h AS (SELECT list_sort(list(n::BIGINT)) AS l, CASE WHEN count(*) = 1 THEN sum(n) ELSE 0 END::BIGINT AS total FROM ({counts}) UNION ALL
  SELECT list_sort(list_append(l[3:], l[1] + l[2])), total + l[1] + l[2] FROM h WHERE len(l) > 1) SELECT total AS n_bits FROM h WHERE len(l) = 1"""


def edge_table(window: int, overlap: bool = True, max_len: int | None = None) -> str:
    return f"WITH {edges_cte(window, overlap, max_len)} SELECT block_id, src, dst, dist, len FROM e0"


def labels(code: str | Code) -> str:
    return f"WITH {code_edges(code)} SELECT block_id, src, dst, dist, len, bits FROM e"


def _reach(code: str | Code) -> str:
    return code_edges(code) + ", r AS (SELECT block_id, src AS v, max(dst) AS reach, any_value(n) AS n FROM e GROUP BY block_id, src)"


def _lean(code: str | Code) -> str:
    return _reach(code) + """,
f AS (SELECT a.block_id, a.v, any_value(a.reach) AS reach, any_value(a.n) AS n, min(b.v) AS first FROM r a JOIN r b ON b.block_id = a.block_id AND b.reach >= a.v GROUP BY a.block_id, a.v),
l AS (SELECT f.block_id, f.v, f.reach, f.n, CASE WHEN f.v = 1 THEN 1 ELSE greatest(f.v, g.reach) END + 1 AS lo, f.v = 1 OR f.reach > g.reach AS alive FROM f JOIN r g ON g.block_id = f.block_id AND g.v = f.first)"""


def reach(code: str | Code) -> str:
    c = get_code(code)
    far = ", ".join(f"max(CASE WHEN dist IS NULL OR dist <= {x.last} THEN dst END) AS reach_{k + 1}" for k, x in enumerate(c.classes))
    return f"WITH {code_edges(code)} SELECT block_id, src AS v, {far} FROM e GROUP BY block_id, src"


def lean(code: str | Code, last: bool) -> str:
    more = " UNION ALL SELECT block_id, n + 1, n + 1, n + 2, n + 1, true FROM blk WHERE n IS NOT NULL" if last else ""
    return f"WITH {_lean(code)} SELECT block_id, v, reach, lo, reach AS hi, alive FROM l{more}"


def graph_stats(code: str | Code) -> str:
    return f"""WITH {_lean(code)},
kept AS (SELECT l.block_id, count(*) AS n_edges_ever, sum((a.alive IS NULL OR a.alive)::BIGINT)::BIGINT AS n_edges_kept
         FROM (SELECT block_id, v, unnest(range(lo, reach + 1)) AS d FROM l WHERE lo <= reach) l LEFT JOIN l a ON a.block_id = l.block_id AND a.v = l.d GROUP BY l.block_id),
full_ AS (SELECT block_id, count(*) AS n_edges FROM e GROUP BY block_id),
vs AS (SELECT block_id, count(*) + 1 AS n_vertices, sum(alive::BIGINT)::BIGINT + 1 AS n_vertices_kept FROM l GROUP BY block_id)
SELECT block_id, n_vertices, n_vertices_kept, n_edges, n_edges_kept, n_edges_ever FROM vs JOIN full_ USING (block_id) JOIN kept USING (block_id)"""


def cuts(code: str | Code) -> str:
    return f"WITH {_reach(code)} SELECT block_id, v + 1 AS v FROM r WHERE reach = v + 1 AND v < n"


def violations(code: str | Code) -> str:
    """Each edge with its inner vertices, and the two labels looked up by their whole keys."""
    return f"""WITH {code_edges(code)}, e1 AS MATERIALIZED (SELECT block_id, src, dst, bits FROM e),
m AS (SELECT block_id, src AS i, unnest(range(src + 1, dst)) AS k, dst AS j, bits AS b FROM e1 WHERE dst > src + 1)
SELECT m.block_id, i, k, j, b - x.bits - y.bits AS excess FROM m JOIN e1 x ON x.block_id = m.block_id AND x.src = i AND x.dst = k JOIN e1 y ON y.block_id = m.block_id AND y.src = k AND y.dst = j WHERE b > x.bits + y.bits"""


def violation_counts(code: str | Code) -> str:
    return f"""SELECT block_id, coalesce(v, 0)::BIGINT AS n_violations, n_edges FROM (SELECT block_id, count(*) AS n_edges FROM ({labels(code)}) GROUP BY block_id)
LEFT JOIN (SELECT block_id, count(*) AS v FROM ({violations(code)}) GROUP BY block_id) USING (block_id)"""


def triangle_grid(code: str | Code, top: int = 399) -> str:
    c = get_code(code)
    near, far, n = c.classes[0].bits, c.classes[-1].bits, duck(c.length_sql)
    bits = lambda x: n.replace("{l}", x)
    return f"""WITH g AS (SELECT unnest(range(2, {top + 1})) AS a), s AS (
SELECT 1 AS "case", 18 - {far} - {bits("2")} AS slack UNION ALL
SELECT 2, 9 + {near} + {bits("a")} - {far} - {bits("(a + 1)")} FROM g UNION ALL
SELECT 3, 2 * {near} + {bits("a")} + {bits("b")} - {far} - {bits("(a + b)")} FROM g, (SELECT a AS b FROM g) h WHERE a <= b)
SELECT "case", min(slack)::BIGINT AS min_slack, sum((slack < 0)::BIGINT)::BIGINT AS violations FROM s GROUP BY "case" """


def code_lengths() -> str:
    """Bits of the lengths of documents and of their lines."""
    lens = "SELECT length(text) AS l FROM documents UNION SELECT length(x) FROM (SELECT unnest(string_split(text, chr(10))) AS x FROM documents)"
    parts = [f"SELECT '{c}' AS code, l AS len, ({duck(get_code(c).length_sql).replace('{l}', 'l')})::BIGINT AS bits FROM lens WHERE l >= 2" for c in ("nibble", "gamma")]
    return f"WITH lens AS ({lens}) " + " UNION ALL ".join(parts)


def values(columns: str, rows: list[tuple]) -> str:
    """Fixed answers of the worked examples, as rows."""
    lit = lambda x: f"'{x}'" if isinstance(x, str) else str(x)
    return f"SELECT * FROM (VALUES {', '.join('(' + ', '.join(map(lit, r)) + ')' for r in rows)}) t({columns})"


def empty(columns: str) -> str:
    return "SELECT " + ", ".join(f"0 AS {c}" for c in columns.split(", ")) + " WHERE false"


def over(query: str, source: str) -> str:
    """The same query over another text source: a query with block_id and text."""
    return query.replace(BLK, f"blk AS (SELECT block_id, text, length(text)::BIGINT AS n FROM ({source}))")


def core_over(code: str | Code, source: str, extra: str = "") -> str:
    parts = " ".join(f"JOIN (SELECT block_id, n_bits AS bits_{m} FROM ({over(q, source)})) USING (block_id)" for m, q in (("fly", fly(code)), ("greedy", greedy(code)), ("optimal", optimal(code))))
    return f"SELECT * FROM (SELECT block_id, length(text)::BIGINT AS n_chars{extra} FROM ({source})) {parts}"


def toy_dictionary_edges(words: tuple[str, ...], source: str) -> str:
    """Edges of the toy dictionary with every single character of the texts, uniform code."""
    listed = ", ".join(f"('{w}')" for w in words)
    return f"""blk AS (SELECT block_id, text, length(text)::BIGINT AS n FROM ({source})),
dict AS (SELECT DISTINCT phrase FROM (SELECT phrase FROM (VALUES {listed}) t(phrase) UNION ALL SELECT unnest(string_split(text, '')) FROM blk)),
size AS (SELECT greatest(length(ltrim(bin(count(*) - 1), '0')), 1)::BIGINT AS bits FROM dict),
e AS MATERIALIZED (SELECT block_id, v AS src, v + length(phrase) AS dst, bits, n FROM (SELECT *, unnest(range(1, n + 1)) AS v FROM blk) b JOIN dict ON substr(b.text, v::INT, length(phrase)::INT) = phrase, size)"""


GRAMS = BLK + """,
g AS (SELECT substr(text, i::INT, k::INT) AS phrase FROM (SELECT text, n, k, unnest(range(1, n - k + 2)) AS i FROM (SELECT *, unnest(range(1, 5)) AS k FROM blk) WHERE n >= k)),
cnt AS (SELECT phrase, count(*) AS n FROM g GROUP BY phrase),
top AS (SELECT phrase, n, 0 AS late FROM cnt WHERE length(phrase) >= 2 AND n >= 2 ORDER BY n DESC, phrase LIMIT 256),
dict AS (SELECT phrase, row_number() OVER (ORDER BY late, n DESC, phrase) AS rank, n FROM (SELECT * FROM top UNION ALL SELECT phrase, n, 1 FROM cnt WHERE length(phrase) = 1)),
size AS (SELECT length(ltrim(bin(count(*) - 1), '0'))::BIGINT AS bits FROM dict),
e AS MATERIALIZED (SELECT block_id, v AS src, v + length(phrase) AS dst, rank, bits, n FROM
      (SELECT block_id, text, b.n, v, k FROM (SELECT *, unnest(range(1, n + 1)) AS v FROM blk) b, (SELECT unnest(range(1, 5)) AS k) WHERE v + k <= b.n + 1) p JOIN (SELECT phrase, rank FROM dict) d ON d.phrase = substr(p.text, v::INT, k::INT), size)"""


def dictionary() -> str:
    return f"WITH {GRAMS} SELECT phrase, rank, n FROM dict"


def dict_edges() -> str:
    return f"WITH {GRAMS} SELECT block_id, src, dst, bits FROM e"


def dict_optimal() -> str:
    return f"WITH RECURSIVE {GRAMS}{PATH}"


def dict_walk(how: str, k: int = 1) -> str:
    """how: first in rank order, best_of the first k by length, or all."""
    some = {"first": "WHERE nth = 1", "best_of": f"WHERE nth <= {k}", "all": ""}[how]
    return f"""WITH RECURSIVE {GRAMS},
ranked AS (SELECT *, row_number() OVER (PARTITION BY block_id, src ORDER BY rank) AS nth FROM e),
choice AS MATERIALIZED (SELECT block_id, src, max(dst) AS dst, any_value(bits) AS bits FROM ranked {some} GROUP BY block_id, src){WALK}"""


def dict_cheapest() -> str:
    """All phrases weigh the same, so the cheapest for its length is the longest."""
    return dict_walk("all")


def dict_fewest() -> str:
    return f"WITH RECURSIVE {GRAMS.replace('AS rank, n FROM', 'AS rank, n FROM')}{PATH}"


def windows(width_minutes: int, slide_minutes: int, delay_minutes: int) -> str:
    """Windows that the watermark has closed at the end of the data."""
    return f"""WITH w AS (SELECT event_id, props, ts, unnest(range(0, {width_minutes // slide_minutes})) AS k, time_bucket(INTERVAL {slide_minutes} MINUTE, ts) AS b FROM events WHERE ts IS NOT NULL),
s AS (SELECT b - k * INTERVAL {slide_minutes} MINUTE AS window_start, event_id, props FROM w),
g AS (SELECT window_start, window_start + INTERVAL {width_minutes} MINUTE AS window_end, count(*) AS n_events, (sum(length(coalesce(props, ''))) + count(*) - 1)::BIGINT AS n_chars FROM s GROUP BY window_start)
SELECT * FROM g WHERE window_end <= (SELECT max(ts) - INTERVAL {delay_minutes} MINUTE FROM events)"""


def sessions(gap_minutes: int, delay_minutes: int) -> str:
    return f"""WITH o AS (SELECT *, ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) AS since FROM events WHERE ts IS NOT NULL),
n AS (SELECT *, sum((since IS NULL OR since >= INTERVAL {gap_minutes} MINUTE)::INT) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS s FROM o),
g AS (SELECT min(ts) AS window_start, max(ts) + INTERVAL {gap_minutes} MINUTE AS window_end, user_id, count(*) AS n_events, (sum(length(coalesce(props, ''))) + count(*) - 1)::BIGINT AS n_chars FROM n GROUP BY user_id, s)
SELECT * FROM g WHERE window_end <= (SELECT max(ts) - INTERVAL {delay_minutes} MINUTE FROM events)"""
