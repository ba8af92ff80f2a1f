"""Optimal and greedy parsing of text blocks: one Arrow pass for each job, no shuffle of text.

A frame of blocks has block_id (long) and text (string). A null text gives null results (or no rows where rows are
elements); an empty one has 0 bits, 0 elements and no edges. Each worker holds one text and a few integer lists.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from functools import partial

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql.types import StructType

from .. import schemas
from ..functions.codes import LITERAL_BITS, Code, clashes, get_code
from ..plans.planner import choose_path_rule, choose_rule
from ..sources.tables import spread
from . import kernels as K

#: Methods of `measure`: how the elements of a text are chosen.
METHODS = ("optimal", "tightened", "unfiltered", "guarded", "scan", "segments", "dijkstra_heap", "dijkstra_array", "greedy", "lookahead", "fly", "fly3", "direct", "ring", "hash_ring", "chain", "truncated", "tagged", "occurrences")

#: Finder settings of the on-the-fly methods.
FINDERS = {
    "fly": {"finder": "hash"}, "fly3": {"finder": "hash", "gram": 3}, "direct": {"finder": "direct"}, "ring": {"finder": "char_ring", "depth": 8}, "hash_ring": {"finder": "hash", "depth": 4},
    "chain": {"finder": "chain", "depth": 32}, "truncated": {"finder": "truncated"}, "tagged": {"finder": "truncated", "tags": True},
}


#: Characters of short texts that a worker takes together, so that their arrays stay in the processor's cache; a longer text is
#: taken alone.
GROUP_CHARS = 200_000


def text_groups(texts: list, most: int = GROUP_CHARS) -> Iterator[tuple[int, int]]:
    lo = held = 0
    for i, t in enumerate(texts):
        n = len(t) if t else 0
        if held and held + n > most:
            yield lo, i
            lo, held = i, 0
        held += n
    if lo < len(texts):
        yield lo, len(texts)


def per_text(df: DataFrame, rows: Callable[..., Iterator[tuple]], schema: str, null_row: bool = False, code: Code | tuple[Code, ...] | None = None, alphabet: str = "any", keep: tuple[str, ...] = ()) -> DataFrame:
    """Rows made from each text, written in columns; `rows` gives tuples without the block id.

    With a code, `rows` is given a `Parsed` (texts are taken in groups, which share the work on arrays), with several codes one of each, else the text. The
    columns named in `keep` are carried along to each row.
    """
    arrow = to_arrow_schema(StructType.fromDDL(schema))
    names = arrow.names
    source = df.select("block_id", "text", *keep)
    kept = source.schema.fields[2:]
    out_schema = StructType([*StructType.fromDDL(schema).fields, *kept])

    def run(batches):
        for b in batches:
            out: list[list] = [[] for _ in names]
            owner: list[int] = []

            def full() -> pa.RecordBatch:
                columns = [pa.array(c, f.type) for c, f in zip(out, arrow, strict=True)] + [b.column(f.name).take(pa.array(owner, pa.int64())) for f in kept]
                return pa.RecordBatch.from_arrays(columns, names=names + [f.name for f in kept])

            blocks, texts = b.column("block_id").to_pylist(), b.column("text").to_pylist()
            for lo, hi in text_groups(texts):
                given = [t for t in texts[lo:hi] if t is not None]
                some = iter(zip(*Group.several(given, code, alphabet), strict=True) if isinstance(code, tuple) else Group(given, code, alphabet) if code else given)
                for i in range(lo, hi):
                    made = rows(blocks[i], next(some)) if texts[i] is not None else [(None,) * (len(names) - 1)] * null_row
                    for row in made:
                        for column, x in zip(out, (blocks[i], *row), strict=True):
                            column.append(x)
                        owner.append(i)
                        if len(owner) >= 200_000:
                            yield full()
                            out, owner = [[] for _ in names], []
            yield full()

    return spread(source).mapInArrow(run, out_schema)


#: Remembered places that a walk back may come to, and so many whose matches are kept on the way.
EVERY, KEPT = 1 << 30, 4


class Remembered:
    """The longest matches among the last k remembered places, for any k: one walk back that goes on when more are asked for."""

    def __init__(self, links: np.ndarray, window: int, begin: Callable[[], Iterator[tuple[int, np.ndarray, np.ndarray]]]) -> None:
        self.links, self.window, self.begin = links, window, begin
        self.walk: Iterator | None = None
        self.at = 0
        self.kept: dict[int, tuple[np.ndarray, np.ndarray]] = {}

    def upto(self, depth: int) -> tuple[np.ndarray, np.ndarray]:
        if depth not in self.kept and (self.walk is None or depth < self.at):
            self.walk, self.at = self.begin(), 0
        while depth not in self.kept:
            self.at, length, dist = next(self.walk)
            if self.at <= KEPT or self.at == depth:
                self.kept[self.at] = length.astype(np.int32), dist.astype(np.int32)
        return self.kept[depth]

    def rest(self) -> None:
        """Give up what the walk holds; it begins anew if more is asked for."""
        self.walk = None


class Group:
    """Some texts under one code: reach, filter and paths are made for all of them at once, when first asked for."""

    def __init__(self, texts: list[str | bytes], code: Code, alphabet: str = "any") -> None:
        self.code = code
        self.texts = texts
        self.data = [t if isinstance(t, bytes) else K.to_bytes(t, alphabet) for t in texts]
        self.edges = np.concatenate([[0], np.cumsum([len(t) for t in self.data], dtype=np.int64)])
        self._reach: np.ndarray | None = None
        self._grams: list[np.ndarray] | None = None
        self._paths: dict[tuple, tuple] = {}
        self._ahead: np.ndarray | None = None
        self._rule: str | None = None
        self._sizes: dict[tuple, tuple[np.ndarray, np.ndarray]] = {}
        self._walks: dict[tuple, Remembered] = {}
        self._links: dict[tuple, np.ndarray] = {}
        self._common: tuple[list[np.ndarray], int] | None = None

    @classmethod
    def several(cls, texts: list[str | bytes], codes: tuple[Code, ...], alphabet: str = "any") -> list[Group]:
        """The texts under each code. What does not depend on the code is made once: bytes, previous places of substrings, and the
        places that finders remember."""
        groups = [cls(texts, codes[0], alphabet)]
        for c in codes[1:]:
            groups.append(cls(groups[0].data, c, alphabet))
            groups[-1].texts = texts
        common = ([], max(c.window for c in codes))
        for g in groups:
            g._links, g._common = groups[0]._links, common
        return groups

    def __iter__(self) -> Iterator[Parsed]:
        return (Parsed(t, self.code, group=self, at=i) for i, t in enumerate(self.texts))

    @property
    def reach(self) -> np.ndarray:
        if self._reach is None:
            t = b"".join(self.data)
            if self._common and self._grams is None:
                grams, window = self._common
                if not grams:
                    grams += K.previous_grams(np.frombuffer(t, np.uint8), window, self.edges)
                self._reach = K.reach_arrays(t, self.edges, self.code.bounds, self.code.max_len, grams)
            else:
                self._reach = K.reach_arrays(t, self.edges, self.code.bounds, self.code.max_len, self._grams)
        return self._reach

    def lean(self, rule: str) -> K.Lean:
        if rule == "none":
            return K.all_edges(self.reach)
        return K.lean_arrays(self.reach, self.edges, self.code, clashes(self.code) if rule == "guarded" else ())

    def rule(self) -> str:
        """The filter of the cheapest path; for codes checked up to some length it depends on the longest element."""
        if self._rule is None:
            n = self.reach.shape[1]
            self._rule = choose_path_rule(self.code, int((self.reach[-1] - np.arange(n)).max()) if n else 0)
        return self._rule

    @property
    def ahead(self) -> np.ndarray:
        """The ends of the lookahead walks by place, 0 where none comes."""
        if self._ahead is None:
            self._ahead = K.lookahead_arrays(self.reach, self.edges, self.code)
        return self._ahead

    def links(self, finder: dict) -> np.ndarray:
        """The last place with the same table key, by place; finders with one key share them."""
        key = tuple(sorted((finder | {"finder": "hash" if finder["finder"] == "chain" else finder["finder"]}).items()))
        if key not in self._links:
            self._links[key] = K.finder_links(b"".join(self.data), self.edges, **finder)
        return self._links[key]

    def steps(self, finder: dict, depth: int) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
        """The matches of a finder by place, for up to `depth` remembered places."""
        finder = {k: v for k, v in finder.items() if k != "depth"}
        return K.finder_steps(b"".join(self.data), K.fly_window(self.code, **finder), depth, self.code.max_len, self.edges, self.links(finder))

    def found(self, finder: dict) -> tuple[np.ndarray, np.ndarray]:
        """(length, distance) of a finder's longest matches by place. Finders that remember the same places share one walk back."""
        plain = {k: v for k, v in finder.items() if k != "depth"}
        key = ("places", *sorted(plain.items()))
        if key not in self._walks:
            links, window = self.links(plain), K.fly_window(self.code, **plain)
            same = next((w for w in self._walks.values() if w.window == window and (w.links is links or np.array_equal(w.links, links))), None)
            # nothing that leads back to the group, so that it goes as soon as its texts are done
            begin = partial(K.finder_steps, b"".join(self.data), window, EVERY, self.code.max_len, self.edges, links)
            self._walks[key] = same or Remembered(links, window, begin)
        walk = self._walks[key]
        for other in self._walks.values():
            if other is not walk:
                other.rest()
        return walk.upto(finder.get("depth", 1))

    def occurrences(self, **options) -> np.ndarray:
        """Predecessors on the cheapest paths over the matches that a finder knows."""
        chosen = {"finder": "hash", "window": self.code.window, "depth": 4} | options
        window, depth = chosen.pop("window"), chosen.pop("depth")
        shared = window == K.fly_window(self.code, **chosen)
        steps = ((k, *self.found(chosen | {"depth": k})) for k in range(1, depth + 1)) if shared else None
        reach = K.occurrence_reach(b"".join(self.data), self.edges, self.code, window, depth, steps, **chosen)
        lean, n = K.all_edges(reach), reach.shape[1]
        # joining two elements costs nothing under this rule, so an edge that every earlier one into its start goes beyond is never
        # on a cheapest path of fewest elements, nor level with one
        if n and choose_path_rule(self.code, int((reach[-1] - np.arange(n)).max())) == "triangle":
            lean.low = K.least_cover(reach[-1])
        return K.shortest_arrays(reach, self.edges, self.code, lean)[1]

    def paths(self, rule: str, tighten: bool = False) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(weight of each text's path, predecessors, labels read)."""
        if (rule, tighten) not in self._paths:
            self._paths[rule, tighten] = K.shortest_arrays(self.reach, self.edges, self.code, self.lean(rule), tighten)
        return self._paths[rule, tighten]


    def elements(self, method: str, **options) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(src, dst, dist) of the chosen elements of all texts, in places of the row."""
        n = int(self.edges[-1])
        if method in FINDERS:
            length, dist = self.found(FINDERS[method] | options)
            src = K.follow(np.arange(n) + length, 0, n)
            return src, src + length[src], dist[src]
        if method in PATHS:
            rule, tighten = PATHS[method]
            if self._reach is None and n <= GRAMS_KEPT:
                self._grams = []
            rule = rule or self.rule()
            _, back, _ = self.paths(rule, tighten and rule == "triangle")
            ends = K.follow(back, n, 0)[::-1]  # a text ends where the next one begins
            src = back[ends]
            return src, ends, K.nearest_arrays(b"".join(self.data), src, ends, self.code.window, self.edges, self._grams or [])
        own = [np.array(p.elements(method, **options), np.int64).reshape(-1, 3) + (a, a, 0) for p, a in zip(self, self.edges.tolist(), strict=False)]
        return tuple(np.concatenate([np.zeros((0, 3), np.int64), *own]).T)

    def sizes(self, method: str, **options) -> tuple[np.ndarray, np.ndarray]:
        """(bits, elements) of each text by a method that is a walk, or a path over a finder's matches."""
        key = (method, *sorted(options.items()))
        if key not in self._sizes:
            n = int(self.edges[-1])
            if method in FINDERS:
                length, dist = self.found(FINDERS[method] | options)
                src = K.walked(np.arange(n) + length)
                bits = K.pair_labels(self.code, length[src], dist[src])
            else:
                if method == "greedy":
                    src = K.walked(self.reach[-1])
                    dst = self.reach[-1][src]
                elif method == "lookahead":
                    src = np.flatnonzero(self.ahead > 0)
                    dst = self.ahead[src]
                else:
                    back = self.occurrences(**options)
                    dst = K.follow(back, n, 0)[::-1]  # a text ends where the next one begins
                    src = back[dst]
                bits = K.labels(self.code, self.reach, K.length_bits(self.code, int((dst - src).max(initial=1))), src, dst)
            self._sizes[key] = K.by_text(self.edges, src, bits)
        return self._sizes[key]

    def stored(self, method: str, **options) -> list[tuple[bytes, int, int]]:
        """(payload, bits, elements) of each text."""
        key = ("stored", method, *sorted(options.items()))
        if key not in self._paths:
            self._paths[key] = K.write_arrays(b"".join(self.data), self.edges, *self.elements(method, **options), self.code)
        return self._paths[key]


#: Characters up to which a group keeps the previous places of short substrings, to tell distances.
GRAMS_KEPT = 1_000_000

#: Methods that are a path over the group's edges: the rule (None: what the code allows) and whether edges are tightened.
PATHS = {"optimal": (None, False), "tightened": (None, True), "unfiltered": ("none", False), "triangle": ("triangle", False), "guarded": ("guarded", False)}


class Parsed:
    """One text under one code: what several methods share is made once."""

    def __init__(self, text: str | bytes, code: Code, alphabet: str = "any", group: Group | None = None, at: int = 0) -> None:
        self.group, self.at = group or Group([text], code, alphabet), at
        self.text, self.code = text, code
        self.t = self.group.data[at]
        self._reach: list[list[int]] | None = None

    @property
    def span(self) -> slice:
        return slice(int(self.group.edges[self.at]), int(self.group.edges[self.at + 1]))

    @property
    def reach_array(self) -> np.ndarray:
        return self.group.reach[:, self.span] - self.group.edges[self.at]

    @property
    def reach(self) -> list[list[int]]:
        if self._reach is None:
            self._reach = self.reach_array.tolist()
        return self._reach

    def candidates(self) -> list[dict[int, int]]:
        n = len(self.t)
        wide = self.reach[-1]
        bits = K.LengthTable(self.code).upto(max((wide[v] - v for v in range(n)), default=1))
        return [{d: K.label(self.code, self.reach, v, d, bits) for d in range(v + 1, wide[v] + 1)} for v in range(n)]

    def _path(self, method: str) -> tuple[int, np.ndarray, int]:
        rule, tighten = PATHS[method]
        rule = rule or self.group.rule()
        weight, back, reads = self.group.paths(rule, tighten and rule == "triangle")
        a = int(self.group.edges[self.at])
        return int(weight[self.at]), back[a : a + len(self.t) + 1] - a, int(reads[self.at])

    def steps(self, method: str, **options) -> list[tuple[int, int]]:
        """(src, dst) of the chosen elements."""
        t, code, n = self.t, self.code, len(self.t)
        if method == "greedy":
            return K.greedy_exhaustive(t, code, self.reach)
        if method == "lookahead":
            ends = self.group.ahead[self.span] - self.span.start
            at = np.flatnonzero(ends > 0)
            return list(zip(at.tolist(), ends[at].tolist(), strict=True))
        if method == "occurrences":
            key = ("occurrences", *sorted(options.items()))
            if key not in self.group._paths:
                self.group._paths[key] = (self.group.occurrences(**options),)
            a = self.span.start
            return K.trace((self.group._paths[key][0][a : a + n + 1] - a).tolist(), n)
        if method == "scan":
            return K.trace(K.shortest(t, code, self.reach, "scan")[1], n)
        return K.trace(self._path(method)[1].tolist(), n)

    def elements(self, method: str, **options) -> list[tuple[int, int, int]]:
        """(src, dst, dist) of the chosen elements."""
        if method in FINDERS:
            length, dist = self.group.found(FINDERS[method] | options)
            return K.walk(length[self.span], dist[self.span])
        return K.fill_distances(self.t, self.steps(method, **options), self.code.window)

    def size(self, method: str, **options) -> tuple[int, int, int]:
        """(bits, elements, labels read) without making the elements where the path alone says it."""
        t, code, n = self.t, self.code, len(self.t)
        if not n:
            return 0, 0, 0
        if method in PATHS:
            weight, _, reads = self._path(method)
            return *divmod(weight, K.ONE), reads
        if method == "scan":
            best, _, reads = K.shortest(t, code, self.reach, "scan")
            return *divmod(best[n], K.ONE), reads
        if method.startswith("dijkstra"):
            edges = self.candidates()
            return *divmod(K.dijkstra(edges, n, method.partition("_")[2]), K.ONE), sum(map(len, edges))
        if method == "segments":  # each segment between cuts as a text of its own; no element passes over a cut, so labels stay
            r, rule = self.reach_array, self.group.rule()
            cuts = np.array([0, *K.cut_vertices(self.reach[-1]), n])
            lean = K.all_edges(r) if rule == "none" else K.lean_arrays(r, cuts, code, clashes(code) if rule == "guarded" else ())
            total, _, read = K.shortest_arrays(r, cuts, code, lean)
            return *divmod(int(total.sum()), K.ONE), int(read.sum())
        bits, elements = self.group.sizes(method, **options)
        return int(bits[self.at]), int(elements[self.at]), 0

    def sweep(self, method: str, name: str, values: tuple[int, ...]) -> list[tuple[int, int]]:
        """(bits, elements) of an on-the-fly method for several values of one setting; depths share one walk back through the
        remembered places."""
        setting = FINDERS[method]
        if name != "depth":
            return [self.size(method, **{name: v})[:2] for v in values]
        key = ("depths", method, values)
        if key not in self.group._paths:
            self.group._paths[key] = {k: (length.copy(), dist.copy()) for k, length, dist in self.group.steps(setting, max(values)) if k in values}
        found = []
        for v in values:
            length, dist = self.group._paths[key][v]
            chosen = K.walk(length[self.span], dist[self.span])
            found.append((K.weigh(self.code, chosen), len(chosen)))
        return found


def measure(df: DataFrame, code: str | Code, methods: list[str] | tuple[str, ...], alphabet: str = "any", keep: tuple[str, ...] = (), **options) -> DataFrame:
    """block_id, n_chars and, for each method, bits_<method> and elements_<method>: all methods in one pass over a text."""
    c = get_code(code)
    fields = ", ".join(f"bits_{m} long, elements_{m} long" for m in methods)

    def rows(_, p):
        yield (len(p.text), *[x for m in methods for x in p.size(m, **options if m in FINDERS or m == "occurrences" else {})[:2]])

    return per_text(df, rows, f"block_id long, n_chars long, {fields}", null_row=True, code=c, alphabet=alphabet, keep=keep)


def measure_codes(df: DataFrame, codes: tuple[str | Code, ...], methods: tuple[str, ...], alphabet: str = "any") -> DataFrame:
    """block_id, n_chars and bits_<method>_<code>: all methods and codes in one pass over a text."""
    chosen = tuple(get_code(c) for c in codes)
    fields = ", ".join(f"bits_{m}_{c.name} long" for c in chosen for m in methods)

    def rows(_, given):
        yield (len(given[0].text), *[p.size(m)[0] for p in given for m in methods])

    return per_text(df, rows, f"block_id long, n_chars long, {fields}", null_row=True, code=chosen, alphabet=alphabet)


def sweep(df: DataFrame, code: str | Code, method: str, name: str, values: tuple[int, ...], keep: tuple[str, ...] = ()) -> DataFrame:
    """block_id, the setting, n_bits, n_elements: one pass over each text for all values of an on-the-fly method's setting."""
    c = get_code(code)

    def rows(_, p):
        yield from ((v, *x) for v, x in zip(values, p.sweep(method, name, values), strict=True))

    return per_text(df, rows, f"block_id long, {name} int, n_bits long, n_elements long", code=c, keep=keep)


def window_sweep(df: DataFrame, codes: tuple[str, ...], method: str = "greedy") -> DataFrame:
    """block_id, code, n_chars, n_bits, n_elements: one pass over each text for several codes."""
    chosen = [get_code(c) for c in codes]

    def rows(_, text):
        t = K.to_bytes(text)
        for c in chosen:
            bits, n, _ = Parsed(t, c).size(method)
            yield c.name, len(text), bits, n

    return per_text(df, rows, "block_id long, code string, n_chars long, n_bits long, n_elements long")


def optimal_bits(df: DataFrame, code: str | Code, method: str = "optimal", alphabet: str = "any", keep: tuple[str, ...] = (), **options) -> DataFrame:
    """Cost of one method for each block, with the number of edge labels that the path read."""
    c = get_code(code)

    def rows(_, p):
        yield (len(p.text), *p.size(method, **options))

    return per_text(df, rows, schemas.BITS, null_row=True, code=c, alphabet=alphabet, keep=keep)


greedy_bits = optimal_bits


def parse(df: DataFrame, code: str | Code, method: str = "optimal", alphabet: str = "any", **options) -> DataFrame:
    """One row for each chosen element."""
    c = get_code(code)

    def rows(_, p):
        for i, (v, d, x) in enumerate(p.elements(method, **options)):
            if d == v + 1:
                yield i + 1, v + 1, d + 1, "literal", chr(p.t[v]), None, 1, LITERAL_BITS
            else:
                yield i + 1, v + 1, d + 1, "pair", None, x, d - v, c.pair_bits(x, d - v)

    return per_text(df, rows, schemas.PARSE, code=c, alphabet=alphabet)


def window_edges(df: DataFrame, window: int, allow_overlap: bool = True, max_len: int | None = None, alphabet: str = "any") -> DataFrame:
    """Every edge of the full graph with its nearest source; dist is null for literals. Rows can be quadratic in runs."""

    def rows(_, text):
        for v, d, x in K.edges_of(K.to_bytes(text, alphabet), window, allow_overlap, max_len):
            yield v + 1, d + 1, x or None, d - v

    return per_text(df, rows, schemas.EDGES)


def reach_profile(df: DataFrame, code: str | Code, alphabet: str = "any") -> DataFrame:
    """Farthest end by vertex, one array for each offset class, in 1-based vertices."""
    c = get_code(code)
    arrow = to_arrow_schema(StructType.fromDDL(schemas.REACH))

    def run(batches):
        for b in batches:
            for i, text in enumerate(b.column("text")):
                if (t := text.as_py()) is None:
                    continue
                r = Group([t], c, alphabet).reach + 1
                ends = pa.ListArray.from_arrays(pa.array(np.arange(len(r) + 1) * r.shape[1], pa.int32()), pa.array(r.ravel(), pa.int32()))
                rows = pa.ListArray.from_arrays(pa.array([0, len(r)], pa.int32()), ends)
                yield pa.RecordBatch.from_arrays([b.column("block_id").slice(i, 1), rows.cast(arrow.field("reach").type)], schema=arrow)

    return spread(df.select("block_id", "text")).mapInArrow(run, schemas.REACH)


#: Rows that a worker hands on at once where each position of a text is a row.
ROWS = 65_536


def reach_batches(batches, code: Code, alphabet: str = "any") -> Iterator[pa.RecordBatch]:
    """The rows of `reach_rows`, in batches of ROWS rows at most."""
    names = ["block_id", "v", *[f"reach_{k + 1}" for k in range(len(code.classes))]]
    for b in batches:
        blocks, texts = b.column("block_id"), b.column("text").to_pylist()
        for lo, hi in text_groups(texts):
            some = np.array([i for i in range(lo, hi) if texts[i]], np.int64)  # null and empty texts have no positions
            if not len(some):
                continue
            g = Group([texts[i] for i in some], code, alphabet)
            reach = g.reach
            for at in range(0, reach.shape[1], ROWS):
                r = reach[:, at : at + ROWS]
                v = np.arange(at, at + r.shape[1])
                own = np.searchsorted(g.edges, v, "right") - 1
                before = g.edges[own] - 1
                yield pa.RecordBatch.from_arrays([blocks.take(pa.array(some[own])), *[pa.array(x - before) for x in (v, *r)]], names=names)


def reach_rows(df: DataFrame, code: str | Code, alphabet: str = "any") -> DataFrame:
    """(block_id, v, reach_1, ..): the reach profile with one row for each position. A worker hands rows on as it makes them and
    never holds the profiles of many texts."""
    c = get_code(code)
    schema = ", ".join(f"{x} long" for x in ("block_id", "v", *[f"reach_{k + 1}" for k in range(len(c.classes))]))
    return spread(df.select("block_id", "text")).mapInArrow(lambda batches: reach_batches(batches, c, alphabet), schema)


def lean_vertices(df: DataFrame, code: str | Code, alphabet: str = "any") -> DataFrame:
    """The filtered graph as intervals: the kept ends of vertex v are lo..hi; lo > hi if it keeps none."""
    c = get_code(code)
    if choose_rule(c) != "triangle":
        raise ValueError("the interval form alone needs a code that satisfies the triangle inequality; use lean_edges")

    def rows(_, p):
        reach = p.reach[-1]
        low, alive = K.lean_bounds(reach)
        for v, r in enumerate(reach):
            yield v + 1, r + 1, low[v] + 2, r + 1, alive[v]
        yield len(reach) + 1, len(reach) + 1, len(reach) + 2, len(reach) + 1, True

    return per_text(df, rows, schemas.VERTICES, code=c, alphabet=alphabet)


def _lean_of(p: Parsed, rule: str) -> K.Lean:
    n = len(p.t)
    return K.lean_arrays(p.reach_array, np.array([0, n]), p.code, clashes(p.code) if rule == "guarded" else ())


def lean_edges(df: DataFrame, code: str | Code, rule: str = "auto", alphabet: str = "any") -> DataFrame:
    """Edges that the filter on arrays keeps, with their bits: any code, linear work but for the edges themselves."""
    c = get_code(code)
    how = choose_rule(c) if rule == "auto" else rule

    def rows(_, p):
        f, n = _lean_of(p, how), len(p.t)
        v, d = K.spread_edges(np.arange(n), f.low, p.reach_array[-1])
        v, d = np.concatenate([v, f.more[:, 0]]), np.concatenate([d, f.more[:, 1]])
        if n:
            bits = np.array(K.LengthTable(c).upto(int((d - v).max())), np.int64)
            yield from zip((v + 1).tolist(), (d + 1).tolist(), K.labels(c, p.reach_array, bits, v, d).tolist(), strict=True)

    return per_text(df, rows, "block_id long, src int, dst int, bits int", code=c, alphabet=alphabet)


def lean_graph(df: DataFrame, code: str | Code, rule: str = "auto", tighten: bool = False, alphabet: str = "any") -> DataFrame:
    """Edges that the filter ever admitted, and whether they are still there at its end (sequential form, any code)."""
    c = get_code(code)
    how = choose_rule(c) if rule == "auto" else rule

    def rows(_, p):
        f = K.general_filter(p.candidates(), len(p.t), how, tighten)
        for v, d, w in f.ever:
            yield v + 1, d + 1, w, d in f.kept[v]

    return per_text(df, rows, schemas.EVER, code=c, alphabet=alphabet)


def ever_intervals(df: DataFrame, code: str | Code, alphabet: str = "any") -> DataFrame:
    """(block_id, faults): vertices whose ever-successors or ever-predecessors have a gap, from the interval form.

    Ever-successors are intervals by construction; the ever-predecessors of d are gapless if the vertices v with
    low(v) < d <= reach(v) follow one another: their number is the distance from the first to the last.
    """
    c = get_code(code)

    def rows(_, p):
        f, n = _lean_of(p, "triangle"), len(p.t)
        wide = p.reach_array[-1]
        v = np.flatnonzero(wide > f.low)
        count = np.zeros(n + 2, np.int64)
        np.add.at(count, f.low[v] + 1, 1)
        np.add.at(count, wide[v] + 1, -1)
        count = np.cumsum(count)[: n + 1]
        # low and reach do not fall over the vertices that keep an edge, so the first and last ones are found by search
        d = np.flatnonzero(count)
        first, last = np.searchsorted(wide[v], d, "left"), np.searchsorted(f.low[v], d, "left") - 1
        ordered = bool((np.diff(f.low[v]) >= 0).all() and (np.diff(wide[v]) >= 0).all())
        yield (int((last - first + 1 != count[d]).sum()) + (not ordered), int((v[last] - v[first] + 1 != count[d]).sum()))

    return per_text(df, rows, "block_id long, faults long, gaps long", code=c, alphabet=alphabet)


def graph_stats(df: DataFrame, code: str | Code, rule: str = "auto", sequential: bool = False, alphabet: str = "any") -> DataFrame:
    """Vertices and edges before and after the filter; the sequential form also counts its tests and scans.

    Without `sequential` the counts are of the filter on arrays, in its guarded form for codes that need one.
    """
    c = get_code(code)
    how = choose_rule(c) if rule == "auto" else rule

    def rows(_, p):
        n, wide = len(p.t), p.reach_array[-1]
        full = int((wide - np.arange(n)).sum())
        if sequential:
            f = K.general_filter(p.candidates(), n, how)
            yield n + 1, sum(f.alive), full, sum(map(len, f.kept)), len(f.ever), f.tests, f.scans
        else:
            f = _lean_of(p, how)
            before = np.concatenate([[0], np.cumsum(f.alive)])
            kept = int((before[wide + 1] - before[f.low + 1]).sum()) + int(f.alive[f.more[:, 1]].sum())
            yield n + 1, int(f.alive.sum()), full, kept, int((wide - f.low).sum()) + len(f.more), None, None

    return per_text(df, rows, schemas.STATS, code=c, alphabet=alphabet)


def finder_stats(df: DataFrame, window: int = 2368, depth: int = 1, **options) -> DataFrame:
    """(block_id, n_candidates, n_vertices, sum_dist) of a finder over whole texts: the kernel of `relational.finder_stats`."""

    def rows(_, text):
        got = K.finder_counts(K.to_bytes(text), window, depth, **options)
        if got[0]:
            yield got

    return per_text(df, rows, "block_id long, n_candidates long, n_vertices long, sum_dist long")


def hash_stats(df: DataFrame, table_bits: int = 12, gram: int = 2) -> DataFrame:
    """Bucket use of the pair table by block: the kernel of `relational.hash_stats`."""

    def rows(_, text):
        got = K.bucket_stats(K.to_bytes(text), gram, table_bits)
        if got[0]:
            yield got

    return per_text(df, rows, "block_id long, n_buckets long, largest long, collisions long")


def missed_matches(df: DataFrame, code: str | Code, methods: tuple[str, ...]) -> DataFrame:
    """(block_id, method, n_missed, missed_chars): positions at which a finder's match is shorter than the longest one, and by
    how much in all."""
    c = get_code(code)

    def rows(_, p):
        n = len(p.t)
        best = p.reach_array[-1] - np.arange(n)
        for m in methods:
            lost = best - p.group.found(FINDERS[m])[0][p.span]
            yield m, int((lost > 0).sum()), int(lost.sum())

    return per_text(df, rows, "block_id long, method string, n_missed long, missed_chars long", code=c)


def triangle_violations(df: DataFrame, code: str | Code) -> DataFrame:
    """(block_id, n_violations, n_edges): triples of edges whose direct label is dearer than the two together, counted at the
    clashing length pairs of the code only, since no other lengths can violate the inequality."""
    c = get_code(code)

    def rows(_, p):
        n, r = len(p.t), p.reach_array
        wide, v = r[-1], np.arange(n)
        bad = 0
        bits = np.array(K.LengthTable(c).upto(max([int((wide - v).max()) if n else 1, *map(sum, clashes(c))])), np.int64)
        for a, b in clashes(c):
            k = v[(v + a + b <= n) & (wide >= v + a + b)]
            bad += int((K.labels(c, r, bits, k, k + a + b) > K.labels(c, r, bits, k, k + a) + K.labels(c, r, bits, k + a, k + a + b)).sum())
        yield bad, int((wide - v).sum())

    return per_text(df, rows, "block_id long, n_violations long, n_edges long", code=c)


def predecessor_scans(df: DataFrame, code: str | Code, alphabet: str = "any") -> DataFrame:
    """(block_id, looked, all_earlier, wrong): cost of finding predecessors as one block, against a full scan."""
    c = get_code(code)

    def rows(_, p):
        yield K.scan_counts(p.candidates(), len(p.t))

    return per_text(df, rows, "block_id long, looked long, all_earlier long, wrong long", code=c, alphabet=alphabet)


def cut_points(df: DataFrame, code: str | Code, alphabet: str = "any") -> DataFrame:
    """Vertices that every path passes through."""
    c = get_code(code)

    def rows(_, p):
        for v in K.cut_vertices(p.reach[-1]):
            yield (v + 1,)

    return per_text(df, rows, schemas.CUTS, code=c, alphabet=alphabet)


def split_bits(pieces: DataFrame, code: str | Code) -> DataFrame:
    """Bits of long blocks split with a halo: sources may lie in the halo, elements end at the piece's end."""
    from pyspark.sql import functions as F

    c = get_code(code)
    arrow = pa.schema([("block_id", pa.int64()), ("part", pa.int32()), ("n_bits", pa.int64())])

    def run(batches):
        for b in batches:
            out = []
            for text, skip in zip(b.column("text").to_pylist(), b.column("skip").to_pylist(), strict=True):
                p = Parsed(text, c)
                skip = len(K.escaped(text[:skip])) if skip and p.t.startswith(K.MARK) else skip
                reach = [[x - skip for x in r[skip:]] for r in p.reach]
                out.append(K.shortest(p.t[skip:], c, reach, p.group.rule())[0][-1] // K.ONE if p.t else 0)
            yield pa.RecordBatch.from_arrays([b.column("block_id"), b.column("part"), pa.array(out, pa.int64())], schema=arrow)

    found = spread(pieces.select("block_id", "part", "text", "skip")).mapInArrow(run, "block_id long, part int, n_bits long")
    return found.groupBy("block_id").agg(F.sum("n_bits").alias("n_bits"), F.count("*").alias("n_parts"))
