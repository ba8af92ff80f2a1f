"""Secret scan in DataFrame functions only: fixed patterns, and a character Markov test of random-looking strings.

Spans are found from the matches of a pattern and the pieces between them, so that positions are code points. The
Markov test compares order-one models of random strings and of ordinary identifiers, trained from labelled samples, by
the mean log-likelihood ratio of a string's character pairs; the table of ratios is one folded literal array.

Defined cases: null and empty texts have no spans; a null doc_id is carried along; repeated rows are scanned each; an empty
table gives no rows. A string that overlaps a base span is not reported again.
"""

from __future__ import annotations

import math
import random
from functools import lru_cache

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import KEPT, carried, others, restored

# The base patterns and the least lengths of what they must match.
ASSIGN = r"""(?i)(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ASSIGN_LEAST = 6
ACCESS = r"AKIA[A-Z0-9]{16,}"
HEX = r"[0-9a-f]{24,}"
KINDS = ("assign", "access", "hex", "random")
CANDIDATE = r"[A-Za-z0-9+/_-]{20,}"
#: Mean log-likelihood ratio (in hundredths) from which a string counts as random.
THRESHOLD = 60
_SIZE = 64  # a-z, A-Z, 0-9, everything else
_WORDS = (
    "the and that with from this have not user name data file index value count size list item node path test main page "
    "request response server client service handler manager factory builder config option setting default version update "
    "create delete insert select where order group table column string number integer boolean array object class method "
    "function return import export module package library system process thread memory buffer stream reader writer parser "
    "event listener message queue session account customer address street country payment invoice product category image "
    "video audio document title author content language translation ation tion ther onan ering ently ness able "
    "und der die das nicht sich eine schaft keit ung heit lich ver ent pflicht einer erung "
    "les des une dans pour avec ement aient eaux ouer tion entre quelle "
    "los las una para con que cion mente adora ando iendo arse"
).split()


def _symbol(c: str) -> int:
    if "a" <= c <= "z":
        return ord(c) - 97
    if "A" <= c <= "Z":
        return ord(c) - 39
    if "0" <= c <= "9":
        return ord(c) + 4
    return 62


def default_samples(n: int = 4000, seed: int = 11) -> list[tuple[str, bool]]:
    """Labelled strings: (text, is it random). Random ones over four alphabets, ordinary ones put together from words."""
    r = random.Random(seed)
    alphabets = ["0123456789abcdef", "ABCDEFGHIJKLMNOPQRSTUVWXYZ0123456789"] + ["ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789" + x for x in ("", "+/")]
    out = [("".join(r.choice(a) for _ in range(r.randint(20, 64))), True) for a in alphabets for _ in range(n // 4)]
    for _ in range(n):
        words = [r.choice(_WORDS) for _ in range(r.randint(3, 8))]
        style = r.randrange(7)
        if style == 0:
            s = words[0] + "".join(w.title() for w in words[1:])
        elif style == 1:
            s = "".join(w.title() for w in words)
        elif style < 6:
            s = ("_", "-", "/", "")[style - 2].join(words)
        else:
            s = "_".join(words).upper()
        if r.random() < 0.25:
            s += r.choice(["", "_", "-v"]) + str(r.choice([1, 2, 10, 64, 2019, 2024, 20240131]))
        out.append((s, False))
    return out


def train_ratios(samples: list[tuple[str, bool]], weight: float = 0.5) -> list[int]:
    """Log-likelihood ratio, in hundredths, of each pair of symbols: random against ordinary; add-`weight` smoothing."""
    counts = [[[weight] * _SIZE for _ in range(_SIZE)] for _ in range(2)]
    for text, is_random in samples:
        s = [_symbol(c) for c in text]
        for a, b in zip(s, s[1:]):
            counts[is_random][a][b] += 1
    out = []
    for a in range(_SIZE):
        total = [sum(c[a]) for c in counts]
        out += [round(100 * (math.log(counts[1][a][b] / total[1]) - math.log(counts[0][a][b] / total[0]))) for b in range(_SIZE)]
    return out


@lru_cache
def _default_ratios() -> tuple[int, ...]:
    return tuple(train_ratios(default_samples()))


def mean_ratio(text: str, ratios: tuple[int, ...] | list[int]) -> float:
    """The score that the column expression below computes, for one string."""
    s = [_symbol(c) for c in text]
    return sum(ratios[a * _SIZE + b] for a, b in zip(s, s[1:])) / (len(s) - 1)


#: Long strings are scored, and long lists of matches are gone through, in parts of so many characters or entries.
SLICE = 4096
_PART = 256


def _codes(text: Column) -> Column:
    """Symbol numbers of the characters of an ASCII string."""
    chars = F.slice(F.split(text, ""), F.lit(1), F.length(text))

    def one(x):
        c = F.ascii(x)
        return F.when(c.between(97, 122), c - 97).when(c.between(65, 90), c - 39).when(c.between(48, 57), c + 4).otherwise(62)

    return F.transform(chars, one)


def _let(value: Column, use) -> Column:
    """use(value), with the value computed once: inside a lambda an expression would be computed for every element."""
    return F.transform(F.array(value), use)[0]


def _ratio_sum(text: Column, ratios) -> Column:
    """Sum of the ratios of neighbouring characters of an ASCII string, slice by slice: linear in its length."""
    table = F.split(F.lit(",".join(map(str, ratios))), ",").cast("array<int>")  # a constant: folded when planned

    def pairs(c):
        both = F.zip_with(F.slice(c, F.lit(1), F.size(c) - 1), F.slice(c, F.lit(2), F.size(c) - 1), lambda x, y: F.element_at(table, x * _SIZE + y + 1))
        return F.aggregate(both, F.lit(0).cast("long"), lambda s, x: s + x)

    def whole(raw):  # bytes are found by place without walking through the string
        at = F.sequence(F.lit(0), F.greatest(F.octet_length(raw) - 2, F.lit(0)), F.lit(SLICE))
        return F.aggregate(F.transform(at, lambda i: _let(_codes(F.substring(raw, i + 1, F.lit(SLICE + 1)).cast("string")), pairs)), F.lit(0).cast("long"), lambda s, x: s + x)

    return _let(F.encode(text, "UTF-8"), whole)


_SPAN = "array<struct<start:long,kind:int,stop:long,value:string,byte:long>>"


def _run(items: Column, state: Column, out_type: str, step) -> Column:
    """Go through an array with a state: step(state, x) gives (next state, array of what to put out). Gives (s, o): the last
    state and all that was put out. Outputs are joined part by part, so the copying is linear for all but immense arrays."""
    empty, nothing = F.expr(f"cast(array() as {out_type})"), F.expr(f"cast(array() as array<{out_type}>)")

    def inner(acc, x):
        after, put = step(acc["s"], x)
        return F.struct(after.alias("s"), F.concat(acc["o"], put).alias("o"))

    def outer(acc, part):
        made = F.aggregate(part, F.struct(acc["s"].alias("s"), empty.alias("o")), inner)
        return _let(made, lambda m: F.struct(m["s"].alias("s"), F.concat(acc["o"], F.array(m["o"])).alias("o")))

    def whole(all_):
        parts = F.transform(F.sequence(F.lit(0), F.greatest(F.size(all_) - 1, F.lit(0)), F.lit(_PART)), lambda i: F.slice(all_, i + 1, F.lit(_PART)))
        return F.aggregate(parts, F.struct(state.alias("s"), nothing.alias("o")), outer, lambda acc: F.struct(acc["s"].alias("s"), F.flatten(acc["o"]).alias("o")))

    return _let(items, whole)


def _spans(text: Column, pattern: str, kind: int) -> Column:
    """All matches of a pattern, with their places in code points and the first byte."""
    found = F.arrays_zip(F.split(text, pattern, -1).alias("gap"), F.regexp_extract_all(text, F.lit(pattern), F.lit(0)).alias("hit"))
    none = F.expr(f"cast(array() as {_SPAN})")
    start = F.struct(F.lit(0).cast("long").alias("at"), F.lit(0).cast("long").alias("byte"))

    def step(state, x):
        a, byte = state["at"] + F.length(x["gap"]), state["byte"] + F.octet_length(x["gap"])
        b = a + F.length(x["hit"])
        one = F.struct(a.cast("long").alias("start"), F.lit(kind).alias("kind"), b.cast("long").alias("stop"), x["hit"].alias("value"), byte.cast("long").alias("byte"))
        after = F.struct(F.coalesce(b, a).cast("long").alias("at"), F.coalesce(byte + F.octet_length(x["hit"]), byte).cast("long").alias("byte"))
        return after, F.when(x["hit"].isNull(), none).otherwise(F.array(one))

    return F.when(text.rlike(pattern), _run(found, start, _SPAN, step)["o"]).otherwise(none)


def _free(base: Column, more: Column) -> Column:
    """The spans of `more` that no span of `base` overlaps, by one pass over both in order of their starts: a span waits until
    the next one has begun, and goes if a base span before it ends behind its start, or begins before its end."""
    none = F.expr(f"cast(array() as {_SPAN})")
    tagged = lambda spans, tag: F.transform(spans, lambda x: F.struct(x["start"].alias("start"), F.lit(tag).alias("tag"), x.alias("x")))
    both = F.array_sort(F.concat(tagged(base, 0), tagged(more, 1)))
    start = F.struct(F.lit(0).cast("long").alias("reach"), none.alias("held"))

    def step(state, y):
        x, is_base = y["x"], y["tag"] == 0
        cut = is_base & (F.size(state["held"]) > 0) & (x["start"] < F.element_at(state["held"], 1)["stop"])
        held = F.when(is_base, none).otherwise(F.when(x["start"] >= state["reach"], F.array(x)).otherwise(none))
        stay = is_base & ~cut & (F.size(state["held"]) > 0) & (x["start"] < F.element_at(state["held"], 1)["start"])
        after = F.struct(F.when(is_base, F.greatest(state["reach"], x["stop"])).otherwise(state["reach"]).alias("reach"), F.when(stay, state["held"]).otherwise(held).alias("held"))
        return after, F.when(cut | stay, none).otherwise(state["held"])

    return F.when(F.size(base) == 0, more).otherwise(_let(_run(both, start, _SPAN, step), lambda r: F.concat(r["o"], r["s"]["held"])))


def _found(docs: DataFrame, ratios, threshold: int, keep: tuple[str, ...]) -> DataFrame:
    ratios = tuple(ratios or _default_ratios())
    text = F.coalesce(F.col("text"), F.lit(""))
    long_enough = lambda x: F.length(F.regexp_extract(x["value"], ASSIGN, 2)) >= ASSIGN_LEAST
    extra = [KEPT] if keep else []
    d = docs.select("doc_id", "text", *carried(keep))
    d = d.select("*", F.filter(_spans(text, ASSIGN, 0), long_enough).alias("_assign"), _spans(text, ACCESS, 1).alias("_access"), _spans(text, HEX, 2).alias("_hex"), _spans(text, CANDIDATE, 3).alias("_more"))
    d = d.select("doc_id", "text", *extra, F.array_sort(F.concat("_assign", "_access", "_hex")).alias("base"), F.col("_more"))
    random_like = lambda x: _ratio_sum(x["value"], ratios) >= threshold * (F.length(x["value"]) - 1)
    return d.select("doc_id", "text", *extra, "base", F.filter(_free(F.col("base"), F.col("_more")), random_like).alias("added"))


def find_secrets(docs: DataFrame, ratios=None, threshold: int = THRESHOLD, keep: tuple[str, ...] = ()) -> DataFrame:
    """doc_id, base and added (arrays of start, kind number, stop, value, first byte, in order), and the columns named in `keep`
    as the struct `kept`."""
    return _found(docs, ratios, threshold, keep).drop("text")


def listed(spans: Column) -> Column:
    """kind:start:end, comma-joined, by start and then kind."""
    names = F.array(*map(F.lit, KINDS))
    return F.array_join(F.transform(spans, lambda x: F.concat_ws(":", F.element_at(names, x["kind"] + 1), x["start"], x["stop"])), ",")


def redact(docs: DataFrame, mark: str = "[SECRET]", ratios=None, threshold: int = THRESHOLD) -> DataFrame:
    """The documents, whatever their columns, with every found span replaced by a mark and n_chars set anew; texts without
    spans are unchanged."""
    names = docs.columns
    d = _found(docs, ratios, threshold, others(docs))

    def marked(raw):
        def step(at, x):
            put = F.array(F.substring(raw, (at + 1).cast("int"), (x["byte"] - at).cast("int")).cast("string"), F.lit(mark))
            return F.greatest(at, x["byte"] + F.octet_length(x["value"])), F.when(x["byte"] >= at, put).otherwise(F.expr("cast(array() as array<string>)"))

        done = _run(F.array_sort(F.concat("base", "added")), F.lit(0).cast("long"), "array<string>", step)
        return _let(done, lambda r: F.concat(F.array_join(r["o"], ""), F.substring(raw, (r["s"] + 1).cast("int"), F.octet_length(raw)).cast("string")))

    text = _let(F.encode("text", "UTF-8"), marked)
    d = restored(d.withColumn("text", F.when(F.size("base") + F.size("added") > 0, text).otherwise(F.col("text"))), names)
    return d.withColumn("n_chars", F.length("text").cast("long")).select(*names) if "n_chars" in names else d
