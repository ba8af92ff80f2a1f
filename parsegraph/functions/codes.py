"""Static codes: lengths in bits, bit patterns, and the checks that a code must pass.

A code is given by its offset classes (largest distance, bits with the flag, pattern) and a length code. Lengths are
integer thresholds, so that Python, Spark columns and SQL agree. A literal is flag 0 and eight bits.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

LITERAL_BITS = 9


@dataclass(frozen=True)
class OffsetClass:
    first: int
    last: int
    bits: int  # with the flag
    prefix: str  # behind the flag
    width: int
    base: int  # what is taken from the distance before it is written


@dataclass(frozen=True)
class Code:
    name: str
    classes: tuple[OffsetClass, ...]
    length_bits: Callable[[int], int]
    length_pattern: Callable[[int], str]
    read_length: Callable[[str, int], tuple[int, int]]
    length_sql: str  # of a column l, valid in Spark and in DuckDB
    max_len: int | None = None
    proven: bool = False  # what `clashes` finds up to CHECKED is known to hold for all lengths

    @property
    def window(self) -> int:
        return self.classes[-1].last

    @property
    def bounds(self) -> tuple[int, ...]:
        return tuple(c.last for c in self.classes)

    def offset_bits(self, d: int) -> int:
        return next(c.bits for c in self.classes if d <= c.last)

    def pair_bits(self, d: int, length: int) -> int:
        return self.offset_bits(d) + self.length_bits(length)

    def offset_pattern(self, d: int) -> str:
        c = next(c for c in self.classes if d <= c.last)
        return "1" + c.prefix + format(d - c.base, f"0{c.width}b")

    def offset_sql(self, d: str = "d") -> str:
        return "CASE " + " ".join(f"WHEN {d} <= {c.last} THEN {c.bits}" for c in self.classes) + " END"

    def pair_sql(self, d: str = "d", length: str = "l") -> str:
        return f"({self.offset_sql(d)} + {self.length_sql.replace('{l}', length)})"

    def edge_sql(self, d: str = "dist", length: str = "len") -> str:
        return f"CASE WHEN {length} = 1 THEN {LITERAL_BITS} ELSE {self.pair_sql(d, length)} END"


# The two printed codes and the wide variant (window sizes, field widths, prefixes). The third prefix of the
# second code is repaired from 11 to 00, which keeps all lengths and makes it a prefix code.


def _nibble_bits(n: int) -> int:
    return 2 if n <= 4 else 4 if n <= 7 else 4 * -(-(n + 8) // 15)


def _nibble_pattern(n: int) -> str:
    if n <= 4:
        return format(n - 2, "02b")
    if n <= 7:
        return "11" + format(n - 5, "02b")
    return "1111" * -(-(n - 7) // 15) + format((n - 8) % 15, "04b")


def _nibble_read(bits: str, at: int) -> tuple[int, int]:
    a = int(bits[at : at + 2], 2)
    if a < 3:
        return a + 2, at + 2
    b = int(bits[at + 2 : at + 4], 2)
    if b < 3:
        return b + 5, at + 4
    k = 0
    while bits[at : at + 4] == "1111":
        k, at = k + 1, at + 4
    return 8 + 15 * (k - 1) + int(bits[at : at + 4], 2), at + 4


def _gamma_bits(n: int) -> int:
    return 1 if n == 2 else 2 * (n - 2).bit_length()


def _gamma_pattern(n: int) -> str:
    if n == 2:
        return "0"
    j = (n - 2).bit_length() - 1
    return "1" * (j + 1) + "0" + (format(n - 2 - (1 << j), f"0{j}b") if j else "")


def _gamma_read(bits: str, at: int) -> tuple[int, int]:
    stop = bits.index("0", at)
    j = stop - at - 1
    if j < 0:
        return 2, stop + 1
    return 2 + (1 << j) + (int(bits[stop + 1 : stop + 1 + j], 2) if j else 0), stop + 1 + j


#: An n-bit count of l - 2, in arithmetic that both SQL engines do exactly.
_GAMMA_SQL = "(CASE WHEN {l} = 2 THEN 1 ELSE 2 * length(conv(CAST({l} - 2 AS STRING), 10, 2)) END)"
_NIBBLE_SQL = "(CASE WHEN {l} <= 4 THEN 2 WHEN {l} <= 7 THEN 4 ELSE 4 * CAST(floor(({l} + 22) / 15) AS INT) END)"
NIBBLE = Code("nibble", (OffsetClass(1, 127, 9, "1", 7, 0), OffsetClass(128, 2047, 13, "0", 11, 0)), _nibble_bits, _nibble_pattern, _nibble_read, _NIBBLE_SQL, proven=True)
_NEAR = (OffsetClass(1, 64, 8, "1", 6, 1), OffsetClass(65, 320, 11, "01", 8, 65))
GAMMA = Code("gamma", (*_NEAR, OffsetClass(321, 2368, 14, "00", 11, 321)), _gamma_bits, _gamma_pattern, _gamma_read, _GAMMA_SQL, proven=True)
GAMMA_WIDE = Code("gamma_wide", (*_NEAR, OffsetClass(321, 4416, 15, "00", 12, 321)), _gamma_bits, _gamma_pattern, _gamma_read, _GAMMA_SQL, proven=True)


def fixed_pair(window: int = 4096, max_len: int = 17) -> Code:
    """ceil(log2 window) bits for the distance and a fixed field for lengths 2..max_len."""
    d_bits, l_bits = (window - 1).bit_length(), (max_len - 2).bit_length()

    def pattern(n: int) -> str:
        return format(n - 2, f"0{l_bits}b")

    def read(bits: str, at: int) -> tuple[int, int]:
        return int(bits[at : at + l_bits], 2) + 2, at + l_bits

    return Code(f"fixed_{window}_{max_len}", (OffsetClass(1, window, 1 + d_bits, "", d_bits, 1),), lambda n: l_bits, pattern, read, str(l_bits), max_len)


CODES = {c.name: c for c in (NIBBLE, GAMMA, GAMMA_WIDE)}


def get_code(code: str | Code) -> Code:
    if isinstance(code, Code):
        return code
    if code.startswith("fixed_"):
        return fixed_pair(*map(int, code.split("_")[1:]))
    return CODES[code]


def duck(sql: str) -> str:
    """The same arithmetic in DuckDB's names."""
    import re

    return re.sub(r"length\(conv\(CAST\((.*?) AS STRING\), 10, 2\)\)", r"length(ltrim(bin(CAST(\1 AS BIGINT)), '0'))", sql).replace("AS INT)", "AS BIGINT)")


def bits_column(code: str | Code, dist: str = "dist", length: str = "len") -> Column:
    return F.expr(get_code(code).edge_sql(dist, length)).cast("int")


def length_table(spark: SparkSession, code: str | Code, top: int) -> DataFrame:
    c = get_code(code)
    return coded_lengths(spark.range(2, min(top, c.max_len or top) + 1).withColumnRenamed("id", "len"), c)


def coded_lengths(lengths: DataFrame, code: str | Code) -> DataFrame:
    """(code, len, bits) of rows with a length of at least 2 in the column len."""
    c = get_code(code)
    return lengths.select(F.lit(c.name).alias("code"), "len", F.expr(c.length_sql.replace("{l}", "len")).cast("long").alias("bits"))


def class_table(spark: SparkSession, code: str | Code) -> DataFrame:
    """One row for each offset class: a range-join side of fixed size."""
    c = get_code(code)
    return spark.createDataFrame([(c.name, k, x.first, x.last, x.bits) for k, x in enumerate(c.classes)], "code string, class int, first int, last int, bits int")


def min_slack(code: str | Code, max_len: int = 400) -> tuple[int, int, int]:
    """Least surplus of two elements over their joined element: literal + literal, literal + pair, pair + pair."""
    c = get_code(code)
    near, far, bits = c.classes[0].bits, c.classes[-1].bits, c.length_bits
    top = min(max_len, c.max_len or max_len)
    two = 2 * LITERAL_BITS - far - bits(2)
    one = min(LITERAL_BITS + near + bits(n) - far - bits(n + 1) for n in range(2, top))
    both = min(2 * near + bits(a) + bits(b) - far - bits(a + b) for a in range(2, top - 1) for b in range(a, top - a + 1))
    return two, one, both


CHECKED = 600


@lru_cache(maxsize=64)
def _clashes(code: Code) -> tuple[tuple[int, int], ...]:
    top = min(CHECKED, code.max_len or CHECKED)
    near, far = code.classes[0].bits, code.classes[-1].bits
    bits = np.array([0, LITERAL_BITS - near, *(code.length_bits(n) for n in range(2, top + 1))], np.int64)
    a, b = np.meshgrid(np.arange(1, top), np.arange(1, top), indexing="ij")
    inside = a + b <= top
    a, b = a[inside], b[inside]
    dear = far + bits[a + b] > 2 * near + bits[a] + bits[b]
    return tuple(zip(a[dear].tolist(), b[dear].tolist(), strict=True))


def clashes(code: str | Code) -> tuple[tuple[int, int], ...]:
    """Pairs of lengths whose joined element may cost more than both, with the worst offset classes; lengths to CHECKED.

    None for 'nibble' and 'gamma' (the two theorems), two for 'gamma_wide': there the offsets may cost 1 bit less than
    nothing to join, and a joined length costs 2 bits more than both only for 2 + 2 and 3 + 3. Of larger lengths the
    shorter one alone pays for the step: its bits grow with it, while the step stays at 4 bits.
    """
    return _clashes(get_code(code))


def known_to(code: str | Code) -> int | None:
    """The longest joined element for which `clashes` is complete; None for all."""
    c = get_code(code)
    return None if c.proven or c.max_len is not None and c.max_len <= CHECKED else CHECKED


def satisfies_triangle(code: str | Code) -> bool:
    """Whether joining two elements never costs bits where the joined element exists, known for all lengths."""
    return known_to(code) is None and not clashes(code)


def triangle_grid(spark: SparkSession, code: str | Code, max_len: int = 399) -> DataFrame:
    """Least slack and number of violations of each case over all lengths up to max_len, with the worst offset classes."""
    c = get_code(code)
    near, far = c.classes[0].bits, c.classes[-1].bits
    lens = length_table(spark, c, 2 * max_len).select("len", "bits")
    one = lens.where(f"len <= {max_len}")
    joined = lens.toDF("jlen", "jbits")
    pairs = one.toDF("a", "abits").join(F.broadcast(one.toDF("b", "bbits")), F.col("a") <= F.col("b"))  # max_len rows: a fixed grid
    three = pairs.join(F.broadcast(joined), F.col("a") + F.col("b") == F.col("jlen")).select(F.lit(3).alias("case"), (2 * near + F.col("abits") + F.col("bbits") - far - F.col("jbits")).alias("slack"))
    two = one.join(F.broadcast(joined), F.col("len") + 1 == F.col("jlen")).select(F.lit(2).alias("case"), (LITERAL_BITS + near + F.col("bits") - far - F.col("jbits")).alias("slack"))
    first = lens.where("len = 2").select(F.lit(1).alias("case"), (2 * LITERAL_BITS - far - F.col("bits")).alias("slack"))
    return first.union(two).union(three).groupBy("case").agg(F.min("slack").cast("long").alias("min_slack"), F.sum((F.col("slack") < 0).cast("long")).alias("violations"))


def codewords(code: str | Code, max_len: int = 60) -> list[tuple[str, str]]:
    """(part, pattern) of every offset and of lengths up to max_len."""
    c = get_code(code)
    top = min(max_len, c.max_len or max_len)
    return [("offset", c.offset_pattern(d)) for d in range(1, c.window + 1)] + [("length", c.length_pattern(n)) for n in range(2, top + 1)]


def codeword_frame(spark: SparkSession, code: str | Code, max_len: int = 60) -> DataFrame:
    return spark.createDataFrame(codewords(code, max_len), "part string, pattern string")


def prefix_conflicts(words: DataFrame) -> DataFrame:
    """Pairs of patterns of one part of which one begins the other: an equi-join on every prefix, not all pairs."""
    longer = words.where(F.length("pattern") > 1).select("part", F.col("pattern").alias("longer"), F.explode(F.transform(F.sequence(F.lit(1), F.length("pattern") - 1), lambda n: F.substring("pattern", F.lit(1), n))).alias("pattern"))
    return words.join(longer, ["part", "pattern"]).select("part", F.col("pattern").alias("shorter"), "longer")


def kraft_sum(words: DataFrame) -> DataFrame:
    return words.groupBy("part").agg(F.sum(F.pow(F.lit(2.0), -F.length("pattern"))).alias("kraft"), F.count("*").alias("n"))


def uniform_bits(size: int) -> int:
    """ceil(log2 size) for an explicit dictionary of that size."""
    return max(1, (size - 1).bit_length())


def huffman_lengths(counts: dict[str, int]) -> dict[str, int]:
    """Codeword lengths of an optimal prefix code; the alphabet is bounded by the dictionary size."""
    import heapq

    if len(counts) == 1:
        return dict.fromkeys(counts, 1)
    heap = [(n, i, (s,)) for i, (s, n) in enumerate(sorted(counts.items()))]
    heapq.heapify(heap)
    depth = dict.fromkeys(counts, 0)
    fresh = len(heap)
    while len(heap) > 1:
        (n1, _, a), (n2, _, b) = heapq.heappop(heap), heapq.heappop(heap)
        for s in (*a, *b):
            depth[s] += 1
        heapq.heappush(heap, (n1 + n2, fresh, a + b))
        fresh += 1
    return depth


def canonical_codewords(lengths: dict[str, int]) -> dict[str, str]:
    """Prefix-code patterns of given lengths, in order of length and symbol."""
    out, value, last = {}, 0, 0
    for s, n in sorted(lengths.items(), key=lambda x: (x[1], x[0])):
        value <<= n - last
        out[s], last = format(value, f"0{n}b"), n
        value += 1
    return out
