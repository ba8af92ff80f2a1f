"""Functions for SQL users: sizes, encoding and decoding, and table functions for elements and edges."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import BinaryType, LongType, StringType, StructField, StructType

from ..operators import kernels as K
from ..operators.engine import Parsed
from .codes import LITERAL_BITS, get_code

_ENCODED = StructType([StructField("payload", BinaryType()), StructField("n_bits", LongType()), StructField("n_chars", LongType())])


@F.pandas_udf(LongType())
def pg_bits(text: pd.Series, code: pd.Series, method: pd.Series) -> pd.Series:
    """Bits of each text under a code and a method; null for null."""
    return pd.Series([None if t is None else Parsed(t, get_code(c)).size(m)[0] for t, c, m in zip(text, code, method, strict=True)], dtype="Int64")


@F.pandas_udf(_ENCODED)
def pg_encode(text: pd.Series, code: pd.Series, method: pd.Series) -> pd.DataFrame:
    out = []
    for t, c, m in zip(text, code, method, strict=True):
        if t is None:
            out.append((None, None, None))
        else:
            p = Parsed(t, get_code(c))
            data, n = K.write_bits(p.t, p.elements(m), p.code)
            out.append((data, n, len(p.t)))
    return pd.DataFrame(out, columns=["payload", "n_bits", "n_chars"]).astype({"n_bits": "Int64", "n_chars": "Int64"})


@F.pandas_udf(StringType())
def pg_decode(payload: pd.Series, n_bits: pd.Series, n_chars: pd.Series, code: pd.Series) -> pd.Series:
    def one(data, n, size, c):
        if data is None:
            return None
        raw = K.read_elements(bytes(data), int(n), get_code(c))[0]
        if len(raw) != size:
            raise ValueError("decoded length differs from n_chars")
        return K.from_bytes(raw)

    return pd.Series([one(*x) for x in zip(payload, n_bits, n_chars, code, strict=True)])


@F.pandas_udf(LongType())
def pg_group_bits(text: pd.Series) -> int:
    """Optimal size (second code) of all texts of a group as one block, in sorted order."""
    return Parsed("\n".join(sorted(x for x in text if x is not None)), get_code("gamma")).size("optimal")[0]


class Elements:
    """pg_elements(text, code): the elements of a cheapest parse."""

    def eval(self, text: str, code: str) -> Iterator[tuple]:
        if text is not None:
            p = Parsed(text, get_code(code))
            for i, (v, d, x) in enumerate(p.elements("optimal")):
                yield i + 1, v + 1, d + 1, x or None, LITERAL_BITS if d == v + 1 else p.code.pair_bits(x, d - v)


class Edges:
    """pg_edges(text, code, lean): candidate edges, or those that the filter leaves."""

    def eval(self, text: str, code: str, lean: bool) -> Iterator[tuple]:
        if text is not None:
            p = Parsed(text, get_code(code))
            edges = p.candidates()
            if lean:
                from ..plans.planner import choose_rule

                edges = K.general_filter(edges, len(p.t), choose_rule(p.code)).kept
            for v, out in enumerate(edges):
                for d, w in sorted(out.items()):
                    yield v + 1, d + 1, w


def register_all(spark: SparkSession) -> None:
    for name, f in (("pg_bits", pg_bits), ("pg_encode", pg_encode), ("pg_decode", pg_decode), ("pg_group_bits", pg_group_bits)):
        spark.udf.register(name, f)
    spark.udtf.register("pg_elements", F.udtf(Elements, returnType="seq int, src int, dst int, dist int, bits int"))
    spark.udtf.register("pg_edges", F.udtf(Edges, returnType="src int, dst int, bits int"))
