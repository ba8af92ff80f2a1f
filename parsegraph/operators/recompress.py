"""Compressing, rewriting and reading stored blocks. One decoder reads what any method wrote."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql.types import StructType

from .. import schemas
from ..functions.codes import Code, get_code
from . import kernels as K
from ..sources.tables import spread
from .engine import GROUP_CHARS, Group, per_text


def compress(df: DataFrame, code: str | Code = "gamma", method: str = "fly", alphabet: str = "any", **options) -> DataFrame:
    """Stored blocks: payload, exact number of bits, characters, elements, code and method. Null texts give null payloads.
    Texts beyond Latin-1 are stored in an escaped form that the decoder recognises; n_chars then counts its bytes."""
    c = get_code(code)

    def rows(_, p):
        data, n, count = p.group.stored(method, **options)[p.at]
        yield c.name, method, len(p.t), n, count, data

    return per_text(df, rows, schemas.COMPRESSED, null_row=True, code=c, alphabet=alphabet)


#: Bits of stored blocks that a worker reads together.
GROUP_BITS = 1_000_000


def _over_payload(blocks: DataFrame, rows, schema: str) -> DataFrame:
    """Rows made from stored blocks that are read in groups: `rows` is given a code and, of some blocks, the payloads, their bits,
    the texts and the numbers of elements, and gives a tuple without the block id for each."""
    arrow = to_arrow_schema(StructType.fromDDL(schema))

    def batch(out) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array([r[k] for r in out], f.type) for k, f in enumerate(arrow)], schema=arrow)

    def run(batches):
        for b in batches:
            ids, names, sizes, data = (b.column(x).to_pylist() for x in ("block_id", "code", "n_bits", "payload"))
            yield batch([(i, *[None] * (len(arrow) - 1)) for i, x in zip(ids, data, strict=True) if x is None])
            there = [i for i, x in enumerate(data) if x is not None]
            while there:
                held, k = 0, 0
                while k < len(there) and names[there[k]] == names[there[0]] and (not k or held + sizes[there[k]] <= GROUP_BITS):
                    held, k = held + sizes[there[k]], k + 1
                some, there = there[:k], there[k:]
                code, payloads, bits = get_code(names[some[0]]), [data[i] for i in some], [sizes[i] for i in some]
                for lo, texts, counts in K.read_texts(payloads, bits, code, GROUP_CHARS):
                    own = slice(lo, lo + len(texts))
                    made = rows(code, payloads[own], bits[own], texts, counts)
                    yield batch([(ids[i], *row) for i, row in zip(some[own], made, strict=True)])

    return spread(blocks.select("block_id", "code", "n_bits", "payload")).mapInArrow(run, schema)


def decompress(blocks: DataFrame, alphabet: str = "any") -> DataFrame:
    """(block_id, text) of blocks written by any method."""
    return _over_payload(blocks, lambda code, data, bits, texts, counts: [(K.from_bytes(t, alphabet),) for t in texts], "block_id long, text string")


def recompress(blocks: DataFrame, method: str = "optimal") -> DataFrame:
    """Decode, find the cheapest cut and write it in the same code, in one pass; a block that would not shrink is kept."""

    def rows(code, data, bits, texts, counts):
        for x, n, t, old, (new, size, count) in zip(data, bits, texts, counts, Group(texts, code).stored(method), strict=True):
            if size >= n:
                yield code.name, "kept", len(t), n, old, x
            else:
                yield code.name, method, len(t), size, count, new

    return _over_payload(blocks, rows, schemas.COMPRESSED)


def roundtrip_report(df: DataFrame, *stored: DataFrame) -> DataFrame:
    """Blocks whose decoded text differs from the original, over any number of stored forms: no rows when all is well."""
    want = df.select("block_id", F.sha2("text", 256).alias("want"))
    bad = None
    for k, s in enumerate(stored):
        got = decompress(s).select("block_id", F.sha2("text", 256).alias("got"))
        d = want.join(got, "block_id", "full").where(~F.col("want").eqNullSafe(F.col("got"))).select("block_id", F.lit(k).alias("form"))
        bad = d if bad is None else bad.unionByName(d)
    return bad


def search(blocks: DataFrame, pattern: str) -> DataFrame:
    """Ids of stored blocks whose text holds a pattern, decoded while the query runs."""
    return decompress(blocks).where(F.col("text").contains(pattern)).select("block_id")
