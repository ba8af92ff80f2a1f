"""Explicit dictionaries: building them, coding them, and parsing with them.

A dictionary is a small frame (phrase, rank, bits). It is broadcast only after a check of its size; a larger one is
refused by `collect_dictionary`, and `dict_edges` then works by a shuffle join.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql.types import StructType

from .. import schemas
from ..functions.codes import canonical_codewords, huffman_lengths, uniform_bits
from . import kernels as K
from ..sources.tables import spread
from .engine import GROUP_CHARS, text_groups

MOST_PHRASES = 65_536


def _substrings(chars, k: int):
    """(src, phrase) of every substring of k characters, from the array of characters."""
    every = F.transform(F.sequence(F.lit(1), F.greatest(F.size(chars) - k + 1, F.lit(1))), lambda i: F.struct(i.alias("src"), F.array_join(F.slice(chars, i, k), "").alias("phrase")))
    return F.filter(every, lambda x: F.length(x["phrase"]) == k)


#: Characters that a worker counts at once.
COUNT_CHARS = 1_000_000


def count_substrings(df: DataFrame, max_len: int, least: int = 1) -> DataFrame:
    """(phrase, n): counted in the tasks, a bounded number of texts and of substrings at a time, then summed by phrase."""

    def run(batches):
        held = K.GramCounts(max_len, least)

        def full() -> pa.RecordBatch:
            words, counts = held.take()
            return pa.RecordBatch.from_arrays([pa.array(words, pa.string()), pa.array(counts, pa.int64())], names=["phrase", "n"])

        for b in batches:
            texts = b.column("text").to_pylist()
            for lo, hi in text_groups(texts, COUNT_CHARS):
                if held.add(texts[lo:hi]):
                    yield full()
        yield full()

    return spread(df.select("text")).mapInArrow(run, "phrase string, n long").groupBy("phrase").agg(F.sum("n").alias("n"))


def build_dictionary(df: DataFrame, max_len: int = 4, size: int = 256, min_count: int = 2) -> DataFrame:
    """The `size` most frequent substrings of 2..max_len characters, and every single character: (phrase, rank, n).

    Counts are combined in the tasks before they are shuffled; single characters come last in rank.
    """
    # lengths are taken as an aggregate, so that both branches below read one and the same shuffle of one count
    counts = count_substrings(df, max_len).groupBy("phrase").agg(F.max("n").alias("n"), F.max(F.length("phrase")).alias("len"))
    top = counts.where((F.col("len") >= 2) & (F.col("n") >= min_count)).orderBy(F.desc("n"), "phrase").limit(size).withColumn("late", F.lit(0))
    singles = counts.where(F.col("len") == 1).withColumn("late", F.lit(1))
    w = Window.partitionBy(F.lit(0)).orderBy("late", F.desc("n"), "phrase")  # at most `size` and the alphabet
    return top.unionByName(singles).select("phrase", F.row_number().over(w).alias("rank"), "n")


def settled(dictionary: DataFrame) -> DataFrame:
    """The same dictionary as rows of its own, so that what is asked of it does not count the texts again; MOST_PHRASES at most."""
    rows = dictionary.limit(MOST_PHRASES + 1).collect()
    if len(rows) > MOST_PHRASES:
        raise ValueError(f"more than {MOST_PHRASES} phrases")
    return dictionary.sparkSession.createDataFrame(rows, dictionary.schema)


def with_uniform_code(dictionary: DataFrame) -> DataFrame:
    bits = uniform_bits(dictionary.count())
    return dictionary.withColumn("bits", F.lit(bits))


def with_table_code(dictionary: DataFrame, bits: dict[str, int]) -> DataFrame:
    table = dictionary.sparkSession.createDataFrame(list(bits.items()), "phrase string, bits int")
    return dictionary.join(table, "phrase")


def with_huffman_code(dictionary: DataFrame) -> DataFrame:
    """(.., bits, code): a static prefix code from the counts; the tree is built on the driver for a bounded dictionary."""
    rows = dictionary.select("phrase", "n").limit(MOST_PHRASES + 1).collect()
    if len(rows) > MOST_PHRASES:
        raise ValueError(f"more than {MOST_PHRASES} phrases")
    lengths = huffman_lengths({r.phrase: r.n for r in rows})
    words = canonical_codewords(lengths)
    table = dictionary.sparkSession.createDataFrame([(p, lengths[p], words[p]) for p in lengths], "phrase string, bits int, code string")
    return dictionary.join(table, "phrase")


def collect_dictionary(dictionary: DataFrame) -> list[tuple[str, int, int]]:
    rows = dictionary.select("phrase", "rank", "bits").limit(MOST_PHRASES + 1).collect()
    if len(rows) > MOST_PHRASES:
        raise ValueError(f"more than {MOST_PHRASES} phrases: use dict_edges and the relational path")
    return [(r.phrase, r["rank"], r.bits) for r in rows]


def dict_edges(df: DataFrame, dictionary: DataFrame) -> DataFrame:
    """(block_id, src, dst, bits) by an equi-join on the substring; the optimizer broadcasts a small dictionary."""
    sizes = [r[0] for r in dictionary.select(F.length("phrase")).distinct().collect()]
    chars = F.col("chars")
    starts = F.flatten(F.array(*[_substrings(chars, k) for k in sorted(sizes)]))
    d = df.where("length(text) > 0").select("block_id", F.filter(F.split("text", ""), lambda x: x != "").alias("chars")).select("block_id", F.explode(starts).alias("e")).select("block_id", "e.src", "e.phrase")
    return d.join(dictionary.select("phrase", "bits"), "phrase").select("block_id", F.col("src").cast("int").alias("src"), (F.col("src") + F.length("phrase")).cast("int").alias("dst"), F.col("bits").cast("int").alias("bits"))


def dict_bits(df: DataFrame, dictionary: DataFrame, methods: tuple[str, ...] = ("optimal",), k: int = 2) -> DataFrame:
    """(block_id, method, n_bits, n_elements). Methods: first, best_of, all (longest), cheapest, optimal, filtered, fewest;
    best_of:3 is best_of with a k of its own.

    A text that cannot be cut into phrases has null sizes. Texts are taken in groups, which share the work on arrays.
    """
    shared = df.sparkSession.sparkContext.broadcast(collect_dictionary(dictionary))  # MOST_PHRASES at most
    arrow = to_arrow_schema(StructType.fromDDL(schemas.EXPLICIT))

    def run(batches):
        words = K.PhraseArrays(shared.value)
        plain = K.Phrases(shared.value) if "filtered" in methods else None
        for b in batches:
            texts = b.column("text").to_pylist()
            for lo, hi in text_groups(texts, 4 * GROUP_CHARS // max(4, len(words.sizes))):
                some = [i for i in range(lo, hi) if texts[i] is not None]
                if not some:
                    continue
                row = words.row([texts[i] for i in some])
                kinds = tuple({m == "fewest" for m in methods if m in ("optimal", "fewest")})
                cuts = dict(zip(kinds, row.paths(kinds), strict=True)) if kinds else {}
                ids = b.column("block_id").take(pa.array(some, pa.int64()))
                for m in methods:
                    name, _, own = m.partition(":")
                    if name == "filtered":
                        bits, n, ok = _filtered(plain, [texts[i] for i in some])
                    elif name in ("optimal", "fewest"):
                        bits, n, ok = cuts[name == "fewest"]
                    else:
                        bits, n, ok = row.walk(name, int(own) if own else k)
                    yield pa.RecordBatch.from_arrays([ids, pa.array([m] * len(some), pa.string()), pa.array(bits, pa.int64(), mask=~ok), pa.array(n, pa.int64(), mask=~ok)], schema=arrow)

    return spread(df.select("block_id", "text")).mapInArrow(run, schemas.EXPLICIT)


def _filtered(phrases: K.Phrases, texts: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The cheapest cut over the edges that the sequential filter keeps, text by text."""
    w = np.array([K.acyclic_path(K.general_filter(phrases.edges(t), len(t), "guarded").kept, len(t))[0][-1] for t in texts], np.int64)
    return w // K.ONE, w % K.ONE, w < K.INF
