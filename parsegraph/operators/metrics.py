"""Size and graph measures over groups: integer sums first, percentages from those sums."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..sources.tables import ensure_checkpoint_dir


def saving(before: Column, after: Column) -> Column:
    """100 (1 - after / before), four decimals; null where there was nothing before."""
    return F.round(F.try_divide(100.0 * (before - after), before), 4)


def summarise(sizes: DataFrame, dims: list[str], mode: str = "group", pairs: tuple[tuple[str, str], ...] = (("fly", "optimal"), ("greedy", "optimal"))) -> DataFrame:
    """Totals of every bits_ column and savings, by group, rollup or cube of the dimensions."""
    grouped = {"group": sizes.groupBy, "rollup": sizes.rollup, "cube": sizes.cube}[mode](*dims)
    names = [c for c in sizes.columns if c.startswith("bits_")]
    d = grouped.agg(F.count("*").alias("n_blocks"), F.sum("n_chars").alias("n_chars"), *[F.sum(c).alias(c) for c in names])
    for a, b in pairs:
        if {f"bits_{a}", f"bits_{b}"} <= set(names):
            d = d.withColumn(f"saving_{b}_over_{a}_pct", saving(F.col(f"bits_{a}"), F.col(f"bits_{b}")))
    return d.withColumn("bits_per_char", F.round(F.col(names[-1]) / F.col("n_chars"), 4))


def compare(a: DataFrame, b: DataFrame, how: str = "inner") -> DataFrame:
    """Two methods' sizes side by side, with the difference."""
    x, y = a.select("block_id", F.col("n_bits").alias("bits_a")), b.select("block_id", F.col("n_bits").alias("bits_b"))
    return x.join(y, "block_id", how).withColumn("gap", F.col("bits_a") - F.col("bits_b"))


def topk(df: DataFrame, by: str, k: int, per: str | None = None) -> DataFrame:
    if per is None:
        return df.orderBy(F.desc(by), "block_id").limit(k)
    w = Window.partitionBy(per).orderBy(F.desc(by), "block_id")
    return df.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k)


def ranked(df: DataFrame, key: str, value: str) -> DataFrame:
    """rank, percent_rank and quartile of each row by falling value within its key, without a window over the key's rows:
    rows are counted by value first, so only distinct values (of a rounded measure) meet in a task. What makes the rows runs once:
    they are kept in the checkpoint folder, as they are read twice. Null values come last, null keys are a group."""
    ensure_checkpoint_dir(df.sparkSession)
    df = df.checkpoint(eager=True)
    counts = df.groupBy(key, value).agg(F.count("*").alias("_n"))
    w = Window.partitionBy(key).orderBy(F.desc(value))
    places = counts.select(F.col(key).alias("_key"), F.col(value).alias("_value"), (F.sum("_n").over(w) - F.col("_n") + 1).alias("rank"), F.sum("_n").over(Window.partitionBy(key)).alias("_total"))
    same = df[key].eqNullSafe(places["_key"]) & df[value].eqNullSafe(places["_value"])
    d = df.join(places, same).drop("_key", "_value")
    share = F.when(F.col("_total") > 1, (F.col("rank") - 1) / (F.col("_total") - 1)).otherwise(F.lit(0.0))
    return d.withColumn("percent_rank", share).withColumn("quartile", F.floor(4 * (F.col("rank") - 1) / F.col("_total")) + 1).drop("_total")


def pair_huffman(parse: DataFrame, most_length: int = 1024, escape_bits: int = 20) -> DataFrame:
    """Bits of a parse under static Huffman codes made from its own counts, one for literals and lengths and one for distances:
    (symbols, n_symbols, n, n_bits). Both alphabets are bounded: lengths from `most_length` on share one symbol and are
    followed by `escape_bits` plain bits, and distances are bounded by the code's window."""
    from ..functions.codes import huffman_lengths

    length = F.least("len", F.lit(most_length))
    first = F.when(F.col("dist").isNull(), F.concat(F.lit("c"), "chr")).otherwise(F.concat(F.lit("l"), length.cast("string")))
    kinds = {"first": parse.groupBy(first.alias("symbol")), "distance": parse.where("dist is not null").groupBy(F.col("dist").cast("string").alias("symbol"))}
    out = []
    for name, grouped in kinds.items():
        counts = {r.symbol: r.n for r in grouped.agg(F.count("*").alias("n")).collect()}
        bits = huffman_lengths(counts) if counts else {}
        more = escape_bits * counts.get(f"l{most_length}", 0) if name == "first" else 0
        out.append((name, len(counts), sum(counts.values()), sum(counts[s] * bits[s] for s in counts) + more))
    return parse.sparkSession.createDataFrame(out, "symbols string, n_symbols long, n long, n_bits long")


def gap_report(sizes: DataFrame, dims: list[str], worse: str = "greedy", better: str = "optimal") -> DataFrame:
    """Optimality gap by group: sum, largest, quantiles, and the share of blocks where there is none."""
    gap = F.col(f"bits_{worse}") - F.col(f"bits_{better}")
    d = sizes.where(gap.isNotNull()).groupBy(*dims)
    return d.agg(
        F.count("*").alias("n_blocks"), F.sum(gap).alias("gap_bits"), F.max(gap).alias("largest_gap"), F.percentile(gap, 0.5).alias("gap_median"), F.percentile(gap, 0.9).alias("gap_90"),
        F.round(F.avg((gap == 0).cast("double")), 6).alias("share_already_optimal"), F.bool_and(gap >= 0).alias("never_worse"),
    )


def element_histogram(parse: DataFrame, code) -> DataFrame:
    """Counts and bits of literals and of pairs by offset class and length."""
    from ..functions.codes import get_code

    kind = F.when(F.col("dist").isNull(), F.lit(0))
    for k, c in enumerate(get_code(code).classes):
        kind = kind.when(F.col("dist") <= c.last, F.lit(k + 1))
    return parse.groupBy(kind.alias("offset_class"), "len").agg(F.count("*").alias("n"), F.sum(F.col("bits").cast("long")).alias("bits"))


def ngram_cardinality(df: DataFrame, gram: int = 2) -> DataFrame:
    """Distinct substrings of a length, exact and estimated."""
    from .dictionary import count_substrings

    d = count_substrings(df, gram, gram).withColumnRenamed("phrase", "g")
    return d.agg(F.count_distinct("g").alias("n_exact"), F.approx_count_distinct("g", 0.01).alias("n_estimate"))


def pivot_by_code(sizes: DataFrame, methods: tuple[str, ...], codes: tuple[str, ...]) -> DataFrame:
    """Total bits by method (rows) and code (columns), from columns bits_<method>_<code>: fixed against variable codes."""
    totals = sizes.agg(*[F.sum(f"bits_{m}_{c}").alias(f"bits_{m}_{c}") for m in methods for c in codes])
    rows = [F.struct(F.lit(m).alias("method"), *[F.col(f"bits_{m}_{c}").alias(c) for c in codes]) for m in methods]
    return totals.select(F.explode(F.array(*rows)).alias("row")).select("row.*")
