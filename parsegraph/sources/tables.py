"""Reading tables and text blocks, and the shared folder for what must outlive an executor."""

from __future__ import annotations

import importlib.util
import os
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir.rstrip('/')}/{name}.parquet")


def ensure_checkpoint_dir(spark: SparkSession) -> str:
    """The session's shared checkpoint folder; only where none is set (tests) a temporary one."""
    sc = spark.sparkContext
    if sc.getCheckpointDir() is None:
        given = spark.conf.get("spark.checkpoint.dir", None)
        if given is None and not sc.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        sc.setCheckpointDir(given or tempfile.mkdtemp(prefix="parsegraph-"))
    return sc.getCheckpointDir()


_shipped: set[str] = set()


def ship_package(spark: SparkSession) -> None:
    """Give the workers this package if they cannot import it already; once for each application."""
    sc = spark.sparkContext
    if sc.applicationId in _shipped:
        return
    package = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
    name = os.path.basename(package)
    if not sc.parallelize([name], 1).map(importlib.util.find_spec).map(bool).first():
        zipped = shutil.make_archive(os.path.join(tempfile.mkdtemp(), name), "zip", os.path.dirname(package), name)
        sc.addPyFile(zipped)
    _shipped.add(sc.applicationId)


def spread(df: DataFrame) -> DataFrame:
    """Deal a scan of fewer splits than cores over the cores; streams, larger scans and what comes from a shuffle are left alone."""
    if df.isStreaming or "Exchange" in (plan := df._jdf.queryExecution().executedPlan().toString()) or "AdaptiveSparkPlan" in plan:
        return df  # asking a shuffled plan for its partitions would run it
    cores = df.sparkSession.sparkContext.defaultParallelism
    return df.repartition(cores) if df.rdd.getNumPartitions() < cores else df


def shared_folder(spark: SparkSession, name: str) -> str:
    return os.path.join(ensure_checkpoint_dir(spark), f"{name}-{uuid.uuid4().hex}")


def read_blocks(spark: SparkSession, path: str, fmt: str = "parquet", id_col: str = "block_id", text_col: str = "text", attrs: tuple[str, ...] = (), schema: str | None = None) -> DataFrame:
    """block_id, text and chosen attributes; only these columns reach the scan."""
    reader = spark.read.schema(schema) if schema else spark.read
    if fmt == "text":
        whole = spark.read.option("wholetext", True).text(path)
        return whole.select(F.xxhash64(F.input_file_name()).alias("block_id"), F.col("value").alias("text"))
    if fmt == "csv":
        reader = reader.option("header", True)
    df = reader.format(fmt).load(path)
    return df.select(F.col(id_col).cast("long").alias("block_id"), F.col(text_col).alias("text"), *attrs)


def blocks(df: DataFrame, id_col: str, text_col: str = "text", attrs: tuple[str, ...] = ()) -> DataFrame:
    return df.select(F.col(id_col).cast("long").alias("block_id"), F.col(text_col).alias("text"), *attrs)


def pack_rows(df: DataFrame, keys: list[str], order: str, text_cols: list[str], span: int = 256) -> DataFrame:
    """Short rows of each key joined into blocks: (keys, part, text). A block takes the rows whose `order` (a whole number
    that tells rows apart) lies in one range of `span`, so no key, however frequent, brings more rows than that together."""
    line = F.concat_ws(" ", *[F.coalesce(F.col(c).cast("string"), F.lit("")) for c in text_cols])
    d = df.select(*keys, order, F.floor(F.col(order) / span).cast("long").alias("part"), line.alias("_line"))
    rows = F.array_sort(F.collect_list(F.struct(order, "_line")))
    return d.groupBy(*keys, "part").agg(F.array_join(F.transform(rows, lambda x: x["_line"]), "\n").alias("text"))


def sample_blocks(df: DataFrame, fraction: float, seed: int = 7) -> DataFrame:
    """A sample that does not depend on the partitioning."""
    return df.where(F.pmod(F.xxhash64("block_id", F.lit(seed)), F.lit(1_000_000)) < int(fraction * 1_000_000))


def prefix(df: DataFrame, k: int) -> DataFrame:
    return df.withColumn("text", F.substring("text", 1, k))


def balance(df: DataFrame, parts: int) -> DataFrame:
    """Even out blocks over partitions by a hash of the block, so that long ones do not stay with their neighbours."""
    return df.repartition(parts, F.xxhash64("block_id", F.length("text")))


def split_blocks(df: DataFrame, chunk: int, halo: int) -> DataFrame:
    """(block_id, part, text, skip): pieces of `chunk` characters with up to `halo` characters before them as sources."""
    n = F.greatest(F.ceil(F.length("text") / chunk), F.lit(1)).cast("int")
    d = df.where("text is not null").select("block_id", "text", F.explode(F.sequence(F.lit(0), n - 1)).alias("part"))
    skip = F.least(F.lit(halo), F.col("part") * chunk).cast("int")
    return d.select("block_id", "part", F.expr(f"substring(text, part * {chunk} - least({halo}, part * {chunk}) + 1, {chunk} + least({halo}, part * {chunk}))").alias("text"), skip.alias("skip"))


def save_bucketed(df: DataFrame, name: str, buckets: int = 64, key: str = "block_id") -> None:
    """Stored blocks as a table bucketed by block, so that joins of two such tables on the block need no shuffle."""
    df.write.mode("overwrite").format("parquet").bucketBy(buckets, key).sortBy(key).saveAsTable(name)


def write_blocks(df: DataFrame, path: str, partition_by: tuple[str, ...] = ("code",), mode: str = "overwrite") -> None:
    """The compressed-block store: payloads are dense already, so they are not compressed again."""
    df.write.mode(mode).option("compression", "none").partitionBy(*partition_by).parquet(path)


def load_blocks(spark: SparkSession, path: str, columns: tuple[str, ...] | None = None) -> DataFrame:
    """Stored blocks; asking for sizes only leaves the payload column unread."""
    df = spark.read.parquet(path)
    return df.select(*columns) if columns else df
