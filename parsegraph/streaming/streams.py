"""Arriving text: compress it quickly as it comes, keep per-conversation state, window and deduplicate; the batch job rewrites later."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..functions.codes import Code, get_code
from ..operators import kernels as K
from ..operators.engine import per_text
from ..operators.recompress import compress


def file_stream(spark: SparkSession, path: str, schema, files_per_trigger: int = 4) -> DataFrame:
    """A folder of Parquet files, or a single file (picked out of its folder), as a stream."""
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    reader = spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger)
    if not where.getFileSystem(spark._jsc.hadoopConfiguration()).getFileStatus(where).isDirectory():
        reader, path = reader.option("pathGlobFilter", where.getName()), where.getParent().toString()
    return reader.parquet(path)


def run_to_end(stream: DataFrame, path: str, checkpoint: str, mode: str = "append") -> None:
    """Process what is there and stop; the Parquet sink and the checkpoint make a restart exact."""
    stream.writeStream.format("parquet").outputMode(mode).option("path", path).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()


def ingest(stream: DataFrame, code: str | Code, path: str, checkpoint: str, method: str = "fly") -> None:
    """Blocks compressed on the fly in micro-batches: the same Arrow pass as in batch jobs."""
    run_to_end(compress(stream, code, method), path, checkpoint)


def _timed(events: DataFrame, delay: str) -> DataFrame:
    return events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", delay)


def _named(d: DataFrame) -> DataFrame:
    key = [c for c in d.columns if c.endswith("window")][0]
    return d.select(F.col(key)["start"].cast("timestamp_ntz").alias("window_start"), F.col(key)["end"].cast("timestamp_ntz").alias("window_end"), *[c for c in d.columns if c != key])


def _sized(grouped) -> DataFrame:
    """Sizes of the lines of a group joined by line breaks; sums only, so a crowded window is no load on one task."""
    size = F.sum(F.length(F.coalesce("props", F.lit(""))).cast("long")) + F.count("*") - 1
    return _named(grouped.agg(F.count("*").alias("n_events"), size.alias("n_chars")))


def windowed_sizes(events: DataFrame, width: str, slide: str | None = None, delay: str = "10 minutes") -> DataFrame:
    """Events and characters of tumbling or sliding windows over ts; late rows are dropped by the watermark."""
    return _sized(_timed(events, delay).groupBy(F.window("ts", width, slide or width)))


def session_sizes(events: DataFrame, gap: str, delay: str = "10 minutes") -> DataFrame:
    return _sized(_timed(events, delay).groupBy(F.session_window("ts", gap), "user_id"))


def windowed_text(events: DataFrame, width: str, slide: str | None = None, delay: str = "10 minutes", shards: int = 1) -> DataFrame:
    """The joined props of each window, in `shards` blocks by event: as many as keep a block of the busiest window small."""
    rows = F.array_sort(F.collect_list(F.struct("event_id", "props")))
    shard = F.pmod(F.xxhash64("event_id"), F.lit(shards)).cast("int").alias("shard")
    d = _timed(events, delay).groupBy(F.window("ts", width, slide or width), shard)
    d = _named(d.agg(F.count("*").alias("n_events"), F.array_join(F.transform(rows, lambda x: F.coalesce(x["props"], F.lit(""))), "\n").alias("text")))
    return d.select("window_start", "window_end", "shard", "n_events", F.length("text").cast("long").alias("n_chars"), "text")


def window_bits(windows: DataFrame, code: str | Code = "gamma", method: str = "optimal") -> DataFrame:
    """Sizes of windowed texts: (block_id = window start in microseconds, shard, n_chars, n_bits)."""
    d = windows.select(F.unix_micros(F.col("window_start").cast("timestamp")).alias("block_id"), "text", "shard")
    return per_text(d, lambda _, p: iter([(len(p.text), p.size(method)[0])]), "block_id long, n_chars long, n_bits long", code=get_code(code), keep=("shard",))


def append_compressor(turns: DataFrame, key: str, order: str, code: str | Code = "gamma", state_chars: int | None = None, timeout: str | None = None) -> DataFrame:
    """Each turn's new text as elements that may point into the last characters of the same conversation.

    Per key the state is the window's characters and the number of turns seen. Output: key, order, n_chars, n_bits, payload;
    turns of a key are taken in order within a micro-batch.
    """
    c = get_code(code)
    keep = state_chars or c.window

    def step(k, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        tail = state.get[0] if state.exists else b""
        rows = pd.concat(list(frames)).sort_values(order, kind="stable")
        out = []
        for o, text in zip(rows[order], rows["text"], strict=True):
            new = K.to_bytes(text or "")
            chosen = [(v, d, x) for v, d, x in _behind(tail, new, c)]
            data, n = K.write_bits(tail + new, chosen, c)
            out.append((k[0], o, len(new), n, data))
            tail = (tail + new)[-keep:]
        state.update((tail,))
        if timeout:
            state.setTimeoutDuration(timeout)
        yield pd.DataFrame(out, columns=[key, order, "n_chars", "n_bits", "payload"])

    kind = dict(turns.dtypes)
    mode = GroupStateTimeout.ProcessingTimeTimeout if timeout else GroupStateTimeout.NoTimeout
    return turns.groupBy(key).applyInPandasWithState(step, f"{key} {kind[key]}, {order} {kind[order]}, n_chars long, n_bits long, payload binary", "tail binary", "append", mode)


def _behind(tail: bytes, new: bytes, code: Code) -> list[tuple[int, int, int]]:
    """Greedy elements of `new` with sources in `tail` too; positions count from the start of tail + new."""
    t = tail + new
    prev = K.previous_same_key(K.key_array(t, "direct")).tolist()
    out, v = [], len(tail)
    while v < len(t):
        s = prev[v] if v < len(prev) else -1
        n = K.common_length(t, s, v) if s >= 0 and v - s <= code.window else 0
        n = n if n > 1 else 1
        out.append((v, v + n, v - s if n > 1 else 0))
        v += n
    return out


def read_appended(tail: bytes, payload: bytes, n_bits: int, code: Code) -> bytes:
    """The new text of one turn, given the characters before it."""
    head = [(i, i + 1, 0) for i in range(len(tail))]
    data, n = K.write_bits(tail, head, code)
    bits = "".join(format(b, "08b") for b in data)[:n] + "".join(format(b, "08b") for b in payload)[:n_bits]
    whole = int((bits or "0") + "0" * (-len(bits) % 8), 2).to_bytes((len(bits) + 7) // 8, "big") if bits else b""
    return K.read_elements(whole, len(bits), code)[0][len(tail) :]


def dedup(stream: DataFrame, ts: str, delay: str) -> DataFrame:
    """Repeated texts inside the watermark are dropped."""
    return stream.withColumn("_h", F.xxhash64("text")).withWatermark(ts, delay).dropDuplicatesWithinWatermark(["_h"]).drop("_h")


def enrich(stream: DataFrame, static: DataFrame, key: str) -> DataFrame:
    return stream.join(static, key, "left")
