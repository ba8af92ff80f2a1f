"""Helpers shared by the training-data operators."""

from __future__ import annotations

import ctypes
import gc
import os
from collections.abc import Callable, Iterator

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.tables import ensure_checkpoint_dir, shared_folder, spread, table

__all__ = ["KEPT", "alone", "carried", "cut", "ensure_checkpoint_dir", "no_threads", "others", "plan_bytes", "remembers", "restored", "spread", "table", "text_slices", "written"]

#: Bytes of text that a Python worker works on at once; longer texts are taken one by one.
BATCH_CHARS = 2_000_000


def cut(df: DataFrame) -> DataFrame:
    """Materialise in the shared checkpoint folder: a lost executor does not undo it."""
    ensure_checkpoint_dir(df.sparkSession)
    return df.checkpoint(eager=True)


def written(df: DataFrame, name: str) -> DataFrame:
    """The same for wide rows: a table in the shared folder, compressed, of which later plans read only the columns they need."""
    path = shared_folder(df.sparkSession, name)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


#: Name of the struct in which operators carry columns along, so that no name can clash with their own.
KEPT = "kept"


def carried(keep: tuple[str, ...]) -> list:
    """The columns named in `keep` as one struct, or nothing."""
    return [F.struct(*[F.col(f"`{c}`") for c in keep]).alias(KEPT)] if keep else []


def others(docs: DataFrame) -> tuple[str, ...]:
    return tuple(c for c in docs.columns if c not in ("doc_id", "text"))


def restored(df: DataFrame, columns: list[str]) -> DataFrame:
    """doc_id, text and the carried columns under their own names again."""
    return df.select(*[c if c in ("doc_id", "text") else F.col(KEPT)[c].alias(c) for c in columns])


def plan_bytes(df: DataFrame) -> int:
    """The optimizer's size estimate, no more than what its sources hold (joins multiply estimates), or the bytes of the text
    column where there is none; for numbers of groups only."""
    plan = df._jdf.queryExecution().optimizedPlan()
    leaves = plan.collectLeaves()
    size = min(int(plan.stats().sizeInBytes()), sum(int(leaves.apply(i).stats().sizeInBytes()) for i in range(leaves.size())))
    if size >= 1 << 60:
        size = df.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    return size


def text_slices(column: pa.Array, limit: int = BATCH_CHARS) -> Iterator[tuple[int, int, list]]:
    """Ranges of an Arrow column of at most `limit` bytes (a longer text is a range of its own), with their texts: only
    one range at a time becomes Python strings."""
    lo = held = 0
    for i, n in enumerate(pc.fill_null(pc.binary_length(column), 0).to_pylist()):
        if held and held + n > limit:
            yield lo, i, column[lo:i].to_pylist()
            lo, held = i, 0
        held += n
    if lo < len(column):
        yield lo, len(column), column[lo:].to_pylist()


def no_threads() -> None:
    """A Spark task owns one core: libraries must not start threads of their own."""
    os.environ["TOKENIZERS_PARALLELISM"] = "false"


#: What operators remember in this worker process from task to task (word tables, tokenizers): owner -> how to drop it.
_memories: dict[str, Callable[[], None]] = {}


def remembers(owner: str, drop: Callable[[], None]) -> None:
    _memories[owner] = drop


def alone(owner: str) -> None:
    """At the beginning of a task of `owner`: what other operators remember in this process is dropped and its memory given back,
    as one process serves stage after stage."""
    others_ = [x for x in _memories if x != owner]
    for x in others_:
        _memories.pop(x)()
    if others_:
        gc.collect()
        pa.default_memory_pool().release_unused()
        trim = getattr(ctypes.CDLL(None), "malloc_trim", None)  # of the GNU library only
        if trim:
            trim(0)
