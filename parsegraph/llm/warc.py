"""WARC records and a Merkle fixity audit of replicas.

Records are laid out in segments (one WARC file each) of a bounded number of records, in id order; a leaf is the SHA-256
of a record's bytes together with its offset range. Inner nodes hash up to ``fanout`` neighbouring children in order;
segment roots are combined in the same way up to one root. An audit compares roots and then, level by level, only
the children of nodes that differ, so an intact replica costs one comparison and a damaged one a path for each damage.

Defined cases: a null html is an empty body; a null url is empty; rows without page_id form segments -1, -2, ... by their digests; repeated rows are
records each, ordered by their bytes' digest; an empty table has no nodes.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import cut

FANOUT = 16
SEGMENT_ROWS = 1024
#: Records without an id are spread over so many segments, numbered from -1 down, by their digest.
LOOSE_SEGMENTS = 4096
_BREAK = "\r\n"


def record_text(page_id: Column, url: Column, html: Column) -> Column:
    """A WARC/1.0 response-like record without its closing two line breaks."""
    body = F.coalesce(html, F.lit(""))
    lines = [F.lit("WARC/1.0"), F.lit("WARC-Type: resource"), F.concat(F.lit("WARC-Record-ID: <urn:page:"), F.coalesce(page_id.cast("string"), F.lit("")), F.lit(">")), F.concat(F.lit("WARC-Target-URI: "), F.coalesce(url, F.lit(""))), F.lit("Content-Type: text/html"), F.concat(F.lit("Content-Length: "), F.octet_length(body).cast("string"))]
    return F.concat(F.concat_ws(_BREAK, *lines), F.lit(_BREAK * 2), body)


def write_warc(pages: DataFrame, path: str) -> None:
    """One or more WARC files: each record ends with two line breaks."""
    pages.select(record_text(F.col("page_id"), F.col("url"), F.col("html")).alias("value")).write.mode("overwrite").option("lineSep", _BREAK * 2).text(path)


def read_warc(spark: SparkSession, path: str) -> DataFrame:
    """file, offset, length, target_uri, payload of each record; lengths come from the headers, so bodies may hold any bytes."""
    import pyarrow as pa

    def parse(batches):
        for b in batches:
            out: dict[str, list] = {"file": [], "offset": [], "length": [], "target_uri": [], "payload": []}
            for name, data in zip(b.column("path").to_pylist(), b.column("content").to_pylist(), strict=True):
                at = 0
                while at < len(data):
                    top = data.index(b"\r\n\r\n", at)
                    head = dict(x.split(b": ", 1) for x in data[at:top].split(b"\r\n")[1:])
                    n = int(head[b"Content-Length"])
                    for k, v in zip(out, (name, at, top + 4 + n - at, head[b"WARC-Target-URI"].decode(), data[top + 4 : top + 4 + n]), strict=True):
                        out[k].append(v)
                    at = top + 8 + n
            yield pa.RecordBatch.from_pydict(out, schema=pa.schema([("file", pa.string()), ("offset", pa.int64()), ("length", pa.int64()), ("target_uri", pa.string()), ("payload", pa.binary())]))

    files = spark.read.format("binaryFile").option("pathGlobFilter", "*.txt").load(path).select("path", "content")
    return files.mapInArrow(parse, "file string, offset long, length long, target_uri string, payload binary")


def leaves(pages: DataFrame, segment_rows: int = SEGMENT_ROWS) -> DataFrame:
    """page_id, segment, leaf (place in its segment), offset, length, digest (hex)."""
    d = pages.select("page_id", record_text(F.col("page_id"), F.col("url"), F.col("html")).alias("r"))
    loose = -1 - F.pmod(F.conv(F.substring("digest", 1, 8), 16, 10).cast("long"), F.lit(LOOSE_SEGMENTS))
    d = d.select("page_id", F.octet_length("r").alias("n"), F.sha2("r", 256).alias("digest"))
    d = d.select("page_id", F.coalesce(F.expr(f"page_id div {segment_rows}"), loose).cast("long").alias("segment"), (F.col("n") + 4).cast("long").alias("length"), "digest")
    w = Window.partitionBy("segment").orderBy("page_id", "digest")
    return d.select("page_id", "segment", (F.row_number().over(w) - 1).cast("long").alias("leaf"), (F.sum("length").over(w.rowsBetween(Window.unboundedPreceding, 0)) - F.col("length")).alias("offset"), "length", "digest")


@dataclass
class Tree:
    """inside: levels of nodes (segment, node, lo, hi, digest), leaves first, ending in one root a segment;
    above: levels (node, digest) over the segment roots, where node is segment + LOOSE_SEGMENTS, ending in the root of all."""

    inside: list[DataFrame]
    above: list[DataFrame]


def _heights(leaf_rows: DataFrame, fanout: int) -> tuple[int, int]:
    def height(most: int) -> int:
        n = 0
        while most > 0:
            most //= fanout
            n += 1
        return n

    r = leaf_rows.agg(F.max("leaf").alias("leaf"), F.max("segment").alias("segment")).first()
    return height(r.leaf or 0), height((r.segment if r.segment is not None else -1) + LOOSE_SEGMENTS)


def tree(leaf_rows: DataFrame, fanout: int = FANOUT, heights: tuple[int, int] | None = None) -> Tree:
    in_height, above_height = heights or _heights(leaf_rows, fanout)
    bound = F.sha2(F.concat_ws(":", "offset", "length", "digest"), 256)
    inside = [cut(leaf_rows.select("segment", F.col("leaf").alias("node"), F.col("offset").alias("lo"), (F.col("offset") + F.col("length")).alias("hi"), bound.alias("digest")))]
    # at most `fanout` children meet in a node, so the collected list is bounded
    joined = F.sha2(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("node", "digest"))), lambda x: x["digest"]), ""), 256).alias("digest")
    parent = F.floor(F.col("node") / fanout).alias("node")
    for _ in range(in_height):
        inside.append(cut(inside[-1].groupBy("segment", parent).agg(F.min("lo").alias("lo"), F.max("hi").alias("hi"), joined)))
    above = [cut(inside[-1].select((F.col("segment") + LOOSE_SEGMENTS).alias("node"), "digest"))]
    for _ in range(above_height):
        above.append(cut(above[-1].groupBy(parent).agg(joined)))
    return Tree(inside, above)


def audit(ours: DataFrame, theirs: DataFrame, fanout: int = FANOUT) -> tuple[DataFrame, list[int]]:
    """Leaves (segment, leaf) that differ or are missing on one side, and how many nodes each level compared, root first."""
    heights = tuple(map(max, _heights(ours, fanout), _heights(theirs, fanout)))
    a, b = tree(ours, fanout, heights), tree(theirs, fanout, heights)
    compared: list[int] = []

    def differ(x: DataFrame, y: DataFrame, keys: list[str], under: DataFrame | None, up: list) -> DataFrame:
        x, y = x.select(*keys, "digest"), y.select(*keys, F.col("digest").alias("other"))
        if under is not None:  # children of differing nodes only
            x, y = (t.select("*", *up).join(under, under.columns, "left_semi").select(t.columns) for t in (x, y))
        both = cut(x.join(y, keys, "full").select(*keys, F.col("digest").eqNullSafe(F.col("other")).alias("same")))
        compared.append(both.count())
        return both.where("not same").select(*keys)

    parent = F.floor(F.col("node") / fanout).alias("up")
    bad = None
    for x, y in zip(reversed(a.above), reversed(b.above), strict=True):
        bad = differ(x, y, ["node"], bad and bad.toDF("up"), [parent])
    bad = bad.select((F.col("node") - LOOSE_SEGMENTS).alias("up"))
    for k, (x, y) in enumerate(zip(reversed(a.inside), reversed(b.inside), strict=True)):
        if k == 0:
            bad = differ(x, y, ["segment", "node"], bad, [F.col("segment").alias("up")])
        else:
            bad = differ(x, y, ["segment", "node"], bad.toDF("segment", "up"), [parent])
    return bad.toDF("segment", "leaf"), compared
