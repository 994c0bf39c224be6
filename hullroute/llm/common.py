"""Small helpers that the operators of this package share."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Rows of a lookup side up to which it may be broadcast; beyond it the join shuffles both sides.
BROADCAST_ROWS = 200_000


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: the session's spark.checkpoint.dir.

    Only a local session may lack it (one machine, so its temp folder is shared).
    """
    base = spark.sparkContext.getConf().get("spark.checkpoint.dir", None)
    if base:
        return base.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("spark.checkpoint.dir is unset: name a folder that all executors share")
    return f"file://{tempfile.gettempdir()}/checkpoints"


def scratch(spark: SparkSession, tag: str) -> str:
    return f"{shared_dir(spark)}/{tag}-{uuid.uuid4().hex}"


def materialize(df: DataFrame, tag: str) -> DataFrame:
    """Write ``df`` to the shared folder and read it back: cuts the lineage, survives lost executors."""
    path = scratch(df.sparkSession, tag)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def let(value: Column, body) -> Column:
    """``body(value)`` with ``value`` computed once per row, kept as an object between the steps."""
    return F.transform(F.array(value), body)[0]


def _blocks(xs: Column) -> Column:
    count = F.ceil(F.size(xs) / BLOCK).cast("int")
    at = F.when(count > 0, F.sequence(F.lit(0), F.greatest(count, F.lit(1)) - 1)).otherwise(F.array().cast("array<int>"))
    return F.transform(at, lambda i: F.slice(xs, i * BLOCK + 1, F.lit(BLOCK)))


#: Entries per block of ``running`` and ``cut``.
BLOCK = 128


def running(values: Column, plus, zero: Column) -> Column:
    """Of each entry, ``plus`` over all entries before it (``zero`` for the first). ``plus`` is associative.

    An array can only grow by being copied, so the entries are taken in blocks and the blocks' totals once more in
    blocks: a million entries cost some 64 copied values each.
    """

    def within(block: Column, start: Column) -> Column:
        grow = lambda acc, x: F.concat(acc, F.array(plus(F.element_at(acc, -1), x)))
        return F.slice(F.aggregate(block, F.array(start), grow), 1, F.size(block))

    def total(block: Column) -> Column:
        return F.aggregate(block, zero, lambda acc, x: plus(acc, x))

    def joined(parts: Column, starts: Column) -> Column:
        return F.flatten(F.zip_with(parts, starts, within))

    def over(parts: Column) -> Column:
        wide = let(_blocks(F.transform(parts, total)), lambda bs: joined(bs, within(F.transform(bs, total), zero)))
        return joined(parts, wide)

    return let(values, lambda xs: let(_blocks(xs), over))


def cut(text: Column, spans: Column) -> Column:
    """The parts of ``text`` under ascending, disjoint (start, end). A substring is counted off from the text's
    beginning, so each block of spans first takes its own stretch of the text."""

    def part(block: Column) -> Column:
        low, high = block[0]["start"], F.element_at(block, -1)["end"]
        stretch = F.substring(text, low + 1, high - low)
        own = lambda t: F.transform(block, lambda x: F.substring(t, x["start"] - low + 1, x["end"] - x["start"]))
        return let(stretch, own)

    return let(spans, lambda xs: F.flatten(F.transform(_blocks(xs), part)))


def small(df: DataFrame, rows: int) -> DataFrame:
    """``df`` with a broadcast hint if its counted ``rows`` are within the bound."""
    return F.broadcast(df) if rows <= BROADCAST_ROWS else df


def open_fs(uri: str):
    """A pyarrow filesystem and the path in it, for any store that pyarrow can reach."""
    from pyarrow import fs

    return fs.FileSystem.from_uri(uri if "://" in uri or not uri.startswith("file:") else "file://" + uri[5:])
