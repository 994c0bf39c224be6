"""Shards by jump consistent hashing: a key and the shard count give the shard, with no table of rings.

One more shard takes rows from the others into itself and moves no other row. Slots number the rows of each
shard from 0 in ascending key order without gaps; they come from counts per range of (shard, key), so no task
holds a whole shard.

Nulls and edge cases: a null key hashes as key 0 and sorts first; a null text has size 1 and the checksum of
no bytes; repeated rows each take a slot of their own; an empty table gives an empty result; ``assign`` keeps
all columns and fails with a clear error if an output name is taken.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import materialize

#: Fixed value: the multiplier of the published linear congruential step.
STEP = 2862933555777941757


def jump(keys: np.ndarray, shards: int) -> np.ndarray:
    """Shard of each 64-bit key."""
    if shards < 1:
        raise ValueError("at least one shard")
    state = keys.astype(np.uint64)
    at, ahead = np.full(len(state), -1, np.int64), np.zeros(len(state), np.int64)
    live = np.arange(len(state))
    while len(live):
        at[live] = ahead[live]
        state[live] = state[live] * np.uint64(STEP) + np.uint64(1)
        ahead[live] = ((at[live] + 1) * (float(1 << 31) / ((state[live] >> np.uint64(33)) + np.uint64(1)).astype(np.float64))).astype(np.int64)
        live = live[ahead[live] < shards]
    return at.astype(np.int32)


def jump_udf(shards: int):
    @F.arrow_udf("int")
    def shard(key: pa.Array) -> pa.Array:
        return pa.array(jump(key.fill_null(0).to_numpy(zero_copy_only=False).astype(np.int64).view(np.uint64), shards))

    return shard


def assign(df: DataFrame, key: str, shards: int, name: str = "shard") -> DataFrame:
    """``df`` with the shard of each row; no shuffle."""
    if name in df.columns:
        raise ValueError(f"column {name} is taken")
    return df.withColumn(name, jump_udf(shards)(F.col(key).cast("long")))


def with_slots(rows: DataFrame, key: str) -> DataFrame:
    """Narrow rows with ``shard`` get ``slot``. Two steps: number within ranges, then add each range's start."""
    ordered = rows.repartitionByRange("shard", F.col(key)).sortWithinPartitions("shard", key)

    def number(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        part, seen = TaskContext.get().partitionId(), {}
        for b in batches:
            shard = b.column("shard").to_numpy(zero_copy_only=False)
            local = np.empty(len(shard), np.int64)
            for s in np.unique(shard):
                where = np.flatnonzero(shard == s)
                local[where] = np.arange(len(where)) + seen.get(s, 0)
                seen[s] = seen.get(s, 0) + len(where)
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(np.full(len(shard), part, np.int32)), pa.array(local)], [*b.schema.names, "part", "local"])

    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in rows.schema)
    stored = materialize(ordered.mapInArrow(number, f"{schema}, part int, local long"), "slots")
    ends = stored.groupBy("shard", "part").agg(F.count(F.lit(1)).alias("n"))
    before = Window.partitionBy("shard").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    starts = ends.select("shard", "part", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("start"))
    # ranges are sorted by shard first: partitions + shards rows at most
    return stored.join(F.broadcast(starts), ["shard", "part"]).select(*rows.columns, (F.col("start") + F.col("local")).alias("slot"))


def shard_documents(docs: DataFrame, shards: int) -> DataFrame:
    """doc_id, size, text_crc32, law, shard, slot, grown_shard."""
    sized = docs.select("doc_id", (F.coalesce(F.octet_length("text"), F.lit(0)) + 1).cast("long").alias("size"), F.crc32(F.coalesce(F.encode("text", "utf-8"), F.lit(b""))).alias("text_crc32"))
    placed = assign(assign(sized, "doc_id", shards), "doc_id", shards + 1, "grown_shard")
    # a stored narrow table: the sampling of the range sort must not read the texts again
    return with_slots(materialize(placed, "shards"), "doc_id").select("doc_id", "size", "text_crc32", F.lit("key").alias("law"), "shard", "slot", "grown_shard")


def write_shards(docs: DataFrame, shards: int, path: str) -> None:
    """The documents as Parquet, a folder per shard."""
    assign(docs, "doc_id", shards).write.partitionBy("shard").parquet(path)
