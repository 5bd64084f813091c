"""Shards by jump consistent hashing of a stable key.

The key's 64-bit state is stepped through a linear congruential sequence; each step jumps ahead to the
next shard count at which the key would move, until that passes the number of shards. No ring, no table:
the key and the shard count decide, and one more shard only takes keys into itself.

Slots number a shard's rows from 0 without gaps. The narrow rows (no text) are written once with their
place in the scan; a row's slot is its shard's count in earlier scan partitions plus its rank in its own,
so the largest group one task holds is one scan partition's share of a shard, whatever keys repeat.

A null key hashes as 0 with all other null keys; a null text has size 16 and crc32 0. Repeated rows get
slots of their own. An empty table gives no rows.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .runtime import Stage, pick

_STEP = np.uint64(2862933555777941757)  # fixed value: the multiplier of jump hashing


def jump_hash(keys: np.ndarray, shards: int) -> np.ndarray:
    """Shard of each 64-bit key, for all keys at once."""
    state = keys.astype(np.uint64)
    at, ahead = np.full(len(state), -1, dtype=np.int64), np.zeros(len(state), dtype=np.int64)
    live = np.arange(len(state))
    while len(live):
        at[live] = ahead[live]
        moved = state[live] * _STEP + np.uint64(1)
        state[live] = moved
        draw = (moved >> np.uint64(33)).astype(np.float64) + 1.0
        ahead[live] = ((at[live] + 1) * (float(1 << 31) / draw)).astype(np.int64)
        live = live[ahead[live] < shards]
    return at


def shard_of(key, shards: int):
    """Column of shard numbers for a long column."""

    @F.pandas_udf("int")
    def run(values: pd.Series) -> pd.Series:
        return pd.Series(jump_hash(values.to_numpy(dtype=np.int64).view(np.uint64), shards).astype(np.int32))

    return run(F.coalesce(key.cast("long"), F.lit(0)))


def assign_shards(docs: DataFrame, shards: int = 40, *, key: str = "doc_id", text: str = "text") -> DataFrame:
    """doc_id, size, text_crc32, law, shard, slot, grown_shard of each row."""
    stage = Stage(docs.sparkSession, "shards")
    body = F.coalesce(F.col(text).cast("string"), F.lit(""))
    narrow = pick(docs, key, text).select(F.col(key).cast("long").alias("doc_id"), (F.octet_length(body).cast("long") + 16).alias("size"), F.crc32(F.encode(body, "UTF-8")).alias("text_crc32"), F.monotonically_increasing_id().alias("place"))
    placed = narrow.withColumns({"shard": shard_of(F.col("doc_id"), shards), "grown_shard": shard_of(F.col("doc_id"), shards + 1)})
    placed = stage.put(placed, "placed").withColumn("part", F.shiftright("place", 33))
    counts = placed.groupBy("shard", "part").agg(F.count("*").alias("n"))
    before = Window.partitionBy("shard").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    offsets = counts.select("shard", "part", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("before"))
    rank = F.row_number().over(Window.partitionBy("shard", "part").orderBy("place")) - 1
    numbered = placed.withColumn("rank", rank).join(offsets, ["shard", "part"])
    return numbered.select("doc_id", "size", "text_crc32", F.lit("key").alias("law"), "shard", (F.col("before") + F.col("rank")).cast("long").alias("slot"), "grown_shard")
