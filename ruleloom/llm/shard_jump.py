"""Sharding by jump consistent hashing: a stable key and the number of shards decide, no ring table is kept.

Growing from n to n+1 shards takes a share of 1/(n+1) of the keys, and only into the new shard.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import numbered, text_or_empty, utf8_bytes

# The multiplier of the published 64-bit congruential generator of jump consistent hashing,
# and an odd multiplier that scatters keys over blocks independently of it.
JUMP_MULTIPLIER = 2862933555777941757
BLOCK_MULTIPLIER = 11400714819323198485
BLOCK_BITS = 12


def jump_buckets(keys: np.ndarray, buckets: int) -> np.ndarray:
    """Bucket of each unsigned 64-bit key; loops once per jump, over all keys that still jump."""
    state = keys.astype(np.uint64, copy=True)
    at = np.zeros(len(state), dtype=np.int64)
    live = np.arange(len(state))
    here = np.full(len(state), -1, dtype=np.int64)
    nxt = np.zeros(len(state), dtype=np.int64)
    with np.errstate(over="ignore"):
        while len(live):
            here[live] = nxt[live]
            at[live] = here[live]
            state[live] = state[live] * np.uint64(JUMP_MULTIPLIER) + np.uint64(1)
            span = np.float64(1 << 31) / ((state[live] >> np.uint64(33)).astype(np.float64) + 1.0)
            nxt[live] = ((here[live] + 1).astype(np.float64) * span).astype(np.int64)
            live = live[nxt[live] < buckets]
    return at.astype(np.int32)


def _placer(shards: int):
    @F.pandas_udf("shard int, grown_shard int, block int")
    def place(keys: pd.Series) -> pd.DataFrame:
        k = keys.fillna(0).astype("int64").to_numpy().view(np.uint64)
        with np.errstate(over="ignore"):
            block = (k * np.uint64(BLOCK_MULTIPLIER)) >> np.uint64(64 - BLOCK_BITS)
        return pd.DataFrame({"shard": jump_buckets(k, shards), "grown_shard": jump_buckets(k, shards + 1), "block": block.astype(np.int32)})

    return place


def with_shard(df: DataFrame, key: Column | str, shards: int, out: str = "shard") -> DataFrame:
    """Adds the shard of each row. A null key counts as 0, so all null keys share one shard. Text keys: pass xxhash64."""
    key = F.col(key) if isinstance(key, str) else key
    return df.withColumn(out, _placer(shards)(key.cast("long"))["shard"])


def shard_documents(docs: DataFrame, shards: int = 16, key: str = "doc_id", text: str = "text") -> DataFrame:
    """doc_id, size, text_crc32, law, shard, slot, grown_shard for each row of docs.

    A null text has no bytes: size 1, checksum 0. A null key is placed like key 0. Repeated rows share a shard and get
    slots of their own; they are numbered as one weighted row first, so that a key with a third of the rows is no
    burden. Slots follow (block of the key, key, size, checksum) and are gapless from 0 in each shard. An empty table
    gives an empty result; other columns of docs are not read.
    """
    t = text_or_empty(text)
    rows = docs.select(F.col(key).cast("long").alias("doc_id"), (utf8_bytes(t) + 1).alias("size"), F.crc32(t.cast("binary")).alias("text_crc32"))
    counted = rows.groupBy("doc_id", "size", "text_crc32").agg(F.count(F.lit(1)).alias("_copies"))
    placed = counted.withColumn("_p", _placer(shards)(F.col("doc_id"))).select("*", "_p.*").drop("_p")
    first = numbered(placed, ["shard"], F.col("block"), ["doc_id", "size", "text_crc32"], "_first", weight="_copies")
    return first.select(
        "doc_id",
        "size",
        "text_crc32",
        F.lit("key").alias("law"),
        "shard",
        F.explode(F.sequence(F.col("_first"), F.col("_first") + F.col("_copies") - 1)).alias("slot"),
        "grown_shard",
    )

