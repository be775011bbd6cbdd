"""Jump consistent hashing: stable keys to shards without a table of the ring.

The shard of a key depends on the key and the number of shards only; one more shard takes keys
into itself and moves no other. Places inside a shard come from one sort by (shard, id) whose
partitions are numbered from a small table of counts, so no shard is gathered in one task.

Defined results: a null id is hashed as a fixed key of its own; equal ids share a shard; a null
text has no bytes; repeated rows get places of their own; an empty table gives no rows.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import U64, materialise, table

SHARDS = 24
NULL_KEY = -(2**63)


def jump_hash(keys: np.ndarray, shards: int) -> np.ndarray:
    """Bucket in 0..shards-1 of each 64-bit key: the last bucket that a seeded run of jumps lands in."""
    state = keys.astype(np.int64).view(np.uint64)
    at = np.zeros(len(state), np.int64)
    ahead = np.zeros(len(state), np.int64)
    live = np.arange(len(state))
    while len(live):
        at[live] = ahead[live]
        s = state[live] * U64(2862933555777941757) + U64(1)
        state[live] = s
        jump = (at[live] + 1) * (float(1 << 31) / ((s >> U64(33)).astype(np.float64) + 1.0))
        ahead[live] = np.minimum(jump, 2.0**62).astype(np.int64)
        live = live[ahead[live] < shards]
    return at


def shard_udf(shards: int):
    @F.pandas_udf("int")
    def shard_of(key: pd.Series) -> pd.Series:
        return pd.Series(jump_hash(key.to_numpy(np.int64), shards).astype(np.int32))

    return shard_of


def assign_shards(docs: DataFrame, shards: int = SHARDS, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Columns: id_col, size, text_crc32, law, shard, slot, grown_shard."""
    text = F.coalesce(F.col(text_col), F.lit("")).cast("binary")
    narrow = docs.select(id_col, (F.octet_length(text) + 8).cast("long").alias("size"), F.crc32(text).alias("text_crc32"))
    key = F.coalesce(F.col(id_col).cast("long"), F.lit(NULL_KEY))
    placed = narrow.withColumn("shard", shard_udf(shards)(key)).withColumn("grown_shard", shard_udf(shards + 1)(key))
    # the order inside a shard goes on with the text's checksum: copies of one id spread over partitions
    ordered = placed.repartitionByRange(F.col("shard"), F.col(id_col), F.col("text_crc32")).sortWithinPartitions("shard", id_col, "text_crc32", "size")
    numbered = materialise(ordered.withColumn("__n", F.monotonically_increasing_id()), "shards")
    part = F.shiftright("__n", 33).alias("__part")
    counts = numbered.groupBy(part, "shard").agg(F.count("*").alias("c"), F.min("__n").alias("first"))
    # rows of counts: at most partitions + shards, as the sort leaves each shard to neighbouring partitions
    before = counts.select("__part", "shard", "first", (F.coalesce(F.sum("c").over(W.partitionBy("shard").orderBy("__part").rowsBetween(W.unboundedPreceding, -1)), F.lit(0))).alias("before"))
    return numbered.withColumn("__part", F.shiftright("__n", 33)).join(F.broadcast(before), ["__part", "shard"]).select(
        id_col, "size", "text_crc32", F.lit("key").alias("law"), "shard", (F.col("before") + F.col("__n") - F.col("first")).alias("slot"), "grown_shard"
    )


def write_shards(docs: DataFrame, path: str, shards: int = SHARDS, id_col: str = "doc_id") -> None:
    """Write whole rows under path/shard=k, several files each; needs no shuffle."""
    key = F.coalesce(F.col(id_col).cast("long"), F.lit(NULL_KEY))
    docs.withColumn("shard", shard_udf(shards)(key)).write.partitionBy("shard").parquet(path)


def query(spark, sf_dir: str) -> DataFrame:
    return assign_shards(table(spark, sf_dir, "documents").select("doc_id", "text"))

