"""Sharding by jump consistent hashing: a key and the shard count decide, no ring table.

Null keys hash like one more key value. Repeated rows share a shard and get
slots of their own. Empty input gives an empty result. Input columns that share
a name with an output column are replaced.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from plantrace.llm.common import hidden, table


def jump(keys: np.ndarray, shards: int) -> np.ndarray:
    """The shard of each 64-bit key; going from n to n + 1 shards moves 1 / (n + 1) of the keys, all to the new one."""
    if shards < 1:
        raise ValueError("shards must be positive")
    state = keys.astype(np.int64).view(np.uint64).copy()
    at = np.zeros(len(state), np.int64)
    live = np.arange(len(state))
    to = np.zeros(len(state), np.int64)
    while len(live):
        at[live] = to[live]
        state[live] = state[live] * np.uint64(2862933555777941757) + np.uint64(1)
        to[live] = np.floor((at[live] + 1) * (2.0**31 / ((state[live] >> np.uint64(33)).astype(np.float64) + 1))).astype(np.int64)
        live = live[to[live] < shards]
    return at


def jump_column(key, shards: int):
    """The shard of a column of any type, as int."""

    @F.pandas_udf("int")
    def of(h: pd.Series) -> pd.Series:
        return pd.Series(jump(h.to_numpy(), shards).astype(np.int32))

    return of(F.xxhash64(key))


def assign(df: DataFrame, key: str, shards: int, buckets: int = 256) -> DataFrame:
    """df with shard, slot (0, 1, ... within the shard) and grown_shard (the shard
    if there were one more). Slots: rows are numbered within shard and one of
    `buckets` hash buckets, and each bucket starts where the one before it ends,
    so no task sees a whole shard. The table of starts has shards x buckets rows,
    which bounds what is broadcast."""
    rows, plain = hidden(df)
    hashed = F.col(plain[key])
    bucket = F.pmod(F.xxhash64(F.lit("slot"), hashed), F.lit(buckets)).cast("int")
    placed = rows.withColumns({"shard": jump_column(hashed, shards), "grown_shard": jump_column(hashed, shards + 1), "_bucket": bucket})
    sizes = rows.select(jump_column(hashed, shards).alias("shard"), bucket.alias("_bucket")).groupBy("shard", "_bucket").agg(F.count("*").alias("_n"))
    before = Window.partitionBy("shard").orderBy("_bucket").rowsBetween(Window.unboundedPreceding, -1)
    starts = sizes.select("shard", "_bucket", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_start"))
    order = Window.partitionBy("shard", "_bucket").orderBy(*[F.col(c) for c, t in rows.dtypes if not t.startswith("map")])
    numbered = placed.withColumn("_row", F.row_number().over(order) - 1).join(F.broadcast(starts), ["shard", "_bucket"])
    new = ["shard", "slot", "grown_shard"]
    return numbered.withColumn("slot", F.col("_start") + F.col("_row")).select(*[F.col(v).alias(c) for c, v in plain.items() if c not in new], *new)


def op7(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select(
        "doc_id",
        (F.coalesce(F.octet_length("text"), F.lit(0)) + 1).cast("long").alias("size"),
        F.crc32(F.coalesce(F.col("text"), F.lit("")).cast("binary")).alias("text_crc32"),
    )
    return assign(docs, "doc_id", 16).select("doc_id", "size", "text_crc32", F.lit("key").alias("law"), "shard", F.col("slot").cast("long"), "grown_shard")
