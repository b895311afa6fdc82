"""Sharding by rendezvous hashing over weighted shards.

Every (record key, shard) pair draws an exponential waiting time whose rate is
the shard's weight, from a 64-bit hash; the record lives where the time is the
shortest. A shard that is added draws only its own times, so records move to it
and between no two older shards.

Defined results: NULL keys are one key of their own; equal keys share a shard; a
NULL text has no bytes; repeated rows take neighbouring slots; an empty table
gives no rows; extra columns pass through ``assign_shards`` untouched.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from edgelane.llm.common import key_text, pick_name, repeated

#: Slots are numbered inside 2**SLOT_BITS hash ranges of each shard at once.
SLOT_BITS = 10


def waiting_time(key: Column, shard: int, weight: float) -> Column:
    draw = F.shiftrightunsigned(F.xxhash64(key, F.lit(shard)), 11)
    return -F.log((draw + F.lit(0.5)) / F.lit(float(1 << 53))) / F.lit(float(weight))


def rendezvous(key: Column, weights: Sequence[float]) -> Column:
    """Index of the shard that wins the record; shards of weight 0 get nothing."""
    if not any(w > 0 for w in weights) or any(w < 0 for w in weights):
        raise ValueError("weights must not be negative, and one must be positive")
    draws = [
        F.struct(waiting_time(key, i, w).alias("t"), F.lit(i).alias("i"))
        for i, w in enumerate(weights)
        if w > 0
    ]
    return (draws[0] if len(draws) == 1 else F.least(*draws)).getField("i").cast("int")


def assign_shards(
    df: DataFrame, key: str, weights: Sequence[float], shard_col: str = "shard"
) -> DataFrame:
    """``df`` and a shard for each row; one narrow projection, no exchange."""
    return df.withColumn(pick_name(df, shard_col), rendezvous(key_text(key), weights))


def number_slots(digests: DataFrame, shard_col: str = "shard", bits: int = SLOT_BITS) -> DataFrame:
    """Adds ``slot``: 0, 1, 2, ... without gaps inside each shard.

    Equal rows are counted first and spread out again at the end, so a row that is
    repeated without bound is one row in between. The others are ranked inside hash
    ranges; what lies before a range is a sum over ``shards * 2**bits`` counts, a
    table whose size does not depend on the data.
    """
    cols = digests.columns
    ranked = (
        digests.groupBy(*cols)
        .agg(F.count(F.lit(1)).alias("_n"))
        .withColumn("_h", F.shiftrightunsigned(F.xxhash64(*[key_text(c) for c in cols]), 1))
        .withColumn("_b", F.shiftright("_h", 63 - bits).cast("int"))
    )
    sizes = ranked.groupBy(shard_col, "_b").agg(F.sum("_n").alias("_m"))
    before = Window.partitionBy(shard_col).orderBy("_b").rowsBetween(Window.unboundedPreceding, -1)
    offsets = sizes.select(
        shard_col, "_b", F.coalesce(F.sum("_m").over(before), F.lit(0)).alias("_o")
    )
    inside = Window.partitionBy(shard_col, "_b").orderBy("_h", *cols)
    inside = inside.rowsBetween(Window.unboundedPreceding, -1)
    ranked = (
        ranked.withColumn("_p", F.coalesce(F.sum("_n").over(inside), F.lit(0)))
        .join(F.broadcast(offsets), [shard_col, "_b"])
        .select(*cols, "_n", (F.col("_o") + F.col("_p")).alias("_first"))
    )
    return repeated(ranked, "_n", "slot").select(*cols, (F.col("_first") + F.col("slot")).alias("slot"))


def shard_documents(
    docs: DataFrame, weights: Sequence[float] = (1.0,) * 8, new_weight: float = 1.0
) -> DataFrame:
    """The digest of the sharding query: one row for each document."""
    text = F.coalesce(F.col("text"), F.lit(""))
    key = key_text("doc_id")
    digest = docs.select(
        "doc_id",
        (F.octet_length(text) + 1).cast("long").alias("size"),
        F.crc32(text.cast("binary")).alias("text_crc32"),
        F.lit("key").alias("law"),
        rendezvous(key, weights).alias("shard"),
        rendezvous(key, [*weights, new_weight]).alias("grown_shard"),
    )
    return number_slots(digest).select(
        "doc_id", "size", "text_crc32", "law", "shard", "slot", "grown_shard"
    )
