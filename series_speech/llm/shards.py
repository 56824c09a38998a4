"""Shards by jump consistent hashing (DataFrame functions only).

A key and a number of shards decide the shard: no table of ring positions is
kept, and with one shard more a key either stays or goes to the new shard.
The walk over the jumps is one expression, evaluated beside the scan.

Defined cases: a null key counts as key 0, a null text as no bytes; repeated
rows go to the same shard and get slots of their own; an empty table gives an
empty result; columns beyond those named are carried or ignored, never used.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .shared import keep, local_rank

#: Multiplier of the 64-bit linear congruential generator of jump hashing.
MULTIPLIER = 2862933555777941757

_LOW = 0xFFFFFFFF
#: Steps tried for every key; a key that needs more is walked to its end.
SHORT_WALK = 64


def _advance(k: Column) -> Column:
    """k * MULTIPLIER + 1 modulo 2**64, on halves, so that nothing overflows."""
    c1, c0 = MULTIPLIER >> 32, MULTIPLIER & _LOW
    k0, k1 = k.bitwiseAND(_LOW), F.shiftrightunsigned(k, 32)
    upper = F.shiftright(k0, 16) * F.lit(c0)
    low = k0.bitwiseAND(0xFFFF) * F.lit(c0) + F.shiftleft(upper.bitwiseAND(0xFFFF), 16) + F.lit(1)
    c0 -= (c0 >> 31) << 32
    high = F.shiftright(low, 32) + F.shiftright(upper, 16) + (k1 * F.lit(c0)).bitwiseAND(_LOW) + (k0 * F.lit(c1)).bitwiseAND(_LOW)
    return F.shiftleft(high, 32).bitwiseOR(low.bitwiseAND(_LOW))


def jump_shards(key: Column, counts: list[int]) -> Column:
    """An array with the key's shard for each of the numbers of shards."""
    if not counts or min(counts) < 1:
        raise ValueError("a number of shards must be positive")
    most, number = max(counts), F.lit
    start = F.struct(
        F.coalesce(key.cast("bigint"), F.lit(0)).cast("bigint").alias("k"), number(0).cast("bigint").alias("j"),
        F.array(*[number(0).cast("bigint")] * len(counts)).alias("at"),
    )

    def step(s: Column, _: Column) -> Column:
        k = _advance(s["k"])
        return F.when(s["j"] < most, _moved(s, k)).otherwise(s)

    def _moved(s: Column, k: Column) -> Column:
        j = F.floor((s["j"] + 1).cast("double") * (F.lit(2147483648.0) / (F.shiftrightunsigned(k, 33) + 1).cast("double")))
        at = [F.when(s["j"] < n, s["j"]).otherwise(s["at"][i]) for i, n in enumerate(counts)]
        return F.struct(k.alias("k"), j.cast("bigint").alias("j"), F.array(*at).alias("at"))

    walked = F.aggregate(F.sequence(F.lit(1), F.lit(min(most, SHORT_WALK))), start, step)
    if most <= SHORT_WALK:
        return walked["at"]
    rest = F.aggregate(F.sequence(F.lit(1), F.lit(most)), start, step)["at"]
    return F.when(walked["j"] >= most, walked["at"]).otherwise(rest)


def assign_shards(df: DataFrame, key: str, shards: int, shard: str = "shard", grown: str = "grown_shard") -> DataFrame:
    """df with the row's shard and, in `grown`, its shard if there were one more."""
    kept = [c for c in df.columns if c not in (shard, grown)]
    both = df.withColumn("_at", jump_shards(F.col(key), [shards, shards + 1]))
    return both.select(*kept, F.col("_at")[0].cast("int").alias(shard), F.col("_at")[1].cast("int").alias(grown))


def shard_manifest(docs: DataFrame, shards: int, key: str = "doc_id", text: str = "text") -> DataFrame:
    """One narrow row for each document: size, checksum, shard and its slot there.
    Slots number a shard's documents from 0 in order of the key."""
    whole = F.coalesce(F.col(text), F.lit(""))
    narrow = docs.select(
        F.col(key).alias("doc_id"), (F.octet_length(whole) + 1).cast("bigint").alias("size"), F.crc32(whole.cast("binary")).alias("text_crc32"),
    )
    placed = assign_shards(narrow, "doc_id", shards)
    return local_rank(placed, "shard", [F.col("doc_id").asc_nulls_first(), F.col("text_crc32"), F.col("size")], "shard-slots", "slot")


def write_shards(docs: DataFrame, path: str, shards: int, key: str = "doc_id") -> None:
    """Writes each document to the folder of its shard, in order of the key."""
    placed = assign_shards(docs, key, shards, "shard", "_grown").drop("_grown")
    placed.repartitionByRange("shard", key).sortWithinPartitions("shard", key).write.partitionBy("shard").parquet(path)


def shard_stage(docs: DataFrame, shards: int) -> DataFrame:
    """docs with the columns shard and slot (replacing columns of that name)."""
    rest = [c for c in docs.columns if c not in ("shard", "slot", "grown_shard")]
    placed = assign_shards(docs.select(*rest), "doc_id", shards).drop("grown_shard")
    tie = F.xxhash64(*[F.col(c).cast("string") for c in rest])
    ranked = placed.withColumn("_tie", tie)
    return local_rank(ranked, "shard", [F.col("doc_id").asc_nulls_first(), F.col("_tie")], "shard-stage", "slot").drop("_tie")


__all__ = ["assign_shards", "jump_shards", "keep", "shard_manifest", "shard_stage", "write_shards"]
