"""Rendezvous hashing of stable record keys over weighted shards."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from stcorr.llm.common import text_or_empty, without

#: Slots are numbered within (shard, bucket); 24 x 4096 groups hold about 300,000 rows each at 3e10 rows.
SLOT_BUCKETS = 4096


def rendezvous(key: Column, weights: Sequence[float]) -> Column:
    """The shard with the largest score for ``key``.

    Each shard draws its own uniform number u from a hash of (key, shard) and scores -weight / ln(u). A shard's
    score does not depend on the other shards, so one more shard takes records only into itself, in
    proportion to its weight. Ties go to the smaller shard number.
    """
    scores = []
    for shard, weight in enumerate(weights):
        if weight <= 0:
            raise ValueError(f"shard {shard} has weight {weight}")
        draw = (F.shiftrightunsigned(F.xxhash64(key, F.lit(shard)), 11) + F.lit(0.5)) / F.lit(float(1 << 53))
        scores.append(F.struct((F.lit(-float(weight)) / F.ln(draw)).alias("score"), F.lit(-shard).alias("shard")))
    return (-F.array_max(F.array(*scores))["shard"]).cast("int")


def shard_records(docs: DataFrame, weights: Sequence[float], grown: float | None = 1.0, key: str = "doc_id", buckets: int = SLOT_BUCKETS) -> DataFrame:
    """Shard, slot and size of every row; texts are measured before the one shuffle and never moved.

    The key alone decides the shard (equal texts under different keys may part). A null key is a key like any
    other. A null text has no bytes (size 8, checksum 0). Repeated rows get slots of their own in the same shard.
    An empty table gives no rows. ``grown_shard`` is the shard with one more shard of weight ``grown``.
    Columns of ``docs`` other than the key and text are left out, so names cannot clash.
    """
    text = text_or_empty().cast("binary")
    rows = docs.select(
        F.col(key),
        (F.octet_length(text) + 8).cast("long").alias("size"),
        F.crc32(text).alias("text_crc32"),
        F.lit("key").alias("law"),
        rendezvous(F.col(key), weights).alias("shard"),
        (rendezvous(F.col(key), [*weights, grown]) if grown else F.lit(None).cast("int")).alias("grown_shard"),
    )
    rows = rows.withColumn("_b", F.pmod(F.xxhash64(key, "size", "text_crc32"), F.lit(buckets)))
    before = (
        rows.groupBy("shard", "_b").agg(F.count("*").alias("_n"))
        .withColumn("_before", F.sum("_n").over(W.partitionBy("shard").orderBy("_b").rowsBetween(W.unboundedPreceding, -1)))
        .select("shard", "_b", F.coalesce("_before", F.lit(0)).alias("_before"))
    )
    ranked = rows.withColumn("_r", F.row_number().over(W.partitionBy("shard", "_b").orderBy(key, "size", "text_crc32")) - 1)
    out = ranked.join(before, ["shard", "_b"]).withColumn("slot", (F.col("_r") + F.col("_before")).cast("long"))
    return without(out, "_b", "_r", "_before").select(key, "size", "text_crc32", "law", "shard", "slot", "grown_shard")
