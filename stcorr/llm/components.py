"""Connected components of an undirected graph that never leaves the executors."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from stcorr.llm.common import discard, stored

MOST_ROUNDS = 60


def components(edges: DataFrame, a: str = "a", b: str = "b", files: int | None = None) -> DataFrame:
    """(node, root) for every node of an edge between different nodes; root is the least node of its component.

    Public star-contraction rounds: every node hands its least neighbour to its larger neighbours, then to its smaller
    ones; the number of rounds grows with the logarithm of the diameter. Each round is a pair of aggregates with
    partial sums and joins that the engine can split where a node has very many neighbours, and is written to the
    shared folder, so lost executors repeat one round only; the round before is deleted. Only a count and a checksum
    reach the driver. Without a fixed point after ``MOST_ROUNDS`` rounds this is an error, never an unfinished result.
    """
    now = edges.where(F.col(a) != F.col(b)).select(F.greatest(a, b).alias("u"), F.least(a, b).alias("v")).distinct()
    mark = before = None
    for _ in range(MOST_ROUNDS):
        now = stored(now, files)
        if before is not None:
            discard(before)
        before = now
        seen = now.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if mark == tuple(seen):
            return now.select(F.col("u").alias("node"), F.col("v").alias("root")).union(now.select("v", "v").distinct())
        mark = tuple(seen)
        both = now.union(now.select("v", "u"))
        least = both.groupBy(F.col("u").alias("u")).agg(F.least(F.min("v"), F.col("u")).alias("m"))
        large = both.where("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u != v").distinct()
        down = large.groupBy("u").agg(F.min("v").alias("m"))
        now = large.join(down, "u").select(F.explode(F.array(F.struct(F.col("u").alias("u"), F.col("m").alias("v")), F.struct(F.col("v").alias("u"), F.col("m").alias("v")))).alias("e")).select("e.u", "e.v").where("u != v").distinct()
    raise RuntimeError(f"no fixed point after {MOST_ROUNDS} rounds")
