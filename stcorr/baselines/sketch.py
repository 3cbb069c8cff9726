"""Coordinated bottom-k samples: coefficients and overlaps from the units with the smallest hashes."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from stcorr.functions.stats import pearson_from_sums
from stcorr.operators.correlate import PAIR, centred, pair_sums
from stcorr.operators.profile import profile_variables


def build_sketch(cells: DataFrame, k: int) -> DataFrame:
    """Cells of the k units of each table with the least md5; all tables order units alike, so samples meet."""
    keys = cells.where("unit is not null").select("unit", "ds").distinct()
    low = keys.withColumn("rn", F.row_number().over(W.partitionBy("ds").orderBy(F.md5("unit"), "unit"))).where(F.col("rn") <= k)
    return cells.join(low.select("unit", "ds"), ["unit", "ds"], "left_semi")


def sketch_corr(sketch: DataFrame, joinable: DataFrame | None = None, least: int = 3) -> DataFrame:
    """Estimated coefficient of every variable pair from the units that both samples hold."""
    s = pair_sums(centred(sketch, profile_variables(sketch)), joinable)
    return s.select(*PAIR, "n", pearson_from_sums(*(F.col(c) for c in ("n", "sx", "sy", "sxx", "syy", "sxy"))).alias("r")).where(F.col("n") >= least)


def sketch_overlap(keys: DataFrame, ds_x: str, ds_y: str) -> DataFrame:
    """Estimated shared units of two tables from theta sketches (built-in), for tables too large to join."""
    sk = keys.where(F.col("ds").isin(ds_x, ds_y)).groupBy("ds").agg(F.expr("theta_sketch_agg(unit)").alias("s"))
    x, y = sk.where(F.col("ds") == ds_x).select(F.col("s").alias("sx")), sk.where(F.col("ds") == ds_y).select(F.col("s").alias("sy"))
    return x.crossJoin(F.broadcast(y)).select(F.expr("theta_sketch_estimate(theta_intersection(sx, sy))").alias("overlap"))


def sketch_pipeline(cells: DataFrame, joinable: DataFrame, k: int, r_min: float = 0.0) -> DataFrame:
    """Index search, then sketched coefficients instead of full joins."""
    return sketch_corr(build_sketch(cells, k), joinable).where(F.col("r").isNotNull() & (F.abs("r") >= r_min))

