"""Measures: confusion of found and true sets, recall by table, join sizes, estimate errors, stage times."""

from __future__ import annotations

import time
from contextlib import contextmanager

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from stcorr.sources.store import sized


def confusion(found: DataFrame, truth: DataFrame, keys: list[str]) -> DataFrame:
    """tp, fp, fn, precision, recall and F1; a ratio without a base is null."""
    a, b = found.select(*keys).distinct().withColumn("f", F.lit(1)), truth.select(*keys).distinct().withColumn("t", F.lit(1))
    c = a.join(b, keys, "full").agg(F.count_if(F.col("f").isNotNull() & F.col("t").isNotNull()).alias("tp"), F.count_if(F.col("t").isNull()).alias("fp"), F.count_if(F.col("f").isNull()).alias("fn"))
    tp = F.col("tp")
    return c.select("tp", "fp", "fn", F.try_divide(tp, tp + F.col("fp")).alias("precision"), F.try_divide(tp, tp + F.col("fn")).alias("recall"), F.when(tp > 0, 2 * tp / (2 * tp + F.col("fp") + F.col("fn"))).alias("f1"))


def count_correlations(corrs: DataFrame, by: tuple[str, ...] = ()) -> DataFrame:
    return corrs.groupBy(*by).agg(F.count("*").alias("tested"), F.count_if(F.col("p") <= 0.05).alias("significant_raw"), F.count_if("significant").alias("significant_adjusted"))


def recall_by_table(found: DataFrame, truth: DataFrame) -> DataFrame:
    """For each table, the share of its truly joinable partners that were found."""
    flat = lambda d: d.select(F.explode(F.array(F.struct(F.col("ds_x").alias("ds"), F.col("ds_y").alias("other")), F.struct(F.col("ds_y").alias("ds"), F.col("ds_x").alias("other")))).alias("p")).select("p.*")
    return flat(truth).join(flat(found).withColumn("hit", F.lit(1)), ["ds", "other"], "left").groupBy("ds").agg((F.count("hit") / F.count("*")).alias("recall"))


def join_sizes(pairs: DataFrame, sizes: DataFrame) -> DataFrame:
    """The larger side of every pair."""
    sizes = sized(sizes)
    s = lambda x: sizes.select(F.col("ds").alias(f"ds_{x}"), F.col("k").alias(f"k{x}"))
    return pairs.join(s("x"), "ds_x").join(s("y"), "ds_y").withColumn("larger", F.greatest("kx", "ky"))


def estimation_error(estimates: DataFrame, exact: DataFrame, keys: list[str], width: float = 0.2) -> DataFrame:
    """Mean signed and absolute error of |r| by magnitude of the exact one."""
    d = estimates.select(*keys, F.col("r").alias("est")).join(exact.select(*keys, F.col("r_drop").alias("true")), keys).where("est is not null and true is not null")
    bucket = F.least(F.floor(F.abs("true") / width), F.lit(int(1 / width) - 1))
    return d.groupBy(bucket.alias("bucket")).agg(F.count("*").alias("n"), F.avg(F.abs("est") - F.abs("true")).alias("over"), F.avg(F.abs(F.col("est") - F.col("true"))).alias("abs_err"))


class StageTimer:
    """Wall time of stages, each forced by a write that keeps nothing."""

    def __init__(self) -> None:
        self.seconds: dict[str, float] = {}

    @contextmanager
    def stage(self, name: str):
        began = time.perf_counter()
        yield
        self.seconds[name] = self.seconds.get(name, 0.0) + time.perf_counter() - began

    def run(self, name: str, df: DataFrame) -> DataFrame:
        with self.stage(name):
            df.write.format("noop").mode("overwrite").save()
        return df

    def speedup(self, slow: str, fast: str) -> float:
        return self.seconds[slow] / max(self.seconds[fast], 1e-9)
