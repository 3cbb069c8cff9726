"""Feature relationships: unusually high and low units, their agreement, significance by circular time shifts."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from stcorr.sources.store import sized


def feature_sets(cells: DataFrame, low: float = 0.25, high: float = 0.75) -> DataFrame:
    """(unit, ds, var, f) with f = 1 for values at or over the upper quantile, -1 at or under the lower one."""
    tiny = lambda c: F.lit(1e-9) * (F.abs(c) + 1)  # noqa: E731 - interpolated quantiles carry rounding
    q = cells.where("v is not null").groupBy("ds", "var").agg(F.percentile("v", low).alias("lo"), F.percentile("v", high).alias("hi"))
    return cells.join(q, ["ds", "var"]).where("lo < hi").select("unit", "ds", "var", F.when(F.col("v") >= F.col("hi") - tiny("hi"), 1).when(F.col("v") <= F.col("lo") + tiny("lo"), -1).alias("f")).where("f is not null")


def persistent_features(cells: DataFrame, share: float = 0.25) -> DataFrame:
    """Features by topological persistence of each variable's series in unit order.

    A peak's persistence is how far the series must fall from it before it meets a higher one (valleys alike).
    Those of at least ``share`` of the variable's range are features. One series is one group.
    """
    import numpy as np
    import pandas as pd

    def peaks(v: np.ndarray) -> np.ndarray:
        order, parent, out = np.argsort(-v, kind="stable"), {}, np.zeros(len(v))

        def root(i: int) -> int:
            while parent[i] != i:
                parent[i] = parent[parent[i]]
                i = parent[i]
            return i

        for i in order:
            parent[i] = i
            for j in (i - 1, i + 1):
                if j in parent:
                    a, b = root(i), root(j)
                    if a != b:
                        young, old = (a, b) if v[a] < v[b] or (v[a] == v[b] and a > b) else (b, a)
                        out[young] = v[young] - v[i]
                        parent[young] = old
        if len(v):
            out[order[0]] = v.max() - v.min()
        return out

    def work(frame: pd.DataFrame) -> pd.DataFrame:
        frame = frame.sort_values("unit")
        v = frame["v"].to_numpy(float)
        least = share * (v.max() - v.min())
        hi, lo = (peaks(v) >= least) & (least > 0), (peaks(-v) >= least) & (least > 0)
        f = np.where(hi, 1, np.where(lo, -1, 0))
        return pd.DataFrame({"unit": frame["unit"], "ds": frame["ds"], "var": frame["var"], "f": f})[f != 0]

    return cells.where("v is not null").groupBy("ds", "var").applyInPandas(work, "unit string, ds string, var string, f int")


def relationships(features: DataFrame, joinable: DataFrame | None = None) -> DataFrame:
    """tau (agreement on shared feature units) and rho (F1 of the feature overlap) of every pair."""
    size = sized(features.groupBy("ds", "var").agg(F.count("*").alias("k")))
    x = features.select("unit", F.col("ds").alias("ds_x"), F.col("var").alias("var_x"), F.col("f").alias("fx"))
    y = features.select("unit", F.col("ds").alias("ds_y"), F.col("var").alias("var_y"), F.col("f").alias("fy"))
    d = x.join(y, "unit").where("ds_x < ds_y")
    if joinable is not None:
        d = d.join(sized(joinable).select("ds_x", "ds_y"), ["ds_x", "ds_y"], "left_semi")
    d = d.groupBy("ds_x", "var_x", "ds_y", "var_y").agg(F.count("*").alias("shared"), F.sum(F.col("fx") * F.col("fy")).alias("net"))
    s = lambda p: size.select(F.col("ds").alias(f"ds_{p}"), F.col("var").alias(f"var_{p}"), F.col("k").alias(f"k{p}"))
    d = d.join(s("x"), ["ds_x", "var_x"]).join(s("y"), ["ds_y", "var_y"])
    return d.select("ds_x", "var_x", "ds_y", "var_y", "shared", (F.col("net") / F.col("shared")).alias("tau"), (2 * F.col("shared") / (F.col("kx") + F.col("ky"))).alias("rho"))


def permutation_p(features: DataFrame, units: DataFrame, shifts: list[int], joinable: DataFrame | None = None) -> DataFrame:
    """Share of circular time shifts of the second side whose |tau| reaches the observed one.

    ``units``: unit, t (0 to T-1) and place; a shift moves along t inside its place. T is one number.
    """
    t_max = units.agg(F.max("t")).first()[0]
    if t_max is None:
        return relationships(features, joinable).withColumn("p", F.lit(None).cast("double"))
    f = features.join(units, "unit")
    moved = f.withColumn("shift", F.explode(F.array(*[F.lit(s) for s in [0, *shifts]]))).withColumn("t", F.pmod(F.col("t") + F.col("shift"), F.lit(t_max + 1)))
    x = f.select("t", "place", F.col("ds").alias("ds_x"), F.col("var").alias("var_x"), F.col("f").alias("fx"))
    y = moved.select("t", "place", "shift", F.col("ds").alias("ds_y"), F.col("var").alias("var_y"), F.col("f").alias("fy"))
    d = x.join(y, ["t", "place"]).where("ds_x < ds_y")
    if joinable is not None:
        d = d.join(sized(joinable).select("ds_x", "ds_y"), ["ds_x", "ds_y"], "left_semi")
    tau = d.groupBy("ds_x", "var_x", "ds_y", "var_y", "shift").agg((F.sum(F.col("fx") * F.col("fy")) / F.count("*")).alias("tau"))
    seen = tau.where("shift = 0").withColumnRenamed("tau", "tau0").drop("shift")
    hit = tau.where("shift != 0").join(seen, ["ds_x", "var_x", "ds_y", "var_y"]).groupBy("ds_x", "var_x", "ds_y", "var_y").agg(F.count_if(F.abs("tau") >= F.abs("tau0")).alias("hits"))
    return seen.join(hit, ["ds_x", "var_x", "ds_y", "var_y"], "left").select("ds_x", "var_x", "ds_y", "var_y", F.col("tau0").alias("tau"), ((1 + F.coalesce("hits", F.lit(0))) / F.lit(len(shifts) + 1.0)).alias("p"))
