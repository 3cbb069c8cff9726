"""Correlations of every cross-table variable pair under three missing-value policies, from inner-join sums and profiles."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from stcorr.functions.stats import _ratio, p_value, pearson, pearson_from_sums, spread
from stcorr.operators.profile import profile_variables
from stcorr.sources.store import checkpointed, kept, sized, small

PAIR = ("ds_x", "var_x", "ds_y", "var_y")


def centred(cells: DataFrame, profiles: DataFrame) -> DataFrame:
    """Cells with each value's distance from its variable's mean; drop and mean policies do not notice, sums stay exact."""
    return cells.join(sized(profiles).select("ds", "var", "mean"), ["ds", "var"]).select("unit", "ds", "var", "v", (F.col("v") - F.col("mean")).alias("c"))


def pair_sums(cells: DataFrame, joinable: DataFrame | None = None, x_filter: Column | None = None) -> DataFrame:
    """n and the centred sums of every pair of variables of different tables (ds_x < ds_y) over matched units.

    The join meets the aggregate in one stage after the shuffle by unit; partial sums are what the second shuffle carries.
    Tables that join with none are left out before; two tables that are not joinable share fewer units than the overlap
    asks for, so each such pair makes fewer rows than that before it is dropped in the same stage. Where single units
    are common to very many variables, ``gram_sums`` is the form to take (``dense_units`` tells).
    """
    if joinable is not None:
        joinable = sized(joinable)
        some = joinable.select(F.explode(F.array("ds_x", "ds_y")).alias("ds")).distinct()
        cells = cells.join(some, "ds", "left_semi")
    x = cells.select("unit", F.col("ds").alias("ds_x"), F.col("var").alias("var_x"), F.col("c").alias("cx"))
    y = cells.select("unit", F.col("ds").alias("ds_y"), F.col("var").alias("var_y"), F.col("c").alias("cy"))
    both = x.join(y, "unit").where("ds_x < ds_y and cx is not null and cy is not null")
    if joinable is not None:
        both = both.join(joinable.select("ds_x", "ds_y"), ["ds_x", "ds_y"], "left_semi")
    if x_filter is not None:
        both = both.where(x_filter)
    cx, cy = F.col("cx"), F.col("cy")
    return both.groupBy(*PAIR).agg(F.count("*").alias("n"), F.sum(cx).alias("sx"), F.sum(cy).alias("sy"), F.sum(cx * cx).alias("sxx"), F.sum(cy * cy).alias("syy"), F.sum(cx * cy).alias("sxy"))


def finish(sums: DataFrame, profiles: DataFrame, overlaps: DataFrame) -> DataFrame:
    """Three coefficients and the signals of each pair.

    drop: matched pairs only. zero: units without a partner and null values count as 0; S, SS and the size of the outer
    result come from profiles and the overlap, so nothing is joined outside. mean: they count as the variable's mean, so
    only the centred products over matches and the full sums of squared distances matter. A side without spread has
    no coefficient.
    """
    profiles, overlaps = kept(profiles), kept(overlaps)
    variables, pairs = profiles.count(), overlaps.count()
    p = lambda s: small(profiles.select(F.col("ds").alias(f"ds_{s}"), F.col("var").alias(f"var_{s}"), F.col("n_keys").alias(f"k{s}"), F.col("s").alias(f"all_{s}"), F.col("ss").alias(f"allsq_{s}"), F.col("mean").alias(f"m{s}"), F.col("sd").alias(f"dev_{s}"), F.col("miss").alias(f"miss_{s}"), F.col("zero").alias(f"zero_{s}")), variables, 256)
    d = sums.join(small(overlaps, pairs), ["ds_x", "ds_y"]).join(p("x"), ["ds_x", "var_x"]).join(p("y"), ["ds_y", "var_y"])
    c = F.col
    union = c("kx") + c("ky") - c("overlap")
    raw = c("sxy") + c("mx") * c("sy") + c("my") * c("sx") + c("n") * c("mx") * c("my")
    zero = _ratio(union * raw - c("all_x") * c("all_y"), F.sqrt(spread(union, c("all_x"), c("allsq_x"))) * F.sqrt(spread(union, c("all_y"), c("allsq_y"))))
    mean = _ratio(c("sxy"), F.sqrt(c("dev_x") * c("dev_y")))
    return d.select(
        *PAIR, "n", "overlap", union.alias("n_union"), pearson_from_sums(c("n"), c("sx"), c("sy"), c("sxx"), c("syy"), c("sxy")).alias("r_drop"), zero.alias("r_zero"), mean.alias("r_mean"),
        "miss_x", "miss_y", F.greatest("miss_x", "miss_y").alias("miss_max"), "zero_x", "zero_y", F.greatest("zero_x", "zero_y").alias("zero_max"), (1 - c("overlap") / union).alias("join_miss"),
    )


def dense_units(cells: DataFrame, least: int = 256) -> bool:
    """Whether units have so many variables on average, weighted by the pairs they make, that matrices are the cheaper form."""
    row = cells.groupBy("unit").agg(F.count("*").alias("n")).agg(F.sum("n").alias("cells"), F.sum(F.col("n") * F.col("n")).alias("pairs")).first()
    return bool(row["cells"]) and row["pairs"] / row["cells"] >= least


def correlate_all(cells: DataFrame, joinable: DataFrame, profiles: DataFrame | None = None, sums=pair_sums) -> DataFrame:
    """All coefficients of the joinable pairs, with p-values; a fixed number of jobs whatever the number of tables.

    ``sums``: ``pair_sums``, ``gram_sums``, or None for the one that fits the cells.
    """
    prof, joinable = kept(profile_variables(cells) if profiles is None else profiles), kept(joinable)
    if sums is None:
        from stcorr.operators.gram import gram_sums

        sums = gram_sums if dense_units(cells) else pair_sums
    out = finish(sums(centred(cells, prof), joinable), prof, joinable)
    return out.withColumn("p", p_value(F.col("r_drop"), F.col("n")))


def outer_naive(cells: DataFrame, ds_x: str, var_x: str, ds_y: str, var_y: str) -> DataFrame:
    """The baseline: a full outer join of two variables, then each policy filled in by hand."""
    x = cells.where((F.col("ds") == ds_x) & (F.col("var") == var_x)).select("unit", F.col("v").alias("x"), F.lit(1).alias("hx"))
    y = cells.where((F.col("ds") == ds_y) & (F.col("var") == var_y)).select("unit", F.col("v").alias("y"), F.lit(1).alias("hy"))
    return _policies(x.join(y, "unit", "full"))


def _policies(full: DataFrame, by: tuple[str, ...] = ()) -> DataFrame:
    means = full.groupBy(*by).agg(F.avg("x").alias("ax"), F.avg("y").alias("ay"))
    full = full.join(means, list(by)) if by else full.crossJoin(F.broadcast(means))  # one row without groups
    x, y = F.col("x"), F.col("y")
    z = F.lit(0.0)
    return full.groupBy(*by).agg(
        F.count_if(x.isNotNull() & y.isNotNull()).alias("n"), F.count("*").alias("n_union"), pearson(x, y).alias("r_drop"), pearson(F.coalesce(x, z), F.coalesce(y, z)).alias("r_zero"),
        pearson(F.coalesce(x, F.col("ax")), F.coalesce(y, F.col("ay"))).alias("r_mean"),
    )


def outer_joined(cells: DataFrame, joinable: DataFrame) -> DataFrame:
    """The outer join of every joinable pair: the union of both key sets with the values of every variable pair."""
    prof = cells.select("ds", "var").distinct()
    keys = cells.select("unit", "ds").distinct()
    pairs = sized(joinable).select("ds_x", "ds_y")
    units = keys.withColumnRenamed("ds", "ds_x").join(pairs, "ds_x").select("ds_x", "ds_y", "unit").union(keys.withColumnRenamed("ds", "ds_y").join(pairs, "ds_y").select("ds_x", "ds_y", "unit")).distinct()
    vx, vy = prof.select(F.col("ds").alias("ds_x"), F.col("var").alias("var_x")), prof.select(F.col("ds").alias("ds_y"), F.col("var").alias("var_y"))
    full = units.join(vx, "ds_x").join(vy, "ds_y")
    full = full.join(cells.select("unit", F.col("ds").alias("ds_x"), F.col("var").alias("var_x"), F.col("v").alias("x")), ["unit", "ds_x", "var_x"], "left")
    full = full.join(cells.select("unit", F.col("ds").alias("ds_y"), F.col("var").alias("var_y"), F.col("v").alias("y")), ["unit", "ds_y", "var_y"], "left")
    return full


def fill_policies(full: DataFrame) -> DataFrame:
    """The three coefficients of every variable pair from its outer join, each policy filled in by hand."""
    return _policies(full, PAIR)


def outer_naive_all(cells: DataFrame, joinable: DataFrame) -> DataFrame:
    """The baseline for the whole corpus."""
    return fill_policies(outer_joined(cells, joinable))


def complete_units(cells: DataFrame) -> DataFrame:
    """Cells of the units at which a table has a value for every variable that it has there."""
    bad = cells.where(F.col("v").isNull()).select("unit", "ds").distinct()
    return cells.join(bad, ["unit", "ds"], "left_anti")


def listwise(cells: DataFrame, ds_x: str, ds_y: str) -> DataFrame:
    """Drop policy that leaves out a matched unit where any variable of either table is null."""
    bad = cells.where(F.col("ds").isin(ds_x, ds_y) & F.col("v").isNull()).select("unit").distinct()
    left = cells.where(F.col("ds").isin(ds_x, ds_y)).join(bad, "unit", "left_anti")
    prof = profile_variables(left)
    s = pair_sums(centred(left, kept(prof)))
    return s.select(*PAIR, "n", pearson_from_sums(*(F.col(c) for c in ("n", "sx", "sy", "sxx", "syy", "sxy"))).alias("r_drop"))


# --- multiple comparisons ---


#: Tested pairs in a range of p-values, on average.
RANGE_ROWS = 500_000


def harmonic(m: int) -> float:
    """1 + 1/2 + ... + 1/m."""
    if m < 100_000:
        return sum(1.0 / i for i in range(1, m + 1))
    return math.log(m) + 0.5772156649015329 + 1 / (2 * m) - 1 / (12 * m * m)


def adjust(corrs: DataFrame, method: str = "bh", alpha: float = 0.05, parts: int | None = None) -> DataFrame:
    """Adjusted p-values ``p_adj`` of all tested pairs, and whether they are ``significant``; a null p is no test.

    Methods: none, bonferroni, holm, bh and by. Tests are dealt into ranges of p, so no window spans all of them: ranks
    are those inside a range plus the rows of the ranges before it, and the running extreme of a step method starts
    from the extreme of the ranges on the other side. The driver sees one count and one number per range.
    """
    tested = corrs.where("p is not null")
    if method == "none":
        out = tested.withColumn("p_adj", F.col("p"))
        return out.withColumn("significant", F.col("p_adj") <= alpha)
    tested = kept(corrs).where("p is not null")
    m = tested.count()
    if method == "bonferroni":
        out = tested.withColumn("p_adj", F.least(F.lit(1.0), F.col("p") * m))
        return out.withColumn("significant", F.col("p_adj") <= alpha)
    if method not in ("holm", "bh", "by"):
        raise ValueError(method)
    ranges = parts or max(1, -(-m // RANGE_ROWS))
    dealt = checkpointed(tested.repartitionByRange(ranges, "p").withColumn("_part", F.spark_partition_id()))
    sizes = {r["_part"]: r["n"] for r in dealt.groupBy("_part").agg(F.count("*").alias("n")).collect()}
    before, total = {}, 0
    for i in sorted(sizes):
        before[i] = total
        total += sizes[i]
    spark = corrs.sparkSession
    by_part = lambda values, name: F.broadcast(spark.createDataFrame([(i, v) for i, v in values.items()] or [(-1, 0 if name == '_before' else 0.0)], f"_part int, {name} {'long' if name == '_before' else 'double'}"))  # noqa: E731 - a row per range
    up, down = W.partitionBy("_part").orderBy("p"), W.partitionBy("_part").orderBy(F.desc("p"))
    d = dealt.join(by_part(before, "_before"), "_part")
    if method == "holm":
        d = d.withColumn("_q", F.col("p") * (F.lit(m) - (F.rank().over(up) + F.col("_before")) + 1))  # equal p share the smallest rank
    else:
        rank = F.count("*").over(up.rangeBetween(W.unboundedPreceding, W.currentRow)) + F.col("_before")
        d = d.withColumn("_q", F.col("p") * F.lit(m) / rank * F.lit(1.0 if method == "bh" else harmonic(m)))
    step = {r["_part"]: r["q"] for r in d.groupBy("_part").agg((F.max if method == "holm" else F.min)("_q").alias("q")).collect()}
    carried, seen = {}, 0.0 if method == "holm" else 1.0
    for i in sorted(step) if method == "holm" else sorted(step, reverse=True):
        carried[i] = seen
        seen = max(seen, step[i]) if method == "holm" else min(seen, step[i])
    d = d.join(by_part(carried, "_carried"), "_part")
    if method == "holm":
        run = F.greatest(F.max("_q").over(up.rangeBetween(W.unboundedPreceding, W.currentRow)), F.col("_carried"))
    else:
        run = F.least(F.min("_q").over(down.rangeBetween(W.unboundedPreceding, W.currentRow)), F.col("_carried"))
    out = d.withColumn("p_adj", F.least(F.lit(1.0), run)).drop("_part", "_before", "_q", "_carried")
    return out.withColumn("significant", F.col("p_adj") <= alpha).select(*corrs.columns, "p_adj", "significant")


def filter_correlations(corrs: DataFrame, r_min: float = 0.0, alpha: float = 0.05) -> DataFrame:
    """Pairs whose inner coefficient is at least ``r_min`` and significant after adjustment."""
    return corrs.where(F.col("significant") & (F.abs("r_drop") >= r_min))


def critical_filter(corrs: DataFrame, alpha: float = 0.05) -> DataFrame:
    """Pairs with raw p <= ``alpha`` by their n and r alone, so p is computed for none of the others.

    The least significant |r| at n pairs follows from the normal quantile by a bound that is never too large, so the
    plain comparison in the plan keeps every pair that can be significant, and the exact p decides among those.
    """
    from stcorr.functions.stats import least_r_bound

    near = corrs.where((F.col("n") >= 3) & (F.abs("r_drop") >= least_r_bound(alpha, F.col("n"))))
    return near.withColumn("p", p_value(F.col("r_drop"), F.col("n"))).where(F.col("p") <= alpha)
