"""Alignment: one scan to mergeable states at the finest level, roll-ups from states, cells."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from stcorr.corpus import bases, load
from stcorr.functions.units import coarser_time, time_unit
from stcorr.operators.profile import Imputer

STATE = ("cnt", "nn", "nzero", "s", "ss", "mn", "mx")


def _merge() -> list[Column]:
    return [F.sum(c).alias(c) for c in ("cnt", "nn", "nzero", "s", "ss")] + [F.min("mn").alias("mn"), F.max("mx").alias("mx")]


def base_state(rows: DataFrame, measures: tuple[str, ...], imputers: dict[str, Imputer] | None = None) -> DataFrame:
    """(ds, day, nation, attr) states of one base: aggregated wide first, so nothing is multiplied before the shuffle.

    ``imputers``: what a user plugs in for missing raw values of a measure, before they are aggregated.
    """
    for name, fill in (imputers or {}).items():
        if name in measures:
            rows = fill(rows, name)
    aggs = [F.count("*").alias("cnt")]
    for m in measures:
        v = F.col(m).cast("double")
        aggs += [F.count(v).alias(f"{m}~nn"), F.count_if(v == 0).alias(f"{m}~nzero"), F.sum(v).alias(f"{m}~s"), F.sum(v * v).alias(f"{m}~ss"), F.min(v).alias(f"{m}~mn"), F.max(v).alias(f"{m}~mx")]
    wide = rows.groupBy("ds", "day", "nation").agg(*aggs)
    parts = [F.struct(F.lit(m).alias("attr"), "cnt", *[F.col(f"`{m}~{c}`").alias(c) for c in STATE[1:]]) for m in measures]
    return wide.select("ds", "day", "nation", F.explode(F.array(*parts)).alias("x")).select("ds", "day", "nation", "x.*")


def finest_state(spark: SparkSession, sf_dir: str, only: tuple[str, ...] | None = None, imputers: dict[str, Imputer] | None = None) -> DataFrame:
    """The states of the whole corpus by day and nation; ``only`` keeps some tables, ``imputers`` fill raw values by measure."""
    out = reduce(DataFrame.unionByName, [base_state(df, m, imputers) for df, m in bases(spark, sf_dir)])
    return out.where(F.col("ds").isin(*only)) if only else out


def key_accounts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows of every logical table, and those whose time or place is null and so align with nothing on that key."""
    parts = [df.groupBy("ds").agg(F.count("*").alias("n_rows"), F.count_if(F.col("day").isNull()).alias("null_time"), F.count_if(F.col("nation").isNull()).alias("null_place")) for df, _ in bases(spark, sf_dir)]
    return reduce(DataFrame.unionByName, parts)


def crosswalk(spark: SparkSession, sf_dir: str) -> DataFrame:
    """nation number to the names of its nation and region; as small as the dimension tables are."""
    n, r = load(spark, sf_dir, "nation"), load(spark, sf_dir, "region")
    return n.join(r, F.col("n_regionkey") == F.col("r_regionkey")).select(F.col("n_nationkey").alias("nation"), F.col("n_name").alias("u_nation"), F.col("r_name").alias("u_region"))


def rollup(state: DataFrame, walk: DataFrame, kind: str, time: str | None, space: str | None) -> DataFrame:
    """States at one key kind and level pair, merged from finer states; rows without the key are left out."""
    out = state
    if kind in ("T", "TS"):
        out = out.where("day is not null").withColumn("unit_t", time_unit("day", time))
    if kind in ("S", "TS"):
        out = out.where("nation is not null").join(F.broadcast(walk), "nation").withColumn("unit_s", F.col(f"u_{space}"))
    unit = F.concat_ws("|", *[c for c, k in (("unit_t", "T"), ("unit_s", "S")) if k in kind])
    return out.withColumn("unit", unit).groupBy("ds", "unit", "attr").agg(*_merge())


def cells(states: DataFrame, aggs: tuple[str, ...] = ("mean", "count")) -> DataFrame:
    """(unit, ds, var, v) from states: the mean of each attribute and the number of rows, or other aggregates of the state."""
    mean = F.try_divide(F.col("s"), F.col("nn"))
    exprs = {
        "mean": mean, "sum": F.when(F.col("nn") > 0, F.col("s")), "min": F.col("mn"), "max": F.col("mx"),
        "std": F.when(F.col("nn") > 1, F.sqrt(F.greatest(F.lit(0.0), (F.col("ss") - F.col("s") * mean) / (F.col("nn") - 1)))),
    }
    parts = [F.struct(F.concat(F.lit(f"{a}_"), "attr").alias("var"), exprs[a].alias("v")) for a in aggs if a != "count"]
    out = states.select("unit", "ds", F.explode(F.array(*parts)).alias("x")).select("unit", "ds", "x.*") if parts else None
    if "count" in aggs:
        counts = states.groupBy("unit", "ds").agg(F.max("cnt").cast("double").alias("v")).select("unit", "ds", F.lit("count").alias("var"), "v")
        out = counts if out is None else out.unionByName(counts)
    return out


def corpus_cells(spark: SparkSession, sf_dir: str, kind: str = "TS", time: str | None = "month", space: str | None = "nation", aggs: tuple[str, ...] = ("mean", "count"), only: tuple[str, ...] | None = None) -> DataFrame:
    return cells(rollup(finest_state(spark, sf_dir, only), crosswalk(spark, sf_dir), kind, time, space), aggs)


def coarser_cells_state(states: DataFrame, fine: str, coarse: str) -> DataFrame:
    """Time roll-up of states that are aligned by time already."""
    return states.withColumn("unit", coarser_time(F.col("unit"), fine, coarse)).groupBy("ds", "unit", "attr").agg(*_merge())


def grouping_sets_state(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All of (month, quarter, year) x (nation, region) and the single axes in one pass by grouping sets."""
    base = finest_state(spark, sf_dir).join(F.broadcast(crosswalk(spark, sf_dir)), "nation")
    base = base.select("ds", "attr", *STATE, time_unit("day", "month").alias("month"), time_unit("day", "year").alias("year"), "u_nation", "u_region")
    base.createOrReplaceTempView("_finest")
    merge = ", ".join([f"sum({c}) as {c}" for c in STATE[:5]] + ["min(mn) as mn", "max(mx) as mx"])
    return spark.sql(f"select ds, attr, month, year, u_nation, u_region, {merge} from _finest group by grouping sets ((ds, attr, month, u_nation), (ds, attr, year, u_region), (ds, attr, u_nation), (ds, attr, month))")
