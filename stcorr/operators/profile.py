"""Profiles of variables, roles of columns, statistics of the corpus, plug-in imputers."""

from __future__ import annotations

import re
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

SPACE_HINT = r"(?i)(nation|region|zip|tract|block|state|county|country|city|user_id|custkey|suppkey)"


def profile_variables(cells: DataFrame) -> DataFrame:
    """For each variable: keys, values, S, SS, mean, SD, shares of missing and zero values, keys that are null."""
    v = F.col("v")
    return cells.groupBy("ds", "var").agg(
        F.count_if(F.col("unit").isNotNull()).alias("n_keys"), F.count(v).alias("nn"), F.sum(v).alias("s"), F.sum(v * v).alias("ss"), F.avg(v).alias("mean"),
        F.coalesce(F.regr_sxx(v, v), F.lit(0.0)).alias("sd"), F.avg(v.isNull().cast("int")).alias("miss"), F.avg((F.coalesce(v, F.lit(1.0)) == 0).cast("int")).alias("zero"),
        F.count_if(F.col("unit").isNull()).alias("null_keys"),
    )


def detect_roles(df: DataFrame) -> dict[str, str]:
    """temporal, spatial, variable or other for each column, from types, names and values.

    One aggregate reads every text column once. Integers are years only under a telling name and within 1000 to 2999.
    """
    roles: dict[str, str] = {}
    checks = []
    for f in df.schema.fields:
        if isinstance(f.dataType, (T.DateType, T.TimestampType, T.TimestampNTZType)):
            roles[f.name] = "temporal"
        elif isinstance(f.dataType, T.StringType):
            checks.append(F.avg(F.when(F.col(f.name).isNotNull(), F.trim(F.col(f.name)).rlike(r"^\d{4}(-\d{2}(-\d{2})?|[ -]?[Qq][1-4])?$").cast("int"))).alias(f.name))
        elif isinstance(f.dataType, T.IntegralType) and f.name.lower().endswith("year"):
            checks.append(F.avg(F.col(f.name).between(1000, 2999).cast("int")).alias(f.name))
        elif isinstance(f.dataType, T.NumericType):
            roles[f.name] = "variable"
        else:
            roles[f.name] = "other"
    seen = df.agg(*checks).first().asDict() if checks else {}
    for name, share in seen.items():
        roles[name] = "temporal" if (share or 0) > 0.95 else "other" if isinstance(df.schema[name].dataType, T.StringType) else "variable"
    for f in df.schema.fields:
        if roles[f.name] in ("other", "variable") and isinstance(f.dataType, (T.StringType, T.IntegralType)) and re.search(SPACE_HINT, f.name):
            roles[f.name] = "spatial"
    return roles


def is_space_time(df: DataFrame) -> bool:
    """Whether a table has a temporal or spatial attribute at all."""
    return bool({"temporal", "spatial"} & set(detect_roles(df).values()))


def impute_zero(df: DataFrame, column: str) -> DataFrame:
    return df.withColumn(column, F.coalesce(F.col(column), F.lit(0.0)))


def impute_mean(df: DataFrame, column: str) -> DataFrame:
    mean = df.agg(F.avg(column).alias("_m"))
    return df.crossJoin(F.broadcast(mean)).withColumn(column, F.coalesce(F.col(column), F.col("_m"))).drop("_m")


def impute_group_mean(df: DataFrame, column: str, group: str) -> DataFrame:
    """Means by group join back as a small table of groups; no window gathers a group in one task."""
    means = df.groupBy(F.col(group).alias("_g")).agg(F.avg(column).alias("_m"))
    return df.join(means, F.col(group).eqNullSafe(F.col("_g")), "left").withColumn(column, F.coalesce(F.col(column), F.col("_m"))).drop("_g", "_m")


Imputer = Callable[[DataFrame, str], DataFrame]


def corpus_stats(finest: DataFrame) -> DataFrame:
    """Rows, days, nations and attributes of every logical table; rows are counted on one attribute of each."""
    first = finest.groupBy("ds").agg(F.min("attr").alias("attr"))
    n = finest.join(first, ["ds", "attr"]).groupBy("ds").agg(F.sum("cnt").alias("n_rows"))
    seen = finest.groupBy("ds").agg(F.countDistinct("day").alias("n_days"), F.countDistinct("nation").alias("n_nations"), F.countDistinct("attr").alias("n_attrs"))
    return seen.join(n, "ds").select("ds", "n_rows", "n_days", "n_nations", "n_attrs")
