"""Range selection: the engine after a predicate on time or place; the most and least covered units."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def with_range(finest: DataFrame, day_from: str | None = None, day_to: str | None = None, nations: list[int] | None = None) -> DataFrame:
    """States of a day range (ends included) and places; the predicate reaches the scan of stored states."""
    if day_from is not None:
        finest = finest.where(F.col("day") >= F.lit(day_from).cast("date"))
    if day_to is not None:
        finest = finest.where(F.col("day") <= F.lit(day_to).cast("date"))
    return finest.where(F.col("nation").isin(nations)) if nations is not None else finest


def year_coverage(finest: DataFrame) -> DataFrame:
    """Tables and rows of every year."""
    first = finest.groupBy("ds", "day").agg(F.max("cnt").alias("cnt")) if "nation" not in finest.columns else finest.groupBy("ds", "day", "nation").agg(F.max("cnt").alias("cnt"))
    return first.where("day is not null").groupBy(F.year("day").alias("year")).agg(F.countDistinct("ds").alias("n_tables"), F.sum("cnt").alias("n_rows"))


def busiest_unit(finest: DataFrame) -> DataFrame:
    return year_coverage(finest).orderBy(F.desc("n_tables"), F.desc("n_rows"), "year").limit(1)


def rarest_unit(finest: DataFrame) -> DataFrame:
    return year_coverage(finest).orderBy("n_tables", "n_rows", "year").limit(1)
