"""Maps from raw keys to units of a granularity."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from stcorr.model import CENSUS_PREFIX, TIME


def time_unit(col: Column | str, level: str) -> Column:
    """The unit (text) of a timestamp or date at a level; works for times with and without a zone."""
    c = F.col(col) if isinstance(col, str) else col
    day = c.cast("date")
    if level == "hour":
        return F.date_format(c, "yyyy-MM-dd HH")
    if level == "day":
        return F.date_format(day, "yyyy-MM-dd")
    if level == "month":
        return F.date_format(day, "yyyy-MM")
    if level == "quarter":
        return F.concat(F.date_format(day, "yyyy"), F.lit("-Q"), F.quarter(day))
    if level == "week":
        return F.concat(F.lpad(F.extract(F.lit("YEAROFWEEK"), day).cast("string"), 4, "0"), F.lit("-W"), F.lpad(F.weekofyear(day).cast("string"), 2, "0"))
    if level == "year":
        return F.date_format(day, "yyyy")
    raise ValueError(level)


def coarser_time(unit: Column, fine: str, coarse: str) -> Column:
    """The coarse unit of a fine unit, both text; only where the hierarchy has a map."""
    if not TIME.dominates(fine, coarse):
        raise ValueError(f"{fine} does not map into {coarse}")
    if fine == coarse:
        return unit
    if coarse == "day":
        return F.substring(unit, 1, 10)
    if coarse == "month":
        return F.substring(unit, 1, 7)
    if coarse == "year":
        return F.substring(unit, 1, 4)
    if coarse == "quarter":
        return F.concat(F.substring(unit, 1, 4), F.lit("-Q"), F.ceil(F.substring(unit, 6, 2).cast("int") / 3))
    return time_unit(F.to_date(F.substring(unit, 1, 10)), coarse)


_LEVELS = [("hour", r"^\d{4}-\d{2}-\d{2}[ T]\d{2}"), ("day", r"^\d{4}-\d{2}-\d{2}$"), ("month", r"^\d{4}-\d{2}$"), ("quarter", r"^\d{4}[ -]?[Qq][1-4]$"), ("year", r"^\d{4}$")]


def level_of(col: Column) -> Column:
    """The level that the spelling of a temporal value shows, null if none."""
    out = F.lit(None).cast("string")
    for name, pattern in reversed(_LEVELS):
        out = F.when(F.trim(col).rlike(pattern), F.lit(name)).otherwise(out)
    return out


def canonical(col: Column) -> Column:
    """One spelling for a unit: trimmed, quarters as 2023-Q2."""
    t = F.upper(F.trim(col))
    return F.regexp_replace(t, r"^(\d{4})[ -]?Q([1-4])$", "$1-Q$2")


def infer_level(df: DataFrame, column: str) -> str | None:
    """The finest level that every value of a mixed attribute maps into; reads one distinct level per task."""
    seen = {r[0] for r in df.select(level_of(F.col(column).cast("string")).alias("l")).where("l is not null").distinct().collect()}
    return TIME.covering(seen) if seen else None


def census_unit(code: Column, level: str) -> Column:
    return F.substring(code, 1, CENSUS_PREFIX[level])
