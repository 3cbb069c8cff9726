"""User-defined surfaces: table functions, grouped aggregates, SQL functions."""

import numpy as np
import pandas as pd
from pyspark.sql import Row, SparkSession
from pyspark.sql import functions as F


@F.udtf(returnType="key_kind string, unit_key string")
class ExpandKeys:
    """Rows for the time key, the place key, and both of one base row."""

    def eval(self, t: str, s: str):
        if t is not None:
            yield "T", t
        if s is not None:
            yield "S", s
        if t is not None and s is not None:
            yield "TS", f"{t}|{s}"


@F.udtf(returnType="level int, threshold double")
class ThresholdGrid:
    """Equal steps from least to largest; direction -1 walks down."""

    def eval(self, low: float, high: float, steps: int, direction: int):
        for i in range(steps + 1):
            x = low + (high - low) * i / max(steps, 1)
            yield i, x if direction >= 0 else high + low - x


@F.udtf(returnType="node string, community string")
class Communities:
    """Communities of the edges (src, dst, w) of one partition of a table argument, each named by one of its nodes."""

    def __init__(self):
        self.edges = []

    def eval(self, row: Row):
        self.edges.append((row["src"], row["dst"], row["w"]))

    def terminate(self):
        from stcorr.operators.graph import louvain_frame

        if self.edges:
            yield from sorted(louvain_frame(*(np.array(x) for x in zip(*self.edges, strict=True))).items())


def pearson_policy(policy: str):
    """Grouped aggregate over (x, y) with nulls under a policy; a reference for tests, not the production path."""
    @F.pandas_udf("double")
    def run(x: pd.Series, y: pd.Series) -> float:
        if policy == "drop":
            ok = x.notna() & y.notna()
            x, y = x[ok], y[ok]
        elif policy == "zero":
            x, y = x.fillna(0.0), y.fillna(0.0)
        else:
            x, y = x.fillna(x.mean()), y.fillna(y.mean())
        sx, sy = np.std(x), np.std(y)
        return float(((x - x.mean()) * (y - y.mean())).mean() / (sx * sy)) if len(x) > 1 and sx > 0 and sy > 0 else None

    return run


def register_functions(spark: SparkSession) -> None:
    """Names for SQL."""
    spark.udtf.register("expand_keys", ExpandKeys)
    spark.udtf.register("threshold_grid", ThresholdGrid)
    spark.udtf.register("communities", Communities)
    spark.sql("create or replace temporary function unit_quarter(t date) returns string return concat(date_format(t, 'yyyy'), '-Q', quarter(t))")
