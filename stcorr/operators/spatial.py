"""Points to polygons by grid cells and an exact ray test."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def assign_polygon(points: DataFrame, polygons: DataFrame, cell: float) -> DataFrame:
    """Adds to each point (lon, lat) the ``unit`` of every polygon (xs, ys: corners in order) that holds it.

    Polygons are listed under all grid cells of their box, points under one; the equi-join on cells leaves few
    candidates, which the even-odd rule decides in plain expressions. A polygon's left and lower edges are inside.
    """
    span = lambda c: F.sequence(F.floor(F.array_min(c) / cell), F.floor(F.array_max(c) / cell))
    listed = polygons.withColumn("gx", F.explode(span("xs"))).withColumn("gy", F.explode(span("ys")))
    pts = points.withColumn("gx", F.floor(F.col("lon") / cell)).withColumn("gy", F.floor(F.col("lat") / cell))
    edges = F.transform(F.sequence(F.lit(0), F.size("xs") - 1), lambda i: F.struct(F.get("xs", i).alias("x1"), F.get("ys", i).alias("y1"), F.get("xs", (i + 1) % F.size("xs")).alias("x2"), F.get("ys", (i + 1) % F.size("ys")).alias("y2")))
    crosses = lambda e: ((e["y1"] > F.col("lat")) != (e["y2"] > F.col("lat"))) & (F.col("lon") < e["x1"] + (F.col("lat") - e["y1"]) * F.try_divide(e["x2"] - e["x1"], e["y2"] - e["y1"]))
    inside = F.size(F.filter(edges, crosses)) % 2 == 1
    return pts.join(listed, ["gx", "gy"]).where(inside).drop("gx", "gy", "xs", "ys")
