"""Pair sums by matrix products: tiles of variables, dense blocks of units, partial sums that add up."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from stcorr.operators.correlate import PAIR
from stcorr.sources.store import sized

#: Variables of one block and units of one slice of a tile, on average: two blocks of doubles by one slice are 32 MB.
BLOCK_VARIABLES, SLICE_UNITS = 512, 4096

_OUT = "ds_x string, var_x string, ds_y string, var_y string, n long, sx double, sy double, sxx double, syy double, sxy double"


def _products(frame: pd.DataFrame, across: bool) -> pd.DataFrame:
    """Sums of all variable pairs of one tile: values V and presence M give everything as products.

    ``across``: the tile is of two blocks, and only pairs of one variable of each count.
    """
    frame = frame[frame["c"].notna()]
    key = frame[["ds", "var"]].apply(tuple, axis=1) if not len(frame) else pd.Series(list(zip(frame["ds"], frame["var"], strict=True)), frame.index)
    col, names = pd.factorize(key, sort=True)
    row = pd.factorize(frame["unit"])[0]
    v = np.zeros((row.max(initial=-1) + 1, len(names)))
    m = np.zeros_like(v)
    v[row, col], m[row, col] = frame["c"].to_numpy(), 1.0
    n, s, q, g = m.T @ m, v.T @ m, (v * v).T @ m, v.T @ v
    ds, var = (np.array([x[k] for x in names], object) for k in (0, 1))
    block = np.zeros(len(names), np.int64)
    block[col] = frame["b"].to_numpy()
    wanted = (n > 0) & (ds[:, None] < ds[None, :]) if len(names) else np.zeros((0, 0), bool)
    if across:
        wanted &= block[:, None] != block[None, :]
    i, j = np.nonzero(wanted)
    return pd.DataFrame({"ds_x": ds[i], "var_x": var[i], "ds_y": ds[j], "var_y": var[j], "n": n[i, j].astype(np.int64), "sx": s[i, j], "sy": s[j, i], "sxx": q[i, j], "syy": q[j, i], "sxy": g[i, j]})


def gram_sums(cells: DataFrame, joinable: DataFrame | None = None, blocks: int | None = None, unit_blocks: int | None = None) -> DataFrame:
    """The same rows as ``pair_sums``, from dense products.

    Variables fall into ``blocks`` by hash; each cell goes to the tiles of its block with every block. A tile is cut by
    unit hash into ``unit_blocks``. Without these numbers they follow from those of variables and units, so that a task
    holds a matrix of about ``BLOCK_VARIABLES`` by ``SLICE_UNITS`` at any size, and no unit, however common, makes pair
    rows.
    """
    if joinable is not None:
        joinable = sized(joinable)
        cells = cells.join(joinable.select(F.explode(F.array("ds_x", "ds_y")).alias("ds")).distinct(), "ds", "left_semi")
    if blocks is None or unit_blocks is None:
        row = cells.agg(F.approx_count_distinct(F.struct("ds", "var")).alias("v"), F.approx_count_distinct("unit").alias("u")).first()
        blocks = blocks or max(1, -(-row["v"] // BLOCK_VARIABLES))
        unit_blocks = unit_blocks or max(1, -(-row["u"] // SLICE_UNITS))
    block = F.pmod(F.xxhash64("ds", "var"), F.lit(blocks)).cast("int")
    tiled = cells.withColumn("b", block).withColumn("o", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))))
    tiled = tiled.select("unit", "ds", "var", "c", "b", F.least("b", "o").alias("i"), F.greatest("b", "o").alias("j"), F.pmod(F.xxhash64("unit"), F.lit(unit_blocks)).alias("u"))

    def work(frame: pd.DataFrame) -> pd.DataFrame:
        return _products(frame, int(frame["i"].iloc[0]) != int(frame["j"].iloc[0]))

    part = tiled.groupBy("i", "j", "u").applyInPandas(work, _OUT)
    sums = part.groupBy(*PAIR).agg(*[F.sum(c).alias(c) for c in ("n", "sx", "sy", "sxx", "syy", "sxy")])
    return sums if joinable is None else sums.join(joinable.select("ds_x", "ds_y"), ["ds_x", "ds_y"], "left_semi")


def corr_matrix(cells: DataFrame, ds_x: str, ds_y: str) -> DataFrame:
    """All coefficients of two tables as one matrix product over their inner join, centred columns by column norms."""
    own = cells.where(F.col("ds").isin(ds_x, ds_y) & F.col("v").isNotNull()).withColumn("one", F.lit(1))

    def work(frame: pd.DataFrame) -> pd.DataFrame:
        wide = frame.pivot_table(index="unit", columns=["ds", "var"], values="v").dropna()
        a, b = (wide[d].to_numpy() if d in wide.columns.get_level_values(0) else np.zeros((0, 0)) for d in (ds_x, ds_y))
        if not a.size or not b.size:
            return pd.DataFrame({"var_x": [], "var_y": [], "n": [], "r": []})
        a, b = a - a.mean(0), b - b.mean(0)
        norm = np.linalg.norm(a, axis=0)[:, None] * np.linalg.norm(b, axis=0)[None, :]
        with np.errstate(divide="ignore", invalid="ignore"):
            r = np.where(norm > 0, (a.T @ b) / norm, np.nan)
        x, y = wide[ds_x].columns, wide[ds_y].columns
        return pd.DataFrame([(p, q, len(wide), None if np.isnan(r[i, j]) else r[i, j]) for i, p in enumerate(x) for j, q in enumerate(y)], columns=["var_x", "var_y", "n", "r"])

    return own.groupBy("one").applyInPandas(work, "var_x string, var_y string, n long, r double")


def corr_loop(cells: DataFrame, ds_x: str, ds_y: str) -> DataFrame:
    """The ablation: the same coefficients with one aggregate expression per pair of variables and no matrices."""
    from stcorr.functions.stats import pearson

    names = {d: [r["var"] for r in cells.where(F.col("ds") == d).select("var").distinct().orderBy("var").collect()] for d in (ds_x, ds_y)}
    x, y = (cells.where(F.col("ds") == d).groupBy("unit").pivot("var", names[d]).agg(F.first("v")) for d in (ds_x, ds_y))
    x, y = (t.select("unit", *[F.col(f"`{v}`").alias(f"{s}_{v}") for v in names[d]]) for t, s, d in ((x, "x", ds_x), (y, "y", ds_y)))
    both = x.join(y, "unit").dropna()
    row = both.agg(F.count("*").alias("n"), *[pearson(F.col(f"`x_{a}`"), F.col(f"`y_{b}`")).alias(f"{a}~{b}") for a in names[ds_x] for b in names[ds_y]])
    parts = [F.struct(F.lit(a).alias("var_x"), F.lit(b).alias("var_y"), "n", F.col(f"`{a}~{b}`").alias("r")) for a in names[ds_x] for b in names[ds_y]]
    return row.select(F.explode(F.array(*parts)).alias("s")).select("s.*")
