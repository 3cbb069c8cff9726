"""The efficiency baseline and the ablations as complete pipelines over cells, and their times by stage."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from stcorr.baselines.minhash import candidates, exact_overlaps
from stcorr.baselines.sketch import build_sketch, sketch_corr
from stcorr.metrics import StageTimer
from stcorr.operators import correlate as C
from stcorr.operators.discover import build_index, calibrate_gamma, choose, costs, discover, discover_exhaustive, discover_hybrid, discover_index, keys_of, named_pairs, pairs_by_lists, pairs_by_matrix
from stcorr.operators.gram import gram_sums
from stcorr.operators.profile import profile_variables
from stcorr.sources.store import checkpointed, discard, kept, sized


def naive_pipeline(cells: DataFrame, overlap: int) -> DataFrame:
    """Index search, an outer join for each pair, three fills, one coefficient per pair."""
    return C.outer_naive_all(cells, discover_index(keys_of(cells), overlap))


def our_pipeline(cells: DataFrame, overlap: int, strategy: str = "cost", vectorised: bool = False, gamma: float | None = 1.0) -> DataFrame:
    """Joinable pairs by ``strategy``, then all coefficients from inner-join sums and profiles; without gamma it is calibrated."""
    joinable = discover(keys_of(cells), overlap, strategy, gamma)
    return C.correlate_all(cells, joinable, sums=gram_sums if vectorised else C.pair_sums)


def _joined_tables(cells: DataFrame, joinable: DataFrame) -> DataFrame:
    """(ds_x, ds_y, vars_x, vars_y, x, y): the inner join of every joinable pair of tables, a row per shared unit.

    ``x`` and ``y`` are arrays of values in the order of ``vars_x`` and ``vars_y``; a missing value is null.
    """
    names = sized(cells.groupBy("ds").agg(F.array_sort(F.collect_set("var")).alias("vars")), 512)
    wide = cells.groupBy("ds", "unit").agg(F.map_from_entries(F.collect_list(F.struct("var", "v"))).alias("m")).join(names, "ds")
    wide = wide.select("ds", "unit", "vars", F.transform("vars", lambda v: F.try_element_at("m", v)).alias("values"))
    x, y = (wide.select("unit", F.col("ds").alias(f"ds_{s}"), F.col("vars").alias(f"vars_{s}"), F.col("values").alias(s)) for s in "xy")
    return x.join(y, "unit").where("ds_x < ds_y").join(sized(joinable).select("ds_x", "ds_y"), ["ds_x", "ds_y"], "left_semi").drop("unit")


def _matrix_rows(v: np.ndarray, w: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Matched values and coefficient of every column of ``v`` with every column of ``w``, as matrix products."""
    m, o = (~np.isnan(v)).astype(float), (~np.isnan(w)).astype(float)
    centre = lambda a, has: np.where(has > 0, a - np.where(has > 0, a, 0).sum(0) / np.maximum(has.sum(0), 1), 0)
    v, w = centre(v, m), centre(w, o)
    n, sx, sy, sxx, syy, sxy = m.T @ o, v.T @ o, m.T @ w, (v * v).T @ o, m.T @ (w * w), v.T @ w
    p, q = n * sxx - sx * sx, n * syy - sy * sy
    with np.errstate(divide="ignore", invalid="ignore"):
        r = np.where((n > 1) & (p > 1e-11 * n * sxx) & (q > 1e-11 * n * syy), (n * sxy - sx * sy) / np.sqrt(p * q), np.nan)
    return n.astype(int), r


def _scalar_rows(v: np.ndarray, w: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The same, one pair of columns and one value after the other."""
    n, r = np.zeros((v.shape[1], w.shape[1]), int), np.full((v.shape[1], w.shape[1]), np.nan)
    for i in range(v.shape[1]):
        for j in range(w.shape[1]):
            both = [(p, q) for p, q in zip(v[:, i].tolist(), w[:, j].tolist(), strict=True) if p == p and q == q]
            k = n[i, j] = len(both)
            mp, mq = (sum(z) / k for z in zip(*both, strict=True)) if k else (0.0, 0.0)
            ss = tt = st = 0.0
            for p, q in both:
                p, q = p - mp, q - mq
                ss, tt, st = ss + p * p, tt + q * q, st + p * q
            if k > 1 and ss > 1e-11 * max(k * mp * mp, ss) and tt > 1e-11 * max(k * mq * mq, tt):
                r[i, j] = st / (ss * tt) ** 0.5
    return n, r


def table_pair_correlations(joined: DataFrame, vectorised: bool) -> DataFrame:
    """Coefficients of every pair of tables from its materialised join: one matrix product, or one variable pair after the other.

    The ablation of the matrix form; a group is the join of two tables. Units at which a variable has no value are left
    out for its pairs.
    """

    def work(frame: pd.DataFrame) -> pd.DataFrame:
        v, w = (np.array(frame[s].tolist(), float) for s in "xy")
        n, r = (_matrix_rows if vectorised else _scalar_rows)(v, w)
        i, j = np.nonzero(n)
        a, b = (np.array(list(frame[f"vars_{s}"].iloc[0]), object) for s in "xy")
        return pd.DataFrame({"ds_x": frame["ds_x"].iloc[0], "var_x": a[i], "ds_y": frame["ds_y"].iloc[0], "var_y": b[j], "n": n[i, j], "r": r[i, j]})

    out = joined.groupBy("ds_x", "ds_y").applyInPandas(work, "ds_x string, var_x string, ds_y string, var_y string, n long, r double")
    return out.withColumn("r", F.nanvl("r", F.lit(None).cast("double")))


def corpus_correlations(cells: DataFrame, joinable: DataFrame, vectorised: bool) -> DataFrame:
    return table_pair_correlations(_joined_tables(cells, joinable), vectorised)


def _timed(timer: StageTimer, name: str, df: DataFrame) -> DataFrame:
    """Stores ``df`` and books the time under ``name``."""
    with timer.stage(name):
        return checkpointed(df)


def stage_times(cells: DataFrame, overlap: int, gamma: float | None = None) -> dict[str, float]:
    """Seconds of the stages filter, materialise and correlate of our plan and of the outer-join baseline.

    Cells are stored and profiled before (offline). Both begin with the same joinable pairs where the other stages are
    compared; ``ours`` and ``naive`` are totals, each with its own way of finding them.
    """
    cells, t = kept(cells), StageTimer()
    prof = checkpointed(profile_variables(cells))
    keys = checkpointed(keys_of(cells))
    index = build_index(keys)
    gamma = calibrate_gamma(index) if gamma is None else gamma
    with t.stage("ours.filter"):
        joinable = checkpointed(discover_hybrid(None, overlap, gamma, index=index))
    sums = _timed(t, "ours.materialise", C.pair_sums(C.centred(cells, prof), joinable))
    done = _timed(t, "ours.correlate", C.finish(sums, prof, joinable))
    listed = _timed(t, "naive.filter", discover_index(keys, overlap))
    full = _timed(t, "naive.materialise", C.outer_joined(cells, listed))
    told = _timed(t, "naive.correlate", C.fill_policies(full))
    for side in ("ours", "naive"):
        t.seconds[side] = sum(t.seconds[f"{side}.{s}"] for s in ("filter", "materialise", "correlate"))
    discard(sums, done, full, told)
    return t.seconds


def discovery_times(cells: DataFrame, overlap: int, gamma: float | None = None, rounds: int = 3) -> dict[str, float]:
    """Median seconds of each way to find joinable pairs over stored keys and a stored index, without materialising joins.

    The inverted index with its sample is an offline product and not timed. ``index`` unfolds the lists of all tables,
    ``exhaustive`` joins all keys with all keys, ``cost`` estimates, chooses, and finds.
    """
    keys = checkpointed(keys_of(cells))
    index = build_index(keys)
    gamma = calibrate_gamma(index) if gamma is None else gamma
    ranks = [r["rank"] for r in index.tables.select("rank").collect()]
    ways = {
        "index": lambda: named_pairs(index, pairs_by_lists(index, ranks), overlap),
        "exhaustive": lambda: discover_exhaustive(keys, overlap),
        "cost": lambda: discover_hybrid(None, overlap, gamma, index=index),
    }
    took: dict[str, list[float]] = {name: [] for name in ways}
    for _ in range(rounds):
        for name, way in ways.items():
            t = StageTimer()
            with t.stage(name):
                t.run(name + ".run", way())
            took[name].append(t.seconds[name])
    return {name: sorted(x)[len(x) // 2] for name, x in took.items()} | {"gamma": gamma}


def vectorisation_times(cells: DataFrame, overlap: int) -> dict[str, float]:
    """Seconds of the scalar loop and of the matrix product over the same materialised joins of the whole corpus."""
    t = StageTimer()
    joined = checkpointed(_joined_tables(cells, discover_index(keys_of(cells), overlap)))
    t.run("warm", table_pair_correlations(joined, True))
    t.run("matrix", table_pair_correlations(joined, True))
    t.run("scalar", table_pair_correlations(joined, False))
    discard(joined)
    return {k: t.seconds[k] for k in ("scalar", "matrix")}


def sketch_times(cells: DataFrame, overlap: int, k: int) -> dict[str, float]:
    """Seconds of the sketch pipeline by stage: filter, materialise (the sketch), correlate."""
    cells, t = kept(cells), StageTimer()
    joinable = _timed(t, "filter", discover_index(keys_of(cells), overlap))
    sketch = _timed(t, "materialise", build_sketch(cells, k))
    t.run("correlate", sketch_corr(sketch, joinable))
    return t.seconds


def filter_times(cells: DataFrame, overlap: int, containment: float) -> dict[str, float]:
    """Seconds of the min-hash pipeline by stage: filter (candidates and validation), materialise, correlate."""
    cells, t = kept(cells), StageTimer()
    prof, keys = checkpointed(profile_variables(cells)), checkpointed(keys_of(cells))
    joinable = _timed(t, "filter", exact_overlaps(keys, candidates(keys, containment)).where(F.col("overlap") >= overlap))
    sums = _timed(t, "materialise", C.pair_sums(C.centred(cells, prof), joinable))
    t.run("correlate", C.finish(sums, prof, joinable))
    return t.seconds


def cost_accuracy(cells: DataFrame, overlap: int, tables: list[str], gamma: float | None = None) -> DataFrame:
    """The model's costs of both ways for some tables beside the seconds each way takes for that table alone."""
    keys = checkpointed(keys_of(cells))
    index = build_index(keys)
    gamma = calibrate_gamma(index) if gamma is None else gamma
    model = checkpointed(choose(costs(None, overlap, gamma, index=index)))
    spark, rows = cells.sparkSession, []
    for name in tables:
        one = [r["rank"] for r in model.where(F.col("ds") == name).select("rank").collect()]
        t = StageTimer()
        for way, run in (("index", pairs_by_lists), ("exhaustive", pairs_by_matrix)):
            t.run(way, run(index, one))
        rows.append((name, t.seconds["index"], t.seconds["exhaustive"]))
    timed = spark.createDataFrame(rows, "ds string, index_s double, exhaustive_s double")
    return model.join(timed, "ds").select("ds", "k", "c_all", "c_index", "strategy", "index_s", "exhaustive_s")
