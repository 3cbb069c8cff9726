"""Variable selection for causal questions, augmented matrices, and the tasks over the planted fixture."""

from __future__ import annotations

import time

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from stcorr.causal.lingam import direct_lingam, total_effects
from stcorr.model import CausalTask
from stcorr.operators.correlate import adjust, correlate_all
from stcorr.operators.discover import discover_index, keys_of, table_sizes
from stcorr.operators.graph import build_graph, louvain
from stcorr.sources.store import checkpointed, kept, sized

TASKS = [
    CausalTask("T1", "x3", "causes", frozenset({("x0", 1), ("x1", 1), ("x2", -1)})),
    CausalTask("T2", "x1", "causes", frozenset({("x0", 1)})),
    CausalTask("T3", "x2", "causes", frozenset({("x0", -1)})),
    CausalTask("T4", "x1", "effects", frozenset({("x3", 1)})),
    CausalTask("T5", "x0", "effects", frozenset({("x1", 1), ("x2", -1), ("x3", 1)})),
]
SELECTORS = ("no_join", "join_all", "join_containment", "join_corr", "join_cluster")


def select_no_join(cells: DataFrame, primary: str) -> DataFrame:
    """Variables of the primary table alone."""
    return cells.where(F.col("ds") == primary).select("ds", "var").distinct()


def _partners(pairs: DataFrame, primary: str) -> DataFrame:
    """The other table and the shared units of every joinable pair of the primary table; counted before it is broadcast."""
    own = pairs.where((F.col("ds_x") == primary) | (F.col("ds_y") == primary))
    return sized(own.select(F.when(F.col("ds_x") == primary, F.col("ds_y")).otherwise(F.col("ds_x")).alias("ds"), "overlap"))


def select_join_all(cells: DataFrame, primary: str, overlap: int, pairs: DataFrame | None = None) -> DataFrame:
    """Variables of every joinable table."""
    pairs = discover_index(keys_of(cells), overlap) if pairs is None else pairs
    return cells.select("ds", "var").distinct().join(_partners(pairs, primary).select("ds"), "ds", "left_semi").union(select_no_join(cells, primary))


def select_join_containment(cells: DataFrame, primary: str, overlap: int, least: float = 0.2, pairs: DataFrame | None = None) -> DataFrame:
    """Variables of joinable tables that hold more than ``least`` of the primary's units."""
    keys = keys_of(cells)
    pairs = discover_index(keys, overlap) if pairs is None else pairs
    k = table_sizes(keys).where(F.col("ds") == primary).select("k")  # one row
    other = _partners(pairs, primary).crossJoin(F.broadcast(k)).where(F.col("overlap") > least * F.col("k")).select("ds")
    return cells.select("ds", "var").distinct().join(other, "ds", "left_semi").union(select_no_join(cells, primary))


def _touching(corrs: DataFrame, ds: str, var: str) -> DataFrame:
    x = corrs.where((F.col("ds_x") == ds) & (F.col("var_x") == var)).select(F.col("ds_y").alias("ds"), F.col("var_y").alias("var"))
    return x.union(corrs.where((F.col("ds_y") == ds) & (F.col("var_y") == var)).select("ds_x", "var_x"))


def select_join_corr(corrs: DataFrame, cells: DataFrame, primary: str, target: str, alpha: float = 0.05) -> DataFrame:
    """Variables with a significant correlation with the target, beside the primary's own."""
    return _touching(corrs.where(F.col("p") <= alpha), primary, target).union(select_no_join(cells, primary)).distinct()


def select_join_cluster(corrs: DataFrame, labels: DataFrame, cells: DataFrame, primary: str, target: str, alpha: float = 0.05) -> DataFrame:
    """Those of them that share the target's cluster."""
    own = labels.where(F.col("node") == f"{primary}.{target}").select("community")
    mates = labels.join(F.broadcast(own), "community", "left_semi").select("node")
    return select_join_corr(corrs, cells, primary, target, alpha).join(mates, F.concat_ws(".", "ds", "var") == F.col("node"), "left_semi").union(select_no_join(cells, primary)).distinct()


def augment(cells: DataFrame, primary: str, variables: list[tuple[str, str]]) -> DataFrame:
    """One row per unit of the primary table, a column per variable; missing values are the column's mean."""
    names = [f"{d}.{v}" for d, v in variables]
    units = cells.where(F.col("ds") == primary).select("unit").distinct()
    wide = cells.withColumn("name", F.concat_ws(".", "ds", "var")).where(F.col("name").isin(names)).join(units, "unit", "left_semi").groupBy("unit").pivot("name", names).agg(F.first("v"))
    wide = units.join(wide, "unit", "left")
    means = wide.agg(*[F.avg(f"`{n}`").alias(f"m{i}") for i, n in enumerate(names)])
    return wide.crossJoin(F.broadcast(means)).select("unit", *[F.coalesce(F.col(f"`{n}`"), F.col(f"m{i}")).alias(n) for i, n in enumerate(names)])


def f1(found: set, truth: set) -> float | None:
    """Harmonic mean of precision and recall; None where nothing is right."""
    hit = len(found & truth)
    return None if not hit else 2 * hit / (len(found) + len(truth))


def answer(matrix: pd.DataFrame, target: str, direction: str, least: float = 0.1) -> set[tuple[str, int]]:
    """Causes or effects of the target, each with the sign of its effect, by total effects in the discovered order."""
    names = list(matrix.columns)
    if len(names) < 2:
        return set()
    _, b = direct_lingam(matrix.to_numpy(float))
    t = total_effects(b)
    i = names.index(target)
    line = t[i, :] if direction == "causes" else t[:, i]
    return {(n, 1 if e > 0 else -1) for n, e in zip(names, line, strict=True) if n != target and abs(e) >= least}


def evaluate_tasks(cells: DataFrame, overlap: int = 10, alpha: float = 0.05, corrs: DataFrame | None = None) -> DataFrame:
    """Variables, answers, F1 and seconds of every selector on every task.

    A variable is a column of a table (ds.var); one that many tables call alike is a column for each. An answer is right
    if name and sign are. The tasks' matrices (units by chosen variables) are small groups; each goes to one task of a
    grouped map, where the seconds are those of causal discovery.
    """
    cells = kept(cells)
    pairs = checkpointed(discover_index(keys_of(cells), overlap))
    corrs = kept(adjust(correlate_all(cells, pairs), "bh", alpha) if corrs is None else corrs)
    labels = checkpointed(louvain(build_graph(corrs.where("significant"))))
    chosen = []
    for t in TASKS:
        primary = f"pl_{t.target}"
        ways = {
            "no_join": select_no_join(cells, primary),
            "join_all": select_join_all(cells, primary, overlap, pairs),
            "join_containment": select_join_containment(cells, primary, overlap, pairs=pairs),
            "join_corr": select_join_corr(corrs, cells, primary, t.target, alpha),
            "join_cluster": select_join_cluster(corrs, labels, cells, primary, t.target, alpha),
        }
        chosen += [w.select(F.lit(t.name).alias("task"), F.lit(s).alias("selector"), F.lit(t.target).alias("target"), "ds", "var") for s, w in ways.items()]
    picks = chosen[0]
    for c in chosen[1:]:
        picks = picks.unionByName(c)
    units = cells.select(F.col("ds").alias("p_ds"), F.col("unit").alias("p_unit")).distinct()
    rows = sized(picks).join(cells, ["ds", "var"]).join(units, (F.concat(F.lit("pl_"), "target") == F.col("p_ds")) & (F.col("p_unit") == F.col("unit")), "left_semi")
    by_name = {t.name: (f"pl_{t.target}.{t.target}", t.direction, t.truth) for t in TASKS}

    def work(frame: pd.DataFrame) -> pd.DataFrame:
        task, selector = frame["task"].iloc[0], frame["selector"].iloc[0]
        target, direction, truth = by_name[task]
        wide = frame.assign(name=frame["ds"] + "." + frame["var"]).pivot_table(index="unit", columns="name", values="v", aggfunc="first")
        wide = wide.fillna(wide.mean())
        began = time.perf_counter()
        found = answer(wide, target, direction) if target in wide.columns else set()
        took = time.perf_counter() - began
        found = {(n.split(".")[1] if n.startswith("pl_") else n, s) for n, s in found}
        score = f1(found, set(truth))
        told = ",".join(f"{'+' if s > 0 else '-'}{n}" for n, s in sorted(found))
        return pd.DataFrame({"task": [task], "selector": [selector], "n_vars": [wide.shape[1]], "found": [told], "f1": [np.nan if score is None else score], "seconds": [took]})

    out = rows.groupBy("task", "selector").applyInPandas(work, "task string, selector string, n_vars long, found string, f1 double, seconds double")
    return out.withColumn("f1", F.nanvl("f1", F.lit(None).cast("double")))


__all__ = ["SELECTORS", "TASKS", "answer", "augment", "evaluate_tasks", "f1"]
