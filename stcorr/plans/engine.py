"""Whole runs from one set of options: a table in and what augments it, or the whole collection in."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from stcorr.model import RunConfig
from stcorr.operators import correlate as C
from stcorr.operators import distill
from stcorr.operators.discover import discover, keys_of
from stcorr.operators.gram import gram_sums
from stcorr.operators.profile import profile_variables
from stcorr.operators.transform import corpus_cells
from stcorr.sources.store import checkpointed


@dataclass(frozen=True)
class Run:
    """The stored products of a run, each of which later steps and users read."""

    cells: DataFrame
    profiles: DataFrame
    joinable: DataFrame
    correlations: DataFrame
    kept: DataFrame


def discover_corpus(spark: SparkSession, sf_dir: str, config: RunConfig | None = None) -> Run:
    """Offline: cells and profiles. Online: joinable pairs by the chosen strategy, coefficients, adjustment, filter.

    ``deletion`` "listwise" leaves out cells of units at which a table lacks a value of any of its variables.
    """
    c = config or RunConfig()
    cells = corpus_cells(spark, sf_dir, c.kind, c.time, c.space)
    if c.deletion == "listwise":
        cells = C.complete_units(cells)
    elif c.deletion != "pairwise":
        raise ValueError(c.deletion)
    cells = checkpointed(cells)
    profiles = checkpointed(profile_variables(cells))
    keys = checkpointed(keys_of(cells))
    joinable = checkpointed(discover(keys, c.overlap, c.strategy, c.gamma, c.sample_fraction))
    sums = None if c.dense is None else gram_sums if c.dense else C.pair_sums
    corrs = checkpointed(C.adjust(C.correlate_all(cells, joinable, profiles, sums), c.adjust, c.alpha))
    return Run(cells, profiles, joinable, corrs, C.filter_correlations(corrs, c.r_min, c.alpha))


def discover_for(run: Run, ds: str) -> DataFrame:
    """What of a run concerns one table."""
    return run.kept.where((F.col("ds_x") == ds) | (F.col("ds_y") == ds))


def clusters(run: Run, config: RunConfig | None = None) -> DataFrame:
    """Variable clusters of the kept correlations under the best thresholds."""
    return distill.distill(run.kept, sigma=(config or RunConfig()).sigma)
