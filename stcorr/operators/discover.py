"""Which aligned tables share enough units: postings, index search, exhaustive joins, cost model, hybrid."""

from __future__ import annotations

import time
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from stcorr.sources.store import checkpointed, small

#: Units that a sample for the cost model has on average; it does not grow with the corpus.
SAMPLE_UNITS = 2_000
#: Table pairs that one task counts at once by a matrix.
MATRIX_CELLS = 1 << 22


def keys_of(cells: DataFrame) -> DataFrame:
    """Distinct (unit, ds) of cells; null units align with nothing."""
    return cells.where("unit is not null").select("unit", "ds").distinct()


def table_sizes(keys: DataFrame) -> DataFrame:
    """Keys of every table and its rank in the processing order (fewest keys first, then name).

    One row per table, so the window sorts as many rows as there are tables.
    """
    return keys.groupBy("ds").agg(F.count("*").alias("k")).withColumn("rank", F.row_number().over(W.orderBy("k", "ds")))


def postings(keys: DataFrame) -> DataFrame:
    """The inverted index: each unit with the sorted tables that have it."""
    return keys.groupBy("unit").agg(F.array_sort(F.collect_set("ds")).alias("tables")).withColumn("len", F.size("tables"))


def index_search(keys: DataFrame, ds: str, overlap: int) -> DataFrame:
    """Tables that share at least ``overlap`` units with ``ds``, by its units' posting lists."""
    own = keys.where(F.col("ds") == ds).select("unit")
    lists = postings(keys.join(own, "unit", "left_semi"))
    hits = lists.select(F.explode("tables").alias("ds_j")).where(F.col("ds_j") != ds)
    return hits.groupBy("ds_j").agg(F.count("*").alias("overlap")).where(F.col("overlap") >= overlap)


def exhaustive_join(keys: DataFrame, ds: str, overlap: int) -> DataFrame:
    """The same by joining ``ds`` with everything and keeping large results."""
    own, other = keys.where(F.col("ds") == ds).select("unit"), keys.where(F.col("ds") != ds).withColumnRenamed("ds", "ds_j")
    return own.join(other, "unit").groupBy("ds_j").agg(F.count("*").alias("overlap")).where(F.col("overlap") >= overlap)


def overlap_only(keys: DataFrame, ds: str, other: str) -> DataFrame:
    """Units that two tables share, by a semi-join that builds no result."""
    a, b = keys.where(F.col("ds") == ds).select("unit"), keys.where(F.col("ds") == other).select("unit")
    return a.join(b, "unit", "left_semi").agg(F.count("*").alias("overlap"))


def discover_index(keys: DataFrame, overlap: int) -> DataFrame:
    """All joinable pairs (ds_x < ds_y) from posting lists: each list is unfolded to its ordered pairs, partial counts are shuffled."""
    pairs = postings(keys).where("len > 1").select(F.explode(F.expr("flatten(transform(tables, (a, i) -> transform(slice(tables, i + 2, len), b -> struct(a as ds_x, b as ds_y))))")).alias("p"))
    return pairs.groupBy("p.ds_x", "p.ds_y").agg(F.count("*").alias("overlap")).where(F.col("overlap") >= overlap)


def discover_exhaustive(keys: DataFrame, overlap: int) -> DataFrame:
    """All joinable pairs by a self-join on the unit."""
    x, y = keys.withColumnRenamed("ds", "ds_x"), keys.withColumnRenamed("ds", "ds_y")
    return x.join(y, "unit").where("ds_x < ds_y").groupBy("ds_x", "ds_y").agg(F.count("*").alias("overlap")).where(F.col("overlap") >= overlap)


# --- cost model ---


def sampled(keys: DataFrame, fraction: float) -> DataFrame:
    """A sample of units that is the same for all tables, by the first hex digits of the unit's hash."""
    return keys.where(F.conv(F.substring(F.md5("unit"), 1, 4), 16, 10).cast("int") < int(fraction * 65536))


@dataclass(frozen=True)
class Index:
    """The stored inverted index of a corpus, with what the cost model asks of it: an offline product.

    ``tables``: ds, k, rank (fewest keys first), the lengths sum_l of its posting lists, and sum_ls of those in the
    sample. ``lists``: unit, ranks (sorted, each a table with the unit). ``sample``: pairs of ranks i < j with the
    sampled units c that they share. ``count`` and ``units`` are the numbers of tables and of units.
    """

    tables: DataFrame
    lists: DataFrame
    sample: DataFrame
    count: int
    units: int
    share: float


def sample_share(units: int, fraction: float | None) -> float:
    """The share of units for estimates: the given one, or what gives about ``SAMPLE_UNITS``."""
    return fraction if fraction is not None else min(1.0, SAMPLE_UNITS / max(units, 1))


def build_index(keys: DataFrame, fraction: float | None = None) -> Index:
    """One shuffle by unit; ranks instead of names, so that pairs of tables are pairs of small numbers later on.

    Lengths of posting lists are summed over all units; only a sample of units, of bounded size unless ``fraction`` says
    otherwise, is unfolded to pairs.
    """
    sizes = checkpointed(table_sizes(keys))
    count = sizes.count()
    ranked = keys.join(small(sizes.select("ds", "rank"), count), "ds")
    lists = checkpointed(ranked.groupBy("unit").agg(F.array_sort(F.collect_list("rank")).alias("ranks")))
    units = lists.count()
    share = sample_share(units, fraction)
    picked = F.conv(F.substring(F.md5("unit"), 1, 4), 16, 10).cast("int") < int(share * 65536) if share < 1 else F.lit(True)
    lens = lists.select(F.explode("ranks").alias("rank"), (F.size("ranks") - 1).alias("l"), picked.alias("s"))
    lens = lens.groupBy("rank").agg(F.sum("l").alias("sum_l"), F.sum(F.when(F.col("s"), F.col("l"))).alias("sum_ls"))
    tables = checkpointed(sizes.join(lens, "rank", "left"))
    sample = checkpointed(_pair_counts(sampled(lists, share) if share < 1 else lists))
    return Index(tables, lists, sample, count, units, share)


def _pair_counts(lists: DataFrame) -> DataFrame:
    """(i, j, c) for ranks i < j that share c units, from posting lists; a pair is one number until it is counted."""
    pair = F.expr("explode(flatten(transform(ranks, (a, x) -> transform(slice(ranks, x + 2, size(ranks)), b -> (cast(a as bigint) << 32) | b))))")
    counted = lists.where(F.size("ranks") > 1).select(pair.alias("p")).groupBy("p").agg(F.count("*").alias("c"))
    return counted.select(F.shiftright("p", 32).cast("int").alias("i"), F.col("p").bitwiseAND((1 << 32) - 1).cast("int").alias("j"), "c")


#: The cost of a way to look up joinable tables, from what is known of a table: gamma, its keys k, the lengths sum_l of
#: its posting lists, and the estimated number and mean cost of the joins that follow.
def index_cost(gamma: float) -> Column:
    joins = F.coalesce("est_joinable", F.lit(0)) * F.coalesce("mean_cost", F.lit(0.0))
    return F.lit(float(gamma)) * (F.col("k") + F.coalesce("sum_l", F.lit(0))) + joins


def costs(keys: DataFrame | None, overlap: int, gamma: float = 1.0, fraction: float | None = None, scaling: str = "inverse", index: Index | None = None, lookup: Callable[[float], Column] = index_cost) -> DataFrame:
    """For each table: exact cost of joining all later tables, and estimated cost of the index way, in probe steps.

    ``c_all`` is k * (tables behind it): in the processing order every later table is larger, so the smaller side of each
    join is the table itself. ``c_index`` is gamma * (k + lengths of its posting lists) plus the joins with the
    tables estimated to be joinable from the sampled units. ``fraction`` is for an index that is built here.
    """
    ix = index or build_index(keys, fraction)
    side = lambda r, *more: small(ix.tables.select(F.col("rank").alias(r), F.col("k").alias(f"k{r}"), *more), ix.count)
    x = ix.sample.join(side("i", "sum_l", "sum_ls"), "i").join(side("j"), "j")
    up = F.col("sum_l") / F.col("sum_ls")
    est = F.col("c") * (up if scaling == "inverse" else 1 / up)
    j = x.where(est >= overlap).groupBy(F.col("i").alias("rank")).agg(F.count("*").alias("est_joinable"), F.avg(F.least("ki", "kj")).alias("mean_cost"))
    return ix.tables.join(j, "rank", "left").select(
        "ds", "k", "rank", (F.col("k") * (F.lit(ix.count) - F.col("rank"))).alias("c_all"), F.coalesce("sum_l", F.lit(0)).alias("sum_l"), F.coalesce("est_joinable", F.lit(0)).alias("est_joinable"),
        F.coalesce("mean_cost", F.lit(0.0)).alias("mean_cost"), lookup(gamma).alias("c_index"),
    )


def choose(cost: DataFrame) -> DataFrame:
    """The cheaper way for each table."""
    return cost.withColumn("strategy", F.when(F.col("c_index") < F.col("c_all"), F.lit("index")).otherwise(F.lit("exhaustive")))


def pairs_by_lists(index: Index, chosen: list[int]) -> DataFrame:
    """(i, j, c) of the tables whose ranks are ``chosen``, each with all later tables that its posting lists name."""
    if len(chosen) == index.count:
        return _pair_counts(index.lists)
    mine = index.lists.sparkSession.createDataFrame([(sorted(chosen),)], "mine array<int>")
    own = index.lists.where(F.size("ranks") > 1).join(F.broadcast(mine)).withColumn("own", F.array_intersect("ranks", "mine"))  # one row
    pair = F.expr("explode(flatten(transform(own, a -> transform(filter(ranks, b -> b > a), b -> (cast(a as bigint) << 32) | b))))")
    counted = own.where(F.size("own") > 0).select(pair.alias("p")).groupBy("p").agg(F.count("*").alias("c"))
    return counted.select(F.shiftright("p", 32).cast("int").alias("i"), F.col("p").bitwiseAND((1 << 32) - 1).cast("int").alias("j"), "c")


def pairs_by_matrix(index: Index, chosen: list[int]) -> DataFrame:
    """(i, j, c) of the tables whose ranks are ``chosen``, each held against every later table, shared unit or not.

    A block of units by tables is a matrix of zeros and ones, and its product with itself counts all pairs of tables at
    once. A task adds up the counts of all its blocks, for so many chosen tables at a time that they stay within
    ``MATRIX_CELLS`` numbers; a unit costs the same however many tables have it.
    """
    n, wanted = index.count, np.array(sorted(chosen), np.int64)
    step = max(1, MATRIX_CELLS // max(n, 1))
    groups = [wanted[k : k + step] for k in range(0, len(wanted), step)]

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total: dict[int, np.ndarray] = {}
        for batch in batches:
            which, ranks = batch.column("g").to_numpy(), batch.column("ranks")
            offsets, flat = ranks.offsets.to_numpy(), ranks.values.to_numpy()
            for g in np.unique(which).tolist():
                rows = np.flatnonzero(which == g)
                for k in range(0, len(rows), step):
                    some = rows[k : k + step]
                    size = offsets[some + 1] - offsets[some]
                    at = np.repeat(offsets[some] - np.concatenate([[0], np.cumsum(size)[:-1]]), size) + np.arange(size.sum())
                    has = np.zeros((len(some), n + 1), np.float32)
                    has[np.repeat(np.arange(len(some)), size), flat[at]] = 1
                    total[g] = total.get(g, 0) + (has[:, groups[g]].T @ has).astype(np.int64)
        for g, counts in total.items():
            i, j = np.nonzero(counts)
            i, j, c = groups[g][i], j, counts[i, j]
            later = j > i
            yield pa.RecordBatch.from_arrays([pa.array(i[later], pa.int32()), pa.array(j[later], pa.int32()), pa.array(c[later], pa.int64())], names=["i", "j", "c"])

    lists = index.lists.where(F.size("ranks") > 1) if groups else index.lists.limit(0)
    dealt = lists.select(F.explode(F.array(*[F.lit(g) for g in range(len(groups))])).alias("g"), "ranks") if len(groups) > 1 else lists.select(F.lit(0).alias("g"), "ranks")
    return dealt.mapInArrow(work, "i int, j int, c long").groupBy("i", "j").agg(F.sum("c").alias("c"))


#: Ways to look up joinable tables that the cost model can weigh against joining everything: cost by gamma, pairs of chosen tables.
DISCOVERY: dict[str, tuple[Callable[[float], Column], Callable[[Index, list[int]], DataFrame]]] = {"index": (index_cost, pairs_by_lists)}


def register_discovery(name: str, cost: Callable[[float], Column], pairs: Callable[[Index, list[int]], DataFrame]) -> None:
    """Adds a way to look up joinable tables: its own cost expression over the columns of ``costs``, and how it counts."""
    DISCOVERY[name] = (cost, pairs)


def named_pairs(index: Index, counted: DataFrame, overlap: int) -> DataFrame:
    """(ds_x, ds_y, overlap) of counted pairs of ranks that share enough units."""
    name = lambda s: small(index.tables.select(F.col("rank").alias(s), F.col("ds").alias(f"ds_{s}")), index.count)
    named = counted.where(F.col("c") >= overlap).join(name("i"), "i").join(name("j"), "j")
    return named.select(F.least("ds_i", "ds_j").alias("ds_x"), F.greatest("ds_i", "ds_j").alias("ds_y"), F.col("c").alias("overlap"))


def discover_hybrid(keys: DataFrame | None, overlap: int, gamma: float = 1.0, fraction: float | None = None, method: str = "index", index: Index | None = None) -> DataFrame:
    """All joinable pairs; each pair is found by its earlier table, in the way the cost model chose for that table.

    Tables for which a look-up is cheaper unfold their posting lists; the others are held against all later tables by
    matrices. Tables with fewer keys than ``overlap`` join with none and are left out of both. The index is built once
    (or given) and serves the estimate and both ways; the driver gets the chosen way of each table.
    """
    ix = index or build_index(keys, fraction)
    lookup, pairs = DISCOVERY[method]
    how = choose(costs(None, overlap, gamma, index=ix, lookup=lookup)).where(F.col("k") >= overlap).select("rank", "strategy").collect()
    by_way = [(run, [r["rank"] for r in how if r["strategy"] == name]) for name, run in (("index", pairs), ("exhaustive", pairs_by_matrix))]
    found = [run(ix, ranks) for run, ranks in by_way if ranks] or [pairs_by_matrix(ix, [])]
    return named_pairs(ix, found[0].unionByName(found[1]) if len(found) > 1 else found[0], overlap)


def calibrate_gamma(index: Index) -> float:
    """Cost of one step of a look-up in steps of joining everything, from timing both ways on the sampled units.

    A look-up of a table takes k + (lengths of its lists) steps, joining it with every later table k steps for each.
    Both ways run once before they are timed.
    """
    some = checkpointed(sampled(index.lists, index.share) if index.share < 1 else index.lists)
    part = Index(index.tables, some, index.sample, index.count, some.count(), index.share)
    ranks = [r["rank"] for r in index.tables.select("rank").collect()]
    steps, joins = gamma_steps(some, index.count)
    took = []
    for way in (pairs_by_lists, pairs_by_matrix):
        way(part, ranks).count()
        began = time.perf_counter()
        way(part, ranks).count()
        took.append(time.perf_counter() - began)
    return gamma_from_counts(took[0], took[1], steps, joins)


def gamma_steps(lists: DataFrame, count: int) -> tuple[int, int]:
    """Steps of looking up all of ``count`` tables in posting lists of ranks, and of joining each with every later one."""
    row = lists.agg(F.sum(F.size("ranks")).alias("k"), F.sum(F.size("ranks") * (F.size("ranks") - 1)).alias("l")).first()
    k_of = lists.select(F.explode("ranks").alias("rank")).groupBy("rank").agg(F.count("*").alias("k"))
    joins = k_of.agg(F.sum(F.col("k") * (F.lit(count) - F.col("rank"))).alias("j")).first()["j"]
    return (row["k"] or 0) + (row["l"] or 0), joins or 0


def gamma_from_counts(index_s: float, join_s: float, steps: float, joins: float) -> float:
    """Seconds of a look-up step over seconds of a join step."""
    return (index_s / max(steps, 1)) / (join_s / max(joins, 1))


STRATEGIES = ("index", "exhaustive", "cost")


def discover(keys: DataFrame, overlap: int, strategy: str = "cost", gamma: float | None = None, fraction: float | None = None, method: str = "index") -> DataFrame:
    """All joinable pairs by one of ``STRATEGIES``; without ``gamma`` the cost model calibrates it on its sample first."""
    if strategy == "index":
        return discover_index(keys, overlap)
    if strategy == "exhaustive":
        return discover_exhaustive(keys, overlap)
    if strategy != "cost":
        raise ValueError(f"{strategy} is none of {STRATEGIES}")
    ix = build_index(keys, fraction)
    return discover_hybrid(None, overlap, calibrate_gamma(ix) if gamma is None else gamma, method=method, index=ix)


def spark_cost(keys: DataFrame, width: int = 48) -> DataFrame:
    """What the two bulk ways would shuffle (rows of ``width`` bytes) and the longest posting list."""
    return postings(keys).agg(F.sum("len").alias("index_rows"), F.sum(F.col("len") * (F.col("len") - 1) / 2).cast("long").alias("pair_rows"), F.max("len").alias("longest")).withColumn("index_bytes", F.col("index_rows") * width).withColumn("pair_bytes", F.col("pair_rows") * width)
