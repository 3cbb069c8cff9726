"""Invariants of the engine on the smallest tables and on generated ones."""

import itertools
import math

import numpy as np
import pytest
from pyspark.sql import functions as F

from stcorr.baselines import minhash, sketch
from stcorr.baselines.efficiency import corpus_correlations
from stcorr.causal.lingam import direct_lingam, pc_skeleton
from stcorr.causal.tasks import evaluate_tasks, f1
from stcorr.corpus import planted
from stcorr.functions.stats import critical_r, p_values
from stcorr.metrics import confusion
from stcorr.model import SPACE, TIME, KeySpec, register_signal
from stcorr.operators import correlate as C
from stcorr.operators import discover as D
from stcorr.operators import distill
from stcorr.operators import gram as G
from stcorr.operators import graph
from stcorr.operators import transform as T
from stcorr.operators.profile import is_space_time, profile_variables
from stcorr.registry import QUERIES
from stcorr.sources import store


@pytest.fixture(scope="module")
def cells(spark, sf):
    return T.corpus_cells(spark, sf).persist()


@pytest.fixture(scope="module")
def small(spark):
    """Three tables with gaps, nulls, zeros and a constant column."""
    rng = np.random.default_rng(4)
    rows = []
    for ds, share in (("a", 0.9), ("b", 0.7), ("c", 0.5)):
        for u in range(60):
            if rng.random() < share:
                x = float(rng.normal(1000, 1))
                rows += [(f"u{u:02d}", ds, "x", None if rng.random() < 0.1 else x), (f"u{u:02d}", ds, "z", float(rng.integers(0, 2))), (f"u{u:02d}", ds, "k", 7.0), (f"u{u:02d}", ds, "count", float(rng.integers(1, 5)))]
    return spark.createDataFrame(rows, "unit string, ds string, var string, v double").persist()


def test_hierarchies():
    assert TIME.dominates("day", "year") and not TIME.dominates("week", "month") and TIME.path("day", "quarter") == ["day", "month", "quarter"]
    assert TIME.covering({"day", "month"}) == "month" and TIME.covering({"week", "month"}) is None
    assert SPACE.common_levels("customer", "supplier") == ["nation", "region"]
    assert KeySpec("T", "month").compatible(KeySpec("T", "month")) and not KeySpec("T", "month").compatible(KeySpec("T", "day"))


def test_keys_are_unique_and_roll_up(spark, sf):
    fine = T.rollup(T.finest_state(spark, sf), T.crosswalk(spark, sf), "T", "day", None)
    assert fine.groupBy("unit", "ds", "attr").count().where("count > 1").isEmpty()
    up = T.coarser_cells_state(fine, "day", "month")
    direct = T.rollup(T.finest_state(spark, sf), T.crosswalk(spark, sf), "T", "month", None)
    j = up.join(direct.select("ds", "unit", "attr", F.col("cnt").alias("c2"), F.col("s").alias("s2")), ["ds", "unit", "attr"], "full")
    assert j.where("cnt is null or c2 is null or cnt != c2 or abs(s - s2) > 1e-6 * abs(s2)").isEmpty()


def test_discovery_ways_agree(cells):
    keys = D.keys_of(cells).persist()
    rows = lambda d: {(r["ds_x"], r["ds_y"]): r["overlap"] for r in d.collect()}
    want = rows(D.discover_exhaustive(keys, 2))
    assert want and rows(D.discover_index(keys, 2)) == want == rows(D.discover_hybrid(keys, 2, 0.2)) == rows(D.discover_hybrid(keys, 2, 50.0))
    size = {r["ds"]: r["k"] for r in D.table_sizes(keys).collect()}
    assert all(n <= min(size[a], size[b]) for (a, b), n in want.items())
    assert len(rows(D.discover_exhaustive(keys, 20))) <= len(want)
    est = {r["ds"]: r["est_joinable"] for r in D.costs(keys, 2, fraction=1.0).collect()}
    assert sum(est.values()) == len(want)
    assert rows(D.discover(keys, 2, "cost")) == want == rows(D.discover(keys, 2, "index"))
    with pytest.raises(ValueError):
        D.discover(keys, 2, "other")


def test_both_ways_of_the_hybrid(spark, cells, monkeypatch):
    """Every table by lists, every table by matrices, in groups of a few tables, and by a way that a user adds."""
    keys = D.keys_of(cells).persist()
    ix = D.build_index(keys)
    want = {(r["ds_x"], r["ds_y"]): r["overlap"] for r in D.discover_exhaustive(keys, 1).collect()}
    names = {r["rank"]: r["ds"] for r in ix.tables.collect()}
    ranks = sorted(names)
    pairs = lambda d: {tuple(sorted((names[r["i"]], names[r["j"]]))): r["c"] for r in d.collect()}
    assert pairs(D.pairs_by_lists(ix, ranks)) == want == pairs(D.pairs_by_matrix(ix, ranks))
    monkeypatch.setattr(D, "MATRIX_CELLS", 3 * len(names))
    assert pairs(D.pairs_by_matrix(ix, ranks)) == want
    half = [r for r in ranks if r % 2 == 0]
    some = {k: v for k, v in want.items() if min((r, n) for r, n in names.items() if n in k)[0] % 2 == 0}
    assert pairs(D.pairs_by_lists(ix, half)) == some == pairs(D.pairs_by_matrix(ix, half))
    asked = []
    monkeypatch.setattr(D, "DISCOVERY", dict(D.DISCOVERY))
    D.register_discovery("own", lambda gamma: F.lit(-1.0), lambda index, chosen: asked.append(len(chosen)) or D.pairs_by_lists(index, chosen))
    found = D.discover_hybrid(keys, 2, method="own")
    assert {(r["ds_x"], r["ds_y"]): r["overlap"] for r in found.collect()} == {k: v for k, v in want.items() if v >= 2} and asked
    assert D.calibrate_gamma(ix) > 0


def test_samples_do_not_grow(spark):
    """The share of sampled units falls with their number; a given share is taken as it is."""
    assert D.sample_share(50 * D.SAMPLE_UNITS, None) == 0.02 and D.sample_share(50 * D.SAMPLE_UNITS, 0.5) == 0.5 and D.sample_share(3, None) == 1


def test_policies_equal_outer_join(small):
    j = D.discover_exhaustive(D.keys_of(small), 1)
    ours = {tuple(r[c] for c in C.PAIR): r for r in C.correlate_all(small, j).collect()}
    theirs = {tuple(r[c] for c in C.PAIR): r for r in C.outer_naive_all(small, j).collect()}
    tiles = {tuple(r[c] for c in C.PAIR): r for r in C.correlate_all(small, j, sums=G.gram_sums).collect()}
    assert ours.keys() == tiles.keys()
    for k, r in ours.items():
        t = theirs[k]
        assert (r["n"], r["n_union"]) == (t["n"], t["n_union"]) and tiles[k]["n"] == r["n"]
        for p in ("r_drop", "r_zero", "r_mean"):
            assert (r[p] is None) == (t[p] is None) == (tiles[k][p] is None), (k, p, r[p], t[p])
            assert r[p] is None or abs(r[p] - t[p]) < 1e-9 and abs(r[p] - tiles[k][p]) < 1e-9 and abs(r[p]) <= 1
    assert all(ours[k]["r_drop"] is None for k in ours if "k" in (k[1], k[3]))


def test_filled_spread(small):
    """Zeros leave S and SS, means leave the squared distances."""
    p = {(r["ds"], r["var"]): r for r in profile_variables(small).collect()}
    x = [r["v"] for r in small.where("ds = 'a' and var = 'x'").collect()]
    known = np.array([v for v in x if v is not None])
    assert abs(p[("a", "x")]["sd"] - ((known - known.mean()) ** 2).sum()) < 1e-6 and p[("a", "x")]["nn"] == len(known) < p[("a", "x")]["n_keys"]


def test_p_values():
    for r, n, p in ((0.5, 10, 0.141113281), (0.5, 11, 0.117306803), (-0.2, 80, 0.075285909), (0.19311, 80, 0.086118286), (0.03, 1975, 0.182635183), (0.9, 5, 0.037386073)):
        assert abs(p_values(np.array([r]), np.array([n]))[0] - p) < 1e-8
    assert math.isnan(p_values(np.array([0.5]), np.array([2]))[0]) and p_values(np.array([1.0]), np.array([5]))[0] == 0
    c = critical_r(0.05, 80)
    assert p_values(np.array([c]), np.array([80]))[0] <= 0.05 < p_values(np.array([c - 1e-6]), np.array([80]))[0]


def test_adjustments(spark):
    p = [0.001, 0.008, 0.039, 0.041, 0.042, 0.06, 0.074, 0.205, 0.212, 0.216]
    d = spark.createDataFrame([(i, x) for i, x in enumerate(p)] + [(99, None)], "i int, p double")
    bh = [min(min(p[j] * 10 / (j + 1) for j in range(i, 10)), 1) for i in range(10)]
    holm = [min(1, max(p[j] * (10 - j) for j in range(i + 1))) for i in range(10)]
    for method, want in (("bh", bh), ("holm", holm), ("bonferroni", [min(1, 10 * x) for x in p])):
        got = {r["i"]: r["p_adj"] for r in C.adjust(d, method).collect()}
        assert len(got) == 10 and all(abs(got[i] - w) < 1e-12 for i, w in enumerate(want))
    assert C.adjust(d.limit(0)).isEmpty()


@pytest.mark.parametrize("method", ["holm", "bh", "by"])
def test_adjustment_in_ranges(spark, method):
    """Ranges of p, with ties across what could be their borders, give the values of one range; no exchange to one task."""
    rng = np.random.default_rng(5)
    p = np.round(rng.beta(0.4, 2, 400), 3)
    d = spark.createDataFrame([(i, float(x)) for i, x in enumerate(p)], "i int, p double")
    one, many = ({r["i"]: r["p_adj"] for r in C.adjust(d, method, parts=n).collect()} for n in (1, 7))
    order, m = np.argsort(p, kind="stable"), len(p)
    q, h = p[order], C.harmonic(m) if method == "by" else 1.0
    rank = np.searchsorted(q, q, "right")
    if method == "holm":
        want = np.maximum.accumulate(q * (m - np.searchsorted(q, q, "left")))
    else:
        want = np.minimum.accumulate((q * m / rank * h)[::-1])[::-1]
    for i, w in zip(order, np.minimum(1, want), strict=True):
        assert abs(one[i] - w) < 1e-12 and abs(many[i] - w) < 1e-12
    plan = C.adjust(d, method, parts=7)._jdf.queryExecution().toString()
    assert "SinglePartition" not in plan


def test_harmonic():
    assert abs(C.harmonic(100_000) - sum(1 / i for i in range(1, 100_001))) < 1e-12 and C.harmonic(0) == 0


def test_critical_filter(spark):
    rows = [(n, r / 50) for n in (2, 3, 4, 7, 30, 500) for r in range(-50, 51)]
    d = spark.createDataFrame(rows, "n int, r_drop double")
    got = {(r["n"], r["r_drop"]) for r in C.critical_filter(d).collect()}
    assert got == {(n, r) for n, r in rows if n > 2 and p_values(np.array([r]), np.array([n]))[0] <= 0.05}


def test_tiles_follow_the_data(small, monkeypatch):
    """Blocks and slices grow with variables and units, and many small tiles give the same sums."""
    monkeypatch.setattr(G, "BLOCK_VARIABLES", 3)
    monkeypatch.setattr(G, "SLICE_UNITS", 16)
    c = C.centred(small, profile_variables(small))
    key = lambda r: tuple(r[x] for x in C.PAIR)
    a, b = ({key(r): r for r in f.collect()} for f in (C.pair_sums(c), G.gram_sums(c)))
    assert a.keys() == b.keys() and all(abs(a[k][x] - b[k][x]) < 1e-6 for k in a for x in ("n", "sx", "sy", "sxx", "syy", "sxy"))
    assert not C.dense_units(small) and C.dense_units(small, 2)


def test_loop_and_matrix_agree(small):
    j = D.discover_index(D.keys_of(small), 1)
    key = lambda r: tuple(r[x] for x in C.PAIR)
    a, b = ({key(r): (r["n"], r["r"]) for r in corpus_correlations(small, j, v).collect()} for v in (True, False))
    exact = {key(r): (r["n"], r["r_drop"]) for r in C.correlate_all(small, j).collect()}
    assert a.keys() == b.keys() == exact.keys()
    for k, (n, r) in exact.items():
        for other in (a, b):
            assert other[k][0] == n and (other[k][1] is None) == (r is None) and (r is None or abs(other[k][1] - r) < 1e-9), k


def test_candidates_alone_are_joined(cells):
    keys = D.keys_of(cells).persist()
    want = {(r["ds_x"], r["ds_y"]): r["overlap"] for r in D.discover_exhaustive(keys, 5).collect()}
    got = {(r["ds_x"], r["ds_y"]): r["overlap"] for r in minhash.validated(keys, 0.2, 5).collect()}
    assert got and all(want[k] == v for k, v in got.items())


def test_communities(spark):
    clique = lambda p: [(f"{p}{i}", f"{p}{j}", 1.0) for i in range(5) for j in range(i + 1, 5)]
    e = spark.createDataFrame(clique("a") + clique("b") + [("a0", "b0", 1.0)], "src string, dst string, w double").persist()
    want = {frozenset(f"{p}{i}" for i in range(5)) for p in "ab"}
    for mode in ("local", "distributed"):
        lab = graph.louvain(e, mode).collect()
        groups = {}
        for r in lab:
            groups.setdefault(r["community"], set()).add(r["node"])
        assert {frozenset(g) for g in groups.values()} == want, mode
    one = e.select(F.explode(F.array("src", "dst")).alias("node")).distinct().withColumn("community", F.lit(1))
    assert abs(graph.modularity(e, one).first()["q"]) < 1e-12
    assert {r["component"] for r in graph.components(e).collect()} == {"a0"}
    assert graph.louvain(e.limit(0)).isEmpty() and graph.louvain(e.limit(0), "distributed").isEmpty()


def _random_graph(rng, n, groups):
    e = [(f"n{i:03d}", f"n{j:03d}", 1.0) for i in range(n) for j in range(i + 1, n) if rng.random() < (0.3 if i % groups == j % groups else 0.03)]
    return e


def test_communities_are_the_same_in_one_task_and_many(spark):
    e = spark.createDataFrame(_random_graph(np.random.default_rng(9), 24, 3), "src string, dst string, w double")
    a, b = ({(r["node"], r["community"]) for r in graph.louvain(e, mode).collect()} for mode in ("local", "distributed"))
    assert a == b and len({c for _, c in a}) > 1


def test_communities_are_as_good_as_sequential_ones():
    """Modularity within three percent of the classical form on random graphs, and mostly at least as high."""
    rng = np.random.default_rng(10)

    def q(edges, lab):
        m, k = len(edges), {}
        for a, b, _ in edges:
            k[lab[a]] = k.get(lab[a], 0) + 1
            k[lab[b]] = k.get(lab[b], 0) + 1
        return sum(lab[a] == lab[b] for a, b, _ in edges) / m - sum((x / 2 / m) ** 2 for x in k.values())

    ratios = []
    for _ in range(12):
        e = _random_graph(rng, int(rng.integers(20, 120)), int(rng.integers(2, 7)))
        own = graph.louvain_frame(*(np.array(x) for x in zip(*e, strict=True)))
        ratios.append(q(e, own) / q(e, graph.louvain_sequential(e)))
    assert min(ratios) > 0.9 and np.mean(ratios) > 0.97


def test_combinations_by_masks(spark, monkeypatch):
    """Counting by bits over more combinations than one number holds is the same as trying each."""
    rng = np.random.default_rng(3)
    rows = [(f"a{rng.integers(6)}", f"b{rng.integers(6)}", [int(x) for x in rng.integers(-1, 5, 3)]) for _ in range(40)]
    v = spark.createDataFrame(rows, "ds_x string, ds_y string, levels array<int>")
    sig = [distill.SIGNALS[x] for x in ("abs_r", "n", "p")]
    valid = {s.name: list(range(5)) for s in sig}
    tables = {d for a, b, _ in rows for d in (a, b)}
    want = [c for c in sorted(itertools.product(range(5), repeat=3), key=lambda c: (sum(c), c)) if len({d for a, b, l in rows if all(x >= y for x, y in zip(l, c, strict=True)) for d in (a, b)}) >= 0.4 * len(tables)]
    assert distill.threshold_combos(v, sig, valid, 0.4) == want and want


def test_signals_of_users(spark, cells):
    """A registered signal has an expression and acts as a threshold like the others."""
    corrs = C.correlate_all(cells, D.discover_index(D.keys_of(cells), 10))
    s = register_signal("signed_r", 1, 3, "r_drop * sqrt(n)")
    try:
        grid = distill.candidate_thresholds(corrs, [s])
        assert len(grid["signed_r"]) == 4 and grid["signed_r"][0] < grid["signed_r"][-1]
    finally:
        del distill.SIGNALS["signed_r"]


def test_large_combinations_run_the_same(cells, monkeypatch):
    corrs = C.adjust(C.correlate_all(cells, D.discover_index(D.keys_of(cells), 10)), "none").where("p <= 0.05")
    sig = [distill.SIGNALS["n"]]
    a = [(r["n_edges"], r["n_communities"], round(r["q"], 9)) for r in distill.select_thresholds(corrs, sig).collect()]
    few = sorted(n for n, _, _ in a)[-1] - 1
    monkeypatch.setattr(distill, "LOCAL_EDGES", few)
    b = [(r["n_edges"], r["n_communities"], round(r["q"], 9)) for r in distill.select_thresholds(corrs, sig).collect()]
    assert a == b


def test_thresholds(cells):
    j = D.discover_exhaustive(D.keys_of(cells), 10)
    corrs = C.adjust(C.correlate_all(cells, j), "none").where("p <= 0.2").persist()
    sig = [distill.SIGNALS["abs_r"], distill.SIGNALS["n"]]
    grid = distill.candidate_thresholds(corrs, sig)
    v = distill.level_vectors(corrs, sig, grid)
    combos = distill.threshold_combos(v, sig, distill.valid_thresholds(v, sig, grid, 0.6), 0.6)
    total = distill.tables_of(corrs).count()
    for a, b in combos[:6]:
        kept = corrs.where((F.abs("r_drop") >= grid["abs_r"][a] - 1e-12) & (F.col("n") >= grid["n"][b] - 1e-12))
        assert distill.tables_of(kept).count() >= 0.6 * total
    best = distill.select_thresholds(corrs, sig).collect()
    assert best and best[0]["q"] >= max(r["q"] for r in best) - 1e-9


def test_full_sketch_is_exact(cells):
    j = D.discover_exhaustive(D.keys_of(cells), 10)
    exact = C.correlate_all(cells, j).select(*C.PAIR, "r_drop")
    s = sketch.sketch_corr(sketch.build_sketch(cells, 10**6), j)
    assert s.join(exact, list(C.PAIR)).where("abs(r - r_drop) > 1e-9").isEmpty()


def test_causal(spark, sf):
    rng = np.random.default_rng(2)
    n = lambda: rng.uniform(-1, 1, 3000)
    x0 = n()
    x1, x2 = 0.8 * x0 + 0.6 * n(), -0.6 * x0 + 0.8 * n()
    x3 = 0.5 * x1 - 0.5 * x2 + 0.5 * n()
    order, b = direct_lingam(np.column_stack([x3, x2, x1, x0]))
    assert order[0] == 3 and order[-1] == 0 and b[3].sum() == 0
    assert pc_skeleton(np.corrcoef(np.array([x0, x1, x2, x3])), 3000, 0.001) == {(0, 1), (0, 2), (1, 3), (2, 3)}
    assert f1(set(), set()) is None and f1({"a"}, {"a", "b"}) == pytest.approx(2 / 3)
    out = {(r["task"], r["selector"]): r for r in evaluate_tasks(planted(spark, sf).persist(), 5).collect()}
    assert len(out) == 25 and out[("T1", "join_all")]["f1"] and out[("T4", "no_join")]["f1"] is None and out[("T4", "join_all")]["f1"] is not None


def test_tasks_keep_columns_of_tables_apart(spark, sf):
    """Variables that many tables call alike are columns of their own."""
    c = planted(spark, sf)
    more = c.where("ds = 'pl_y'").select("unit", F.explode(F.array(F.lit("d1"), F.lit("d2"))).alias("ds"), F.lit("count").alias("var"), (F.col("v") * F.rand(3)).alias("v"))
    out = {(r["task"], r["selector"]): r["n_vars"] for r in evaluate_tasks(c.unionByName(more), 5).collect()}
    assert out[("T1", "join_all")] == 7 and out[("T1", "no_join")] == 1


def test_shared_folder_is_checked(spark, monkeypatch):
    class Context:
        master = "spark://host:7077"
        _jsc = spark.sparkContext._jsc

    class Session:
        sparkContext = Context

        class conf:
            get = staticmethod(lambda *a: None)

    if not spark.sparkContext._jsc.sc().getCheckpointDir().isDefined():
        with pytest.raises(RuntimeError):
            store.shared_folder(Session)


def test_bucketed_cells_join_without_an_exchange(spark, cells, tmp_path):
    spark.sql("drop table if exists bucketed_cells")
    store.write_bucketed(cells, "bucketed_cells", 4)
    try:
        t = spark.table("bucketed_cells")
        x, y = t.select("unit", F.col("ds").alias("a")), t.select("unit", F.col("ds").alias("b"))
        plan = x.hint("merge").join(y, "unit")._jdf.queryExecution().executedPlan().toString()
        assert "SortMergeJoin" in plan and "Exchange" not in plan
    finally:
        spark.sql("drop table bucketed_cells")


def test_keys_of_one_level_are_compatible():
    assert KeySpec("T", "day").compatible(KeySpec("T", "day")) and not KeySpec("T", "day").compatible(KeySpec("T", "month")) and KeySpec("TS", "day", "nation").name == "TS:day:nation"


def test_roles_and_confusion(spark, sf):
    load = lambda t: spark.read.parquet(f"{sf}/{t}.parquet")
    assert is_space_time(load("orders")) and not is_space_time(load("part")) and not is_space_time(load("embeddings"))
    a, b = (spark.createDataFrame([(x,) for x in s], "k string") for s in ("abc", "bcd"))
    assert tuple(confusion(a, b, ["k"]).first())[:3] == (2, 1, 1)


def test_empty_cells(spark):
    e = spark.createDataFrame([], "unit string, ds string, var string, v double")
    assert C.correlate_all(e, D.discover_exhaustive(D.keys_of(e), 1)).isEmpty() and D.discover_hybrid(D.keys_of(e), 1).isEmpty()


def test_filter_quality(spark, sf):
    """The filtered family is adjusted by itself: fewer tests make pairs significant that all tests together do not."""
    rows = {r["jc"]: r for r in QUERIES["q_filter_quality"](spark, sf).collect()}
    assert set(rows) == {0.0, 0.2, 0.4, 0.6} and len({r["tp"] + r["fn"] for r in rows.values()}) == 1
    assert rows[0.0]["fp"] > 0 and rows[0.6]["fn"] > 0


def test_a_copy_is_a_version_whatever_the_order_of_sums(spark, sf, monkeypatch):
    """Cells whose values change in the last digits each time they are computed, as sums over many tasks do."""
    import random

    again = F.udf(lambda v: None if v is None else v * (1 + random.random() * 1e-12), "double").asNondeterministic()
    real = T.corpus_cells
    monkeypatch.setattr(T, "corpus_cells", lambda *a, **k: real(*a, **k).withColumn("v", again("v")))
    assert [tuple(r) for r in QUERIES["d_versions"](spark, sf).collect()] == [("ord_staF", "ord_staF_copy", 1.0, 1.0)]
