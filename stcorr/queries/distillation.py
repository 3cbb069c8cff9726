"""Queries: signals, graphs, clusters, thresholds."""

from __future__ import annotations

from pyspark.sql import functions as F

from stcorr.functions.stats import clean
from stcorr.model import SIGNALS
from stcorr.operators import correlate as C
from stcorr.operators import distill as D
from stcorr.operators import graph as G
from stcorr.queries.base import JOINABLE, KEYS, cells_sql, query, rnd
from stcorr.queries.correlation import ID, SURVIVORS, corrs
from stcorr.sources.store import checkpointed

#: A fixed partition for the measures that need one: by family of the table.
_FAM = "split_part({c}, '_', 1)"


def survivors(spark, d, kind="TS", time="month", space="nation"):
    """Significant correlations of the corpus after adjustment, as the offline stage stores them."""
    return checkpointed(C.adjust(corrs(spark, d, 10, kind, time, space)).where("significant"))


def _family_labels(edges):
    nodes = edges.select(F.explode(F.array("src", "dst")).alias("node")).distinct()
    return nodes.select("node", F.split("node", "_")[0].alias("community"))


_GRAPH = f"{SURVIVORS}, e0 as (select least(a, b) src, greatest(a, b) dst, abs(r) w from (select ds_x || '.' || var_x a, ds_y || '.' || var_y b, r from s)), edges as (select src, dst, max(w) w from e0 group by all)"


@query("d_query", f"{SURVIVORS} select {ID}, n::bigint n, {rnd('r')} r_drop from s where abs(r) >= 0.3 and n >= 20 and p <= 0.01 and (ds_x = 'ord_staF' or ds_y = 'ord_staF')")
def d_query(spark, d):
    q = D.query(survivors(spark, d), r_min=0.3, n_min=20, p_max=0.01, miss_max=1.0, table="ord_staF")
    return q.select("ds_x", "var_x", "ds_y", "var_y", "n", clean(F.col("r_drop")).alias("r_drop"))


_BASE = "case split_part({c}, '_', 1) when 'ord' then 'orders' when 'ship' then 'lineitem' when 'book' then 'lineitem' else split_part({c}, '_', 1) end"


@query("d_prune", f"{SURVIVORS} select {ID}, {rnd('r')} r_drop from s where {_BASE.format(c='ds_x')} <> {_BASE.format(c='ds_y')}")
def d_prune(spark, d):
    from stcorr.corpus import corpus_specs

    return D.prune_trivial(survivors(spark, d), corpus_specs(spark, d)).select("ds_x", "var_x", "ds_y", "var_y", clean(F.col("r_drop")).alias("r_drop"))


@query("d_graph", f"{_GRAPH} select src, dst, {rnd('w')} w from edges")
def d_graph(spark, d):
    return G.build_graph(survivors(spark, d), "abs_r").select("src", "dst", clean(F.col("w")).alias("w"))


@query("d_modularity", f"""{_GRAPH}, k as (select node, count(*) k from (select src node from edges union all select dst from edges) group by node), mm as (select count(*) m from edges),
c as (select {_FAM.format(c='node')} c, sum(k) k from k group by 1), l as (select {_FAM.format(c='src')} c, count(*) l from edges where {_FAM.format(c='src')} = {_FAM.format(c='dst')} group by 1)
select {rnd('sum(coalesce(l, 0) / m - pow(k / (2 * m), 2))')} q from c left join l using (c), mm""")
def d_modularity(spark, d):
    e = G.build_graph(survivors(spark, d))
    return G.modularity(e, _family_labels(e)).select(clean(F.col("q")).alias("q"))


@query("d_one_community", f"{_GRAPH} select 0.0::double q")
def d_one_community(spark, d):
    """A partition into one community has modularity 0."""
    e = G.build_graph(survivors(spark, d))
    one = e.select(F.explode(F.array("src", "dst")).alias("node")).distinct().withColumn("community", F.lit(1))
    return G.modularity(e, one).select((F.round("q", 9) + 0.0).alias("q"))


_GRID = f"""{SURVIVORS}, v as (select abs(r) abs_r, n::double n, -p p from s),
b as (select 'abs_r' signal, min(abs_r) lo, max(abs_r) hi from v union all select 'n', min(n), max(n) from v union all select 'p', min(p), max(p) from v)"""


@query("d_candidates", f"{_GRID} select signal, i::int i, {rnd('lo + (hi - lo) * i / 4')} t from b, (select unnest(range(0, 5)) i)")
def d_candidates(spark, d):
    sig = [SIGNALS[x] for x in ("abs_r", "n", "p")]
    grid = D.candidate_thresholds(survivors(spark, d), sig)
    rows = spark.createDataFrame([(s, i, float(t)) for s, ts in grid.items() for i, t in enumerate(ts)], "signal string, i int, t double")
    return rows.select("signal", "i", clean(F.col("t")).alias("t"))


@query("d_valid", f"""{_GRID}, g as (select signal, i, lo + (hi - lo) * i / 4 t from b, (select unnest(range(0, 5)) i)),
sv as (select ds, 'abs_r' signal, max(abs(r)) g from (select ds_x ds, r from s union all select ds_y, r from s) group by ds union all select ds, 'n', max(n)::double from (select ds_x ds, n from s union all select ds_y, n from s) group by ds union all select ds, 'p', max(-p) from (select ds_x ds, p from s union all select ds_y, p from s) group by ds)
select signal, i::int lvl from g where (select count(*) from sv where sv.signal = g.signal and sv.g >= g.t - 1e-12) >= 0.6 * (select count(distinct ds) from sv)""")
def d_valid(spark, d):
    sig = [SIGNALS[x] for x in ("abs_r", "n", "p")]
    s = survivors(spark, d)
    grid = D.candidate_thresholds(s, sig)
    valid = D.valid_thresholds(D.level_vectors(s, sig, grid), sig, grid, 0.6)
    return spark.createDataFrame([(s, i) for s, ls in valid.items() for i in ls], "signal string, lvl int")


@query("d_combos", f"""{_GRID}, x as (select max(case when signal = 'abs_r' then lo end) l1, max(case when signal = 'abs_r' then hi end) h1, max(case when signal = 'n' then lo end) l2, max(case when signal = 'n' then hi end) h2 from b),
c as (select i, j, l1 + (h1 - l1) * i / 4 t1, l2 + (h2 - l2) * j / 4 t2 from x, (select unnest(range(0, 5)) i), (select unnest(range(0, 5)) j)),
k as (select i, j, ds from c join (select ds_x ds, abs(r) a, n from s union all select ds_y, abs(r), n from s) z on z.a >= t1 - 1e-12 and z.n >= t2 - 1e-12)
select i::int i, j::int j from k group by i, j having count(distinct ds) >= 0.6 * (select count(distinct ds) from (select ds_x ds from s union select ds_y from s))""")
def d_combos(spark, d):
    sig = [SIGNALS[x] for x in ("abs_r", "n")]
    s = survivors(spark, d)
    grid = D.candidate_thresholds(s, sig)
    v = D.level_vectors(s, sig, grid)
    return spark.createDataFrame(D.threshold_combos(v, sig, D.valid_thresholds(v, sig, grid, 0.6), 0.6), "i int, j int")


@query("d_coverage", f"{SURVIVORS}, a as (select ds_x ds from s union select ds_y from s), k as (select ds_x ds from s where abs(r) >= 0.5 union select ds_y from s where abs(r) >= 0.5) select (select count(*) from k)::bigint kept, (select count(*) from a)::bigint \"all\", {rnd('(select count(*) from k) / (select count(*) from a)')} coverage")
def d_coverage(spark, d):
    s = survivors(spark, d)
    return D.coverage(s.where(F.abs("r_drop") >= 0.5), s).select("kept", "all", clean(F.col("coverage")).alias("coverage"))


_NODES = "nodes as (select src node from edges union select dst from edges)"


@query("d_cluster_summary", f"""{_GRAPH}, {_NODES}, c as (select {_FAM.format(c='node')} community, count(*) n_vars, count(distinct split_part(node, '.', 1)) n_tables from nodes group by 1),
l as (select split_part(ds_x, '_', 1) community, count(*) n from s where split_part(ds_x, '_', 1) = split_part(ds_y, '_', 1) group by 1)
select community, n_vars::bigint n_vars, n_tables::bigint n_tables, coalesce(n, 0)::bigint n_corrs, round(coalesce(n, 0) / (select count(*) from s), 6) share from c left join l using (community)""")
def d_cluster_summary(spark, d):
    s = survivors(spark, d)
    return D.cluster_summary(s, _family_labels(G.build_graph(s)))


@query("d_cluster_correlations", f"{SURVIVORS} select {ID}, {rnd('r')} r_drop from s where split_part(ds_x, '_', 1) = 'ev' and split_part(ds_y, '_', 1) = 'ev'")
def d_cluster_correlations(spark, d):
    s = survivors(spark, d)
    labels = _family_labels(G.build_graph(s)).withColumn("community", F.when(F.col("community") == "ev", 1).otherwise(0))
    return D.cluster_correlations(s, labels, 1).select("ds_x", "var_x", "ds_y", "var_y", clean(F.col("r_drop")).alias("r_drop"))


@query("d_unionable", f"""with {cells_sql()}, v as (select distinct ds, var from cells), n as (select ds, count(*) n from v group by ds)
select x.ds ds_x, y.ds ds_y, count(*) / (any_value(a.n) + any_value(b.n) - count(*)) jaccard from v x join v y using (var) join n a on a.ds = x.ds join n b on b.ds = y.ds where x.ds < y.ds group by x.ds, y.ds having count(*) / (any_value(a.n) + any_value(b.n) - count(*)) >= 1.0""")
def d_unionable(spark, d):
    """Tables whose sets of variables are the same."""
    from stcorr.operators.transform import corpus_cells

    return D.unionable(corpus_cells(spark, d).select("ds", "var").distinct(), 1.0)


_COPIES = "cells as (select unit, ds, var, v from c union all select unit, ds || '_copy', var, v from c where ds = 'ord_staF')"


@query("d_versions", f"""with {cells_sql().replace('cells as (', 'c as (')}, {_COPIES}, {KEYS}, {JOINABLE.format(o=10)}, k as (select ds, count(*) k from keys group by ds)
select ds_x, ds_y, {rnd('equal')} equal, {rnd('shared')} shared from (select x.ds ds_x, y.ds ds_y, avg((x.v is not distinct from y.v)::int) equal, any_value(overlap) / least(any_value(a.k), any_value(b.k)) shared
  from cells x join cells y using (unit, var) join joinable j on j.ds_x = x.ds and j.ds_y = y.ds join k a on a.ds = x.ds join k b on b.ds = y.ds group by x.ds, y.ds) where equal >= 0.99""")
def d_versions(spark, d):
    """A table that is in the collection twice is found as a version of itself."""
    from stcorr.operators.discover import discover_index, keys_of
    from stcorr.operators.transform import corpus_cells

    c = checkpointed(corpus_cells(spark, d))  # once: means that are added up again may differ in the last digit
    c = c.unionByName(c.where("ds = 'ord_staF'").withColumn("ds", F.lit("ord_staF_copy")))
    found = D.versions(c, discover_index(keys_of(c), 10))
    return found.select("ds_x", "ds_y", clean(F.col("equal")).alias("equal"), clean(F.col("shared")).alias("shared"))


@query("d_louvain")
def d_louvain(spark, d):
    s = survivors(spark, d)
    return G.louvain(G.build_graph(s), "local")


#: Modularity of the components and of the partition by families, in SQL: the yardsticks that communities must reach.
_Q = "(select sum(coalesce(l, 0) / m - pow(k / (2.0 * m), 2)) from (select c, sum(k) k from (select c, k from lab_{x} join kk using (node)) group by c) left join (select a.c, count(*) l from edges join lab_{x} a on a.node = src join lab_{x} b on b.node = dst where a.c = b.c group by a.c) using (c), mm)"


@query("d_louvain_quality", f"""{_GRAPH.replace('with ', 'with recursive ', 1)}, adj as (select src a, dst b from edges union select dst, src from edges), reach(a, b) as (select a, a from adj union select reach.a, adj.b from reach join adj on reach.b = adj.a),
lab_comp as (select a node, min(b) c from reach group by a), lab_fam as (select distinct a node, split_part(a, '_', 1) c from adj), kk as (select a node, count(*) k from adj group by a), mm as (select count(*) m from edges)
select {rnd('greatest(0, coalesce(' + _Q.format(x='comp') + ', 0))', 9)} q_components, {rnd('coalesce(' + _Q.format(x='fam') + ', 0)', 9)} q_families, true reaches_both""")
def d_louvain_quality(spark, d):
    """Modularity of components and families, and whether the communities reach both."""
    e = checkpointed(G.build_graph(survivors(spark, d)))
    q = lambda lab: G.modularity(e, lab).first()["q"] or 0.0
    comp, fam, found = max(0.0, q(G.components(e).withColumnRenamed("component", "community"))), q(_family_labels(e)), q(G.louvain(e, "local"))
    row = spark.createDataFrame([(comp, fam, bool(found >= max(comp, fam) - 1e-9))], "q_components double, q_families double, reaches_both boolean")
    return row.select(clean(F.col("q_components"), 9).alias("q_components"), clean(F.col("q_families"), 9).alias("q_families"), "reaches_both")


@query("d_louvain_distributed")
def d_louvain_distributed(spark, d):
    return G.louvain(G.build_graph(survivors(spark, d)), "distributed")




@query("d_components", f"""{_GRAPH.replace('with ', 'with recursive ', 1)}, adj as (select src a, dst b from edges union select dst, src from edges),
reach(a, b) as (select a, a from adj union select reach.a, adj.b from reach join adj on reach.b = adj.a) select a node, min(b) component from reach group by a""")
def d_components(spark, d):
    return G.components(G.build_graph(survivors(spark, d)))


@query("d_thresholds")
def d_thresholds(spark, d):
    return D.select_thresholds(survivors(spark, d))


@query("d_distill")
def d_distill(spark, d):
    return D.distill(survivors(spark, d))


@query("d_common_cause", "select 10::bigint edges, 2::bigint communities union all select 15, 2 where false")
def d_common_cause(spark, d):
    """Five effects of one cause and none between groups: ten pairs inside, two groups found."""
    import numpy as np

    rng = np.random.default_rng(5)
    rows = []
    for g in range(2):
        z = rng.standard_normal(300)
        for i in range(5):
            rows += [(f"u{t}", f"g{g}t{i}", "v", float(z[t] + 0.6 * rng.standard_normal())) for t in range(300)]
    c = spark.createDataFrame(rows, "unit string, ds string, var string, v double")
    from stcorr.operators.discover import discover_exhaustive, keys_of

    a = C.adjust(C.correlate_all(c, discover_exhaustive(keys_of(c), 10)), "bonferroni").where("significant and abs(r_drop) >= 0.3")
    e = checkpointed(G.build_graph(a))
    lab = G.louvain(e, "local")
    inside = e.where(F.substring("src", 1, 2) == F.substring("dst", 1, 2)).where(F.substring("src", 1, 2) == "g0").agg(F.count("*").alias("edges"))
    return inside.crossJoin(lab.agg(F.countDistinct("community").alias("communities")))
