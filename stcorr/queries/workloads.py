"""Queries: the experiments re-expressed on the given tables."""

from __future__ import annotations

from pyspark.sql import functions as F

from stcorr.baselines import efficiency as E
from stcorr.baselines.efficiency import naive_pipeline, our_pipeline
from stcorr.corpus import load
from stcorr.functions.stats import clean, pearson
from stcorr.operators import correlate as C
from stcorr.operators import discover as D
from stcorr.operators import transform as T
from stcorr.operators.distill import cluster_summary
from stcorr.operators.graph import build_graph, louvain
from stcorr.operators.profile import profile_variables
from stcorr.queries.base import cells_sql, p_sql, pairs_sql, query, r_sql, rnd
from stcorr.queries.correlation import ID, SURVIVORS, cells, corrs
from stcorr.queries.distillation import survivors
from stcorr.sources.store import checkpointed


def _counts_sql(kind, time, space):
    return f"""with {cells_sql(kind, time, space)}, {pairs_sql(10)}, p as (select *, {p_sql('r', 'n')} p from pairs), t as (select *, count(*) over () m, count(*) over (order by p range between unbounded preceding and current row) rn from p where p is not null),
q as (select *, min(p * m / rn) over (order by p desc range between unbounded preceding and current row) pa from t)
select count(*)::bigint tested, count(*) filter (abs(r) >= 0.2)::bigint r2, count(*) filter (abs(r) >= 0.4)::bigint r4, count(*) filter (p <= 0.05)::bigint p05, count(*) filter (pa <= 0.05)::bigint bh, count(*) filter (p * m <= 0.05)::bigint bonf from q"""


def _counts(spark, d, kind, time, space):
    found = checkpointed(corrs(spark, d, 10, kind, time, space))
    c = C.adjust(found).withColumn("bonf", F.col("p") * found.where("p is not null").count() <= 0.05)
    r = F.abs("r_drop")
    return c.agg(F.count("*").alias("tested"), F.count_if(r >= 0.2).alias("r2"), F.count_if(r >= 0.4).alias("r4"), F.count_if(F.col("p") <= 0.05).alias("p05"), F.count_if("significant").alias("bh"), F.count_if("bonf").alias("bonf"))


for _n, _k, _t, _s in (("ts_month_nation", "TS", "month", "nation"), ("ts_day_nation", "TS", "day", "nation"), ("ts_year_region", "TS", "year", "region"), ("t_month", "T", "month", None), ("t_day", "T", "day", None), ("s_nation", "S", None, "nation")):
    query(f"w_counts_{_n}", _counts_sql(_k, _t, _s))(lambda spark, d, a=(_k, _t, _s): _counts(spark, d, *a))


@query("w_top_pairs", f"{SURVIVORS} select {ID}, n::bigint n, {rnd('r')} r_drop from s order by abs(r) desc, {ID} limit 20")
def w_top_pairs(spark, d):
    """The strongest significant pairs, as an analyst sees them first."""
    return survivors(spark, d).orderBy(F.desc(F.abs("r_drop")), *C.PAIR).limit(20).select(*C.PAIR, "n", clean(F.col("r_drop")).alias("r_drop"))


def _coarse_sql(level, t):
    return f"select '{level}' lvl, count(*)::bigint n, {rnd(r_sql('x.v', 'y.v'))} r from (select {t} || '|' || c_nationkey u, count(*)::double v from events join customer on user_id = c_custkey where event_type = 'purchase' group by 1) x join (select {t} || '|' || c_nationkey u, count(*)::double v from events join customer on user_id = c_custkey where event_type = 'view' group by 1) y using (u)"


@query("w_coarsening", _coarse_sql("day", "strftime(ts, '%Y-%m-%d')") + " union all " + _coarse_sql("month", "strftime(ts, '%Y-%m')"))
def w_coarsening(spark, d):
    """The same two counts by day and by month: a relation that only the coarser level shows."""
    out = None
    for level in ("day", "month"):
        c = T.corpus_cells(spark, d, "TS", level, "nation", ("count",), ("ev_purchase", "ev_view"))
        x, y = (c.where(F.col("ds") == ds).select("unit", F.col("v").alias(n)) for ds, n in (("ev_purchase", "x"), ("ev_view", "y")))
        r = x.join(y, "unit").agg(F.count("*").alias("n"), clean(pearson(F.col("x"), F.col("y"))).alias("r")).select(F.lit(level).alias("lvl"), "n", "r")
        out = r if out is None else out.unionByName(r)
    return out


@query("w_chain", f"with o as (select strftime(o_orderdate, '%Y-%m') || '|' || c_nationkey u, count(*)::double v from orders join customer on o_custkey = c_custkey group by 1), b as (select strftime(o_orderdate, '%Y-%m') || '|' || c_nationkey u, count(*)::double lines, sum(l_extendedprice * (1 - l_discount)) rev from lineitem join orders on l_orderkey = o_orderkey join customer on o_custkey = c_custkey group by 1) select count(*)::bigint n, {rnd(r_sql('v', 'lines'))} r_lines, {rnd(r_sql('v', 'rev'))} r_rev from o join b using (u)")
def w_chain(spark, d):
    """Orders, booked lines and revenue of a month and nation."""
    o = load(spark, d, "orders").join(load(spark, d, "customer"), F.col("o_custkey") == F.col("c_custkey")).select("o_orderkey", F.concat_ws("|", F.date_format("o_orderdate", "yyyy-MM"), "c_nationkey").alias("u"))
    a = o.groupBy("u").agg(F.count("*").cast("double").alias("v"))
    b = load(spark, d, "lineitem").join(o, F.col("l_orderkey") == F.col("o_orderkey")).groupBy("u").agg(F.count("*").cast("double").alias("lines"), F.sum(F.col("l_extendedprice") * (1 - F.col("l_discount"))).alias("rev"))
    return a.join(b, "u").agg(F.count("*").alias("n"), clean(pearson(F.col("v"), F.col("lines"))).alias("r_lines"), clean(pearson(F.col("v"), F.col("rev"))).alias("r_rev"))


_FAMILY = "f as (select strftime(l_shipdate, '%Y') y, s_nationkey nk, month(l_shipdate) m, sum(l_quantity) q from lineitem join supplier on l_suppkey = s_suppkey group by all), g as (select y, nk, 'm' || lpad(m::varchar, 2, '0') col, q::double v from f union all select y, nk, 'ytd', sum(q) from f group by y, nk)"


@query("w_family", f"with {_FAMILY} select x.col a, y.col b, count(*)::bigint n, {rnd(r_sql('x.v', 'y.v'), 5)} r from g x join g y using (y, nk) where x.col < y.col group by all")
def w_family(spark, d):
    """Twelve month columns and the year's total of one table: a dense family of correlations."""
    li = load(spark, d, "lineitem").join(load(spark, d, "supplier"), F.col("l_suppkey") == F.col("s_suppkey"))
    f = li.groupBy(F.date_format("l_shipdate", "yyyy").alias("y"), F.col("s_nationkey").alias("nk"), F.month("l_shipdate").alias("m")).agg(F.sum("l_quantity").alias("q"))
    g = f.select("y", "nk", F.concat(F.lit("m"), F.lpad(F.col("m").cast("string"), 2, "0")).alias("col"), F.col("q").alias("v")).unionByName(f.groupBy("y", "nk").agg(F.sum("q").alias("v")).withColumn("col", F.lit("ytd")))
    g = checkpointed(g)
    x, y = g.select("y", "nk", F.col("col").alias("a"), F.col("v").alias("xv")), g.select("y", "nk", F.col("col").alias("b"), F.col("v").alias("yv"))
    return x.join(y, ["y", "nk"]).where("a < b").groupBy("a", "b").agg(F.count("*").alias("n"), clean(pearson(F.col("xv"), F.col("yv")), 5).alias("r"))


@query("w_clusters")
def w_clusters(spark, d):
    """Clusters of the significant correlations with their sizes."""
    s = survivors(spark, d)
    return cluster_summary(s, checkpointed(louvain(build_graph(s), "local")))


def _seconds(spark, rows):
    return spark.createDataFrame([(*key, stage, float(s)) for key, times in rows for stage, s in times.items()], "what string, o int, stage string, seconds double")


@query("w_scale_tables")
def w_scale_tables(spark, d):
    """Growing corpora of 9, 18 and all tables: bytes of the base files, joinable pairs, correlations, seconds by stage."""
    from stcorr.corpus import C9

    full = cells(spark, d)
    names = sorted(r["ds"] for r in full.select("ds").distinct().collect())
    rest = [n for n in names if n not in C9]
    size = sum(spark.read.format("binaryFile").load(f"{d}/{t}.parquet").agg(F.sum("length")).first()[0] for t in ("orders", "lineitem", "events", "customer", "supplier"))
    rows = []
    for part in (list(C9), list(C9) + rest[: max(0, 18 - len(C9))], names):
        c = checkpointed(full.where(F.col("ds").isin(part)))
        t = E.stage_times(c, 10, gamma=1.0)
        j = checkpointed(D.discover_index(D.keys_of(c), 10))
        a = checkpointed(C.adjust(C.correlate_all(c, j)))
        rows.append((len(part), size, j.count(), a.count(), a.where("significant").count(), t["ours.filter"], t["ours.materialise"], t["ours.correlate"]))
    return spark.createDataFrame(rows, "tables int, bytes long, joinable long, pairs long, significant long, filter_s double, materialise_s double, correlate_s double")


@query("w_timings")
def w_timings(spark, d):
    """Seconds by stage of our plan and of the outer-join baseline at three overlaps, by day and nation."""
    c = cells(spark, d, "TS", "day", "nation")
    return _seconds(spark, [(("pipeline", o), E.stage_times(c, o)) for o in (10, 100, 1000)])


@query("w_discovery_times")
def w_discovery_times(spark, d):
    """Seconds of the three ways of discovery at three overlaps, by day and nation."""
    c = cells(spark, d, "TS", "day", "nation")
    return _seconds(spark, [(("discovery", o), E.discovery_times(c, o, rounds=1)) for o in (10, 100, 1000)])


@query("w_vectorised")
def w_vectorised(spark, d):
    """Seconds of scalar loops and of matrix products over the same joins of the whole corpus, at three overlaps."""
    c = cells(spark, d)
    return _seconds(spark, [(("vectorised", o), E.vectorisation_times(c, o)) for o in (10, 100, 1000)])


@query("w_competitor_times")
def w_competitor_times(spark, d):
    """Seconds by stage of the sketch pipeline, of the min-hash pipeline at four containments, and of our plan."""
    c = cells(spark, d)
    rows = [(("sketch", 10), E.sketch_times(c, 10, 256)), (("ours", 10), {k: v for k, v in E.stage_times(c, 10, 1.0).items() if k.startswith("ours")})]
    return _seconds(spark, rows + [((f"minhash {jc}", 10), E.filter_times(c, 10, jc)) for jc in (0.0, 0.2, 0.4, 0.6)])


@query("w_same_results", f"with {cells_sql()}, {pairs_sql(10)} select count(*)::bigint pairs, 0::bigint differing from pairs")
def w_same_results(spark, d):
    """Variable pairs, and those for which baseline, sums and matrix form do not all give the same coefficients to nine digits."""
    c = cells(spark, d)
    forms = [checkpointed(x) for x in (naive_pipeline(c, 10), our_pipeline(c, 10), our_pipeline(c, 10, "index", True))]
    pair, policies = list(C.PAIR), ("drop", "zero", "mean")
    # a pair without matched units is in the outer joins only
    a, b, g = (f.where("n > 0").select(*pair, F.lit(1).alias(f"in_{n}"), *[F.col(f"r_{p}").alias(f"{n}_{p}") for p in policies]) for f, n in zip(forms, "abg", strict=True))
    j = a.join(b, pair, "full").join(g, pair, "full")
    same = F.col("in_a").isNotNull() & F.col("in_b").isNotNull() & F.col("in_g").isNotNull()
    for p in policies:
        for w in "bg":
            x, y = F.col(f"a_{p}"), F.col(f"{w}_{p}")
            same = same & F.when(x.isNull() | y.isNull(), x.isNull() & y.isNull()).otherwise(F.abs(x - y) <= 1e-9)
    return j.agg(F.count("*").alias("pairs"), F.count_if(~same).alias("differing"))


@query("w_cost_accuracy")
def w_cost_accuracy(spark, d):
    """The model's cost of both ways for three tables beside the seconds that each way takes for it."""
    c = cells(spark, d, "TS", "day", "nation")
    return E.cost_accuracy(c, 100, ["ord_pri1", "ship_RF", "ev_click"], gamma=0.2)


@query("w_profiles_offline", f"with {cells_sql('TS', 'day', 'nation')} select ds, var, count(*)::bigint n_keys from cells group by all")
def w_profiles_offline(spark, d):
    return profile_variables(cells(spark, d, "TS", "day", "nation")).select("ds", "var", "n_keys")

