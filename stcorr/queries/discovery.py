"""Queries: joinable tables and the cost model."""

from __future__ import annotations


from pyspark.sql import functions as F

from stcorr.functions.stats import clean
from stcorr.operators import discover as D
from stcorr.queries.base import JOINABLE, KEYS, cells_sql, query, rnd
from stcorr.queries.correlation import keys

PROBE = "ord_pri1"
_HEAD = f"with {cells_sql()}, {KEYS}"




@query("j_postings", f"{_HEAD} select unit, list_sort(list(ds)) tables, count(*)::bigint len from keys group by unit")
def j_postings(spark, d):
    return D.postings(keys(spark, d)).select("unit", "tables", F.col("len").cast("long").alias("len"))


_SEARCH = f"{_HEAD} select y.ds ds_j, count(*)::bigint overlap from keys x join keys y using (unit) where x.ds = '{PROBE}' and y.ds <> x.ds group by y.ds having count(*) >= 10"


@query("j_index_search", _SEARCH)
def j_index_search(spark, d):
    return D.index_search(keys(spark, d), PROBE, 10)


@query("j_exhaustive", _SEARCH)
def j_exhaustive(spark, d):
    return D.exhaustive_join(keys(spark, d), PROBE, 10)


@query("j_overlap_only", f"{_HEAD} select count(*)::bigint overlap from (select unit from keys where ds = 'ord_pri1' intersect select unit from keys where ds = 'book_F')")
def j_overlap_only(spark, d):
    return D.overlap_only(keys(spark, d), PROBE, "book_F")


def _all(o, kind="TS", time="month", space="nation"):
    return f"with {cells_sql(kind, time, space)}, {KEYS}, {JOINABLE.format(o=o)} select ds_x, ds_y, overlap::bigint overlap from joinable"


@query("j_all_index", _all(10))
def j_all_index(spark, d):
    return D.discover_index(keys(spark, d), 10)


@query("j_all_exhaustive", _all(10))
def j_all_exhaustive(spark, d):
    return D.discover_exhaustive(keys(spark, d), 10)


@query("j_hybrid", _all(10))
def j_hybrid(spark, d):
    return D.discover_hybrid(keys(spark, d), 10, gamma=0.2)


@query("j_hybrid_sampled", _all(100, "TS", "day", "nation"))
def j_hybrid_sampled(spark, d):
    """Strategies come from a sample of units; the joinable set stays exact."""
    return D.discover_hybrid(keys(spark, d, "TS", "day"), 100, gamma=0.2, fraction=0.25)


@query("j_hybrid_calibrated", _all(10))
def j_hybrid_calibrated(spark, d):
    """The whole way of the engine: gamma from timings on a sample, estimates from postings, then both ways."""
    return D.discover(keys(spark, d), 10, "cost")


@query("j_candidates_only", _all(10))
def j_candidates_only(spark, d):
    """Exact overlaps of given pairs alone; with all pairs of tables as candidates these are all joinable pairs."""
    from stcorr.baselines.minhash import exact_overlaps

    k = keys(spark, d)
    size = D.table_sizes(k)
    x, y = size.select(F.col("ds").alias("ds_x"), F.col("k").alias("kx")), size.select(F.col("ds").alias("ds_y"), F.col("k").alias("ky"))
    return exact_overlaps(k, x.join(y, F.col("ds_x") < F.col("ds_y"))).where("overlap >= 10")


@query("j_all_spatial", _all(10, "S", None, "nation"))
def j_all_spatial(spark, d):
    return D.discover_index(keys(spark, d, "S", None, "nation"), 10)


@query("j_all_temporal", _all(100, "T", "day", None))
def j_all_temporal(spark, d):
    return D.discover_index(keys(spark, d, "T", "day", None), 100)


_SWEEP = f"with {cells_sql('TS', 'day', 'nation')}, {KEYS}, {JOINABLE.format(o=1)} select o::int o, count(*) filter (overlap >= o)::bigint n from joinable, (select unnest([10, 100, 1000]) o) group by o"


@query("j_threshold_sweep", _SWEEP)
def j_threshold_sweep(spark, d):
    pairs = D.discover_exhaustive(keys(spark, d, "TS", "day"), 1)
    return pairs.select("overlap", F.explode(F.array(F.lit(10), F.lit(100), F.lit(1000))).alias("o")).groupBy("o").agg(F.count_if(F.col("overlap") >= F.col("o")).alias("n"))


_COST = f"""{_HEAD},
size as (select ds, count(*) k, row_number() over (order by count(*), ds) rank from keys group by ds),
lens as (select unit, count(*) - 1 l from keys group by unit),
full_ as (select ds, sum(l) sum_l from keys join lens using (unit) group by ds),
pick as (select * from keys where ('0x' || substr(md5(unit), 1, 4))::int < {{cut}}),
part as (select ds, sum(l) sum_ls from pick join lens using (unit) group by ds),
co as (select x.ds ds_i, y.ds ds_j, count(*) c from pick x join pick y using (unit) where x.ds <> y.ds group by all),
j as (select ds_i ds, count(*) est, avg(least(a.k, b.k)) mean_cost from co join size a on a.ds = ds_i join size b on b.ds = ds_j join full_ on full_.ds = ds_i join part on part.ds = ds_i
  where a.rank < b.rank and c * (sum_l / sum_ls) >= {{o}} group by ds_i),
costs as (select s.ds, k, rank, k * ((select count(*) from size) - rank) c_all, coalesce(sum_l, 0) sum_l, coalesce(est, 0) est_joinable, coalesce(mean_cost, 0) mean_cost,
  0.2 * (k + coalesce(sum_l, 0)) + coalesce(est, 0) * coalesce(mean_cost, 0) c_index from size s left join full_ using (ds) left join j using (ds))"""
_SEL = f"select ds, k::bigint k, rank::int rank, c_all::bigint c_all, sum_l::bigint sum_l, est_joinable::bigint est_joinable, {rnd('mean_cost', 4)} mean_cost, {rnd('c_index', 4)} c_index"


def _shown(c):
    return c.select("ds", F.col("k").cast("long"), F.col("rank").cast("int"), F.col("c_all").cast("long"), F.col("sum_l").cast("long"), F.col("est_joinable").cast("long"), clean(F.col("mean_cost"), 4).alias("mean_cost"), clean(F.col("c_index"), 4).alias("c_index"), *[x for x in c.columns if x == "strategy"])


@query("k_costs", _COST.format(cut=65536, o=10) + f" {_SEL} from costs")
def k_costs(spark, d):
    return _shown(D.costs(keys(spark, d), 10, gamma=0.2, fraction=1.0))


@query("k_estimate", _COST.format(cut=16384, o=10) + f" {_SEL} from costs")
def k_estimate(spark, d):
    return _shown(D.costs(keys(spark, d), 10, gamma=0.2, fraction=0.25))


@query("k_choice", _COST.format(cut=65536, o=10) + f" {_SEL}, case when c_index < c_all then 'index' else 'exhaustive' end strategy from costs")
def k_choice(spark, d):
    return _shown(D.choose(D.costs(keys(spark, d), 10, gamma=0.2, fraction=1.0)))


for _o in (10, 100, 1000):

    def _histogram(spark, d, o=_o):
        """How many tables the model sends each way at an overlap."""
        return D.choose(D.costs(keys(spark, d), o, gamma=0.2, fraction=1.0)).groupBy("strategy").agg(F.count("*").alias("n"))

    query("k_histogram" if _o == 10 else f"k_histogram_{_o}", _COST.format(cut=65536, o=_o) + " select case when c_index < c_all then 'index' else 'exhaustive' end strategy, count(*)::bigint n from costs group by 1")(_histogram)


@query("k_gamma", _COST.format(cut=65536, o=10) + f", s as (select sum(k + sum_l)::bigint steps, sum(c_all)::bigint joins from costs) select steps, joins, {rnd('(3.0 / greatest(steps, 1)) / (2.0 / greatest(joins, 1))', 9)} gamma from s")
def k_gamma(spark, d):
    """Gamma from given seconds, 3 for all look-ups and 2 for all joins, and the corpus's steps of either."""
    ix = D.build_index(keys(spark, d), 1.0)
    steps, joins = D.gamma_steps(ix.lists, ix.count)
    row = spark.createDataFrame([(steps, joins, D.gamma_from_counts(3.0, 2.0, steps, joins))], "steps long, joins long, gamma double")
    return row.select("steps", "joins", clean(F.col("gamma"), 9).alias("gamma"))


@query("k_as_printed_scaling", f"""{_HEAD}, lens as (select unit, count(*) - 1 l from keys group by unit), full_ as (select ds, sum(l) a from keys join lens using (unit) group by ds),
pick as (select * from keys where ('0x' || substr(md5(unit), 1, 4))::int < 16384), part as (select ds, sum(l) b from pick join lens using (unit) group by ds),
co as (select x.ds ds_i, y.ds ds_j, count(*) c from pick x join pick y using (unit) where x.ds <> y.ds group by all), true_ as (select x.ds ds_i, y.ds ds_j, count(*) c from keys x join keys y using (unit) where x.ds <> y.ds group by all)
select o::int o, (select count(*) from true_ where c >= o)::bigint n_true, (select count(*) from co join full_ f on f.ds = ds_i join part p on p.ds = ds_i where c * (a / b) >= o)::bigint n_inverse, (select count(*) from co join full_ f on f.ds = ds_i join part p on p.ds = ds_i where c * (b / a) >= o)::bigint n_printed from (select unnest([10, 100, 1000]) o)""")
def k_as_printed_scaling(spark, d):
    """Joinable ordered pairs, exact and estimated from a quarter of the units: scaled up, and scaled the other way, which loses them."""
    k = keys(spark, d)
    s = D.sampled(k, 0.25)
    lens = D.postings(k).select("unit", (F.col("len") - 1).alias("l"))
    a, b = k.join(lens, "unit").groupBy(F.col("ds").alias("ds_i")).agg(F.sum("l").alias("a")), s.join(lens, "unit").groupBy(F.col("ds").alias("ds_i")).agg(F.sum("l").alias("b"))
    co = lambda t: t.withColumnRenamed("ds", "ds_i").join(t.withColumnRenamed("ds", "ds_j"), "unit").where("ds_i != ds_j").groupBy("ds_i", "ds_j").agg(F.count("*").alias("c"))
    est = co(s).join(a, "ds_i").join(b, "ds_i").select(F.col("c") * (F.col("a") / F.col("b")), F.col("c") * (F.col("b") / F.col("a"))).toDF("up", "down")
    os = F.explode(F.array(F.lit(10), F.lit(100), F.lit(1000))).alias("o")
    t = co(k).select("c", os).groupBy("o").agg(F.count_if(F.col("c") >= F.col("o")).alias("n_true"))
    e = est.select("up", "down", os).groupBy("o").agg(F.count_if(F.col("up") >= F.col("o")).alias("n_inverse"), F.count_if(F.col("down") >= F.col("o")).alias("n_printed"))
    return t.join(e, "o")


@query("k_spark_cost", f"{_HEAD}, l as (select unit, count(*) n from keys group by unit) select sum(n)::bigint index_rows, sum(n * (n - 1) / 2)::bigint pair_rows, max(n)::int longest, sum(n)::bigint * 48 index_bytes, sum(n * (n - 1) / 2)::bigint * 48 pair_bytes from l")
def k_spark_cost(spark, d):
    return D.spark_cost(keys(spark, d)).select(F.col("index_rows").cast("long"), F.col("pair_rows").cast("long"), F.col("longest").cast("int"), F.col("index_bytes").cast("long"), F.col("pair_bytes").cast("long"))
