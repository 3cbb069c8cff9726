"""Queries: sources, sinks, user-defined functions, whole runs."""

from __future__ import annotations

import uuid

from pyspark.sql import Window as W
from pyspark.sql import functions as F

from stcorr.corpus import load
from stcorr.functions import udf
from stcorr.functions.stats import clean
from stcorr.functions.units import time_unit
from stcorr.model import RunConfig
from stcorr.plans.engine import clusters, discover_corpus, discover_for
from stcorr.queries.base import query, r_sql, rnd
from stcorr.queries.correlation import _FULL, ID, SURVIVORS, X, Y, cells
from stcorr.sources import io
from stcorr.sources.store import checkpointed, shared_folder


def _path(spark):
    return f"{shared_folder(spark)}/{uuid.uuid4().hex}"


@query("i_csv", "select c_custkey, c_name, c_nationkey, c_acctbal, c_mktsegment from customer")
def i_csv(spark, d):
    p = _path(spark)
    io.write_csv(load(spark, d, "customer"), p)
    return io.read_csv(spark, p).select(F.col("c_custkey").cast("long"), "c_name", F.col("c_nationkey").cast("int"), F.col("c_acctbal").cast("double"), "c_mktsegment")


@query("i_json", "select s_suppkey, s_name, s_nationkey, s_acctbal from supplier")
def i_json(spark, d):
    p = _path(spark)
    io.write_json(load(spark, d, "supplier"), p)
    return io.read_json(spark, p).select("s_suppkey", "s_name", F.col("s_nationkey").cast("int"), "s_acctbal")


@query("i_partitioned", "select count(*)::bigint n from orders where o_orderstatus = 'P'")
def i_partitioned(spark, d):
    """A partitioned store; the filter reads one folder."""
    p = _path(spark)
    io.write_partitioned(load(spark, d, "orders"), p, ["o_orderstatus"])
    return spark.read.parquet(p).where("o_orderstatus = 'P'").agg(F.count("*").alias("n"))


@query("i_common_cause", "with u as (select distinct strftime(o_orderdate, '%Y-%m') m, n_name from orders join customer on o_custkey = c_custkey join nation on c_nationkey = n_nationkey) select substr(m, 1, 4) y, 2::int n_groups, 10::bigint n_tables, 10 * count(*)::bigint n_rows, count(distinct n_name)::bigint n_places from u group by 1")
def i_common_cause(spark, d):
    """Effects of common causes, from the generator source, over the months and nations that orders have."""
    io.register_sources(spark)
    o = load(spark, d, "orders").join(load(spark, d, "customer"), F.col("o_custkey") == F.col("c_custkey")).join(F.broadcast(load(spark, d, "nation")), F.col("c_nationkey") == F.col("n_nationkey"))
    u = o.select(time_unit("o_orderdate", "month").alias("month"), "n_name").distinct()
    u = checkpointed(u.withColumn("unit", F.format_string("u%06d", F.row_number().over(W.orderBy("month", "n_name")) - 1)))  # as many as months times nations
    g = spark.read.format("common_cause").options(effects="5", groups="2", units=str(u.count())).load().join(u, "unit")
    tables = (F.countDistinct(F.substring("ds", 1, 2)).cast("int").alias("n_groups"), F.countDistinct("ds").alias("n_tables"))
    return g.groupBy(F.substring("month", 1, 4).alias("y")).agg(*tables, F.count("*").alias("n_rows"), F.countDistinct("n_name").alias("n_places"))


@query("u_expand_keys", "with k as (select strftime(o_orderdate, '%Y-%m') t, c_nationkey::varchar s from orders join customer on o_custkey = c_custkey) select 'T' key_kind, t unit_key, count(*)::bigint n from k group by t union all select 'S', s, count(*) from k group by s union all select 'TS', t || '|' || s, count(*) from k group by t, s")
def u_expand_keys(spark, d):
    """A table function per base row, by lateral join."""
    udf.register_functions(spark)
    o = load(spark, d, "orders").join(load(spark, d, "customer"), F.col("o_custkey") == F.col("c_custkey"))
    o.select(time_unit("o_orderdate", "month").alias("t"), F.col("c_nationkey").cast("string").alias("s")).createOrReplaceTempView("_base_keys")
    return spark.sql("select key_kind, unit_key, count(*) as n from _base_keys, lateral expand_keys(t, s) group by key_kind, unit_key")


@query("u_threshold_grid", f"with b as (select o_orderpriority, min(o_totalprice) lo, max(o_totalprice) hi from orders where o_totalprice is not null group by 1) select o_orderpriority, i::int \"level\", {rnd('lo + (hi - lo) * i / 4')} threshold from b, (select unnest(range(0, 5)) i)")
def u_threshold_grid(spark, d):
    """A table function per group, by lateral join: thresholds between the least and the largest price."""
    udf.register_functions(spark)
    o = load(spark, d, "orders").where("o_totalprice is not null")
    o.groupBy("o_orderpriority").agg(F.min("o_totalprice").alias("lo"), F.max("o_totalprice").alias("hi")).createOrReplaceTempView("_price_ranges")
    g = spark.sql("select o_orderpriority, level, threshold from _price_ranges, lateral threshold_grid(lo, hi, 4, 1)")
    return g.select("o_orderpriority", "level", clean(F.col("threshold")).alias("threshold"))


@query("u_communities")
def u_communities(spark, d):
    """Communities of every family of tables, by a table function over partitions of the edges."""
    from stcorr.operators.graph import build_graph
    from stcorr.queries.distillation import survivors

    udf.register_functions(spark)
    edges = build_graph(survivors(spark, d)).withColumn("family", F.split("src", "_")[0])
    edges.createOrReplaceTempView("_family_edges")
    return spark.sql("select * from communities(table(_family_edges) partition by family)")


@query("u_sql_function", "select strftime(o_orderdate, '%Y') || '-Q' || quarter(o_orderdate) q, count(*)::bigint n from orders group by 1")
def u_sql_function(spark, d):
    udf.register_functions(spark)
    load(spark, d, "orders").select(F.to_date("o_orderdate").alias("t")).createOrReplaceTempView("_order_days")
    return spark.sql("select unit_quarter(t) as q, count(*) as n from _order_days group by 1")


@query("u_pearson_policy", f"{_FULL} select {rnd(r_sql('x', 'y'))} r_drop, {rnd(r_sql('zx', 'zy'))} r_zero, {rnd(r_sql('mx', 'my'))} r_mean from z")
def u_pearson_policy(spark, d):
    """The grouped aggregate in Python over an outer join: the reference that the sums agree with."""
    c = cells(spark, d, "TS", "day", "nation")
    x, y = (c.where((F.col("ds") == s[0]) & (F.col("var") == s[1])).select("unit", F.col("v").alias(n)) for s, n in ((X, "x"), (Y, "y")))
    out = x.join(y, "unit", "full").groupBy().agg(*[udf.pearson_policy(p)("x", "y").alias(f"r_{p}") for p in ("drop", "zero", "mean")])
    return out.select(*[clean(F.col(f"r_{p}")).alias(f"r_{p}") for p in ("drop", "zero", "mean")])


_KEPT = f"{SURVIVORS} select {ID}, n::bigint n, {rnd('r')} r_drop from s where abs(r) >= 0.1"


def _run(spark, d, **kw):
    return discover_corpus(spark, d, RunConfig(r_min=0.1, gamma=0.2, **kw.pop("config", {})), **kw)


for _n, _kw in (("g_run_cost", {}), ("g_run_index", {"config": {"strategy": "index"}}), ("g_run_exhaustive_dense", {"config": {"strategy": "exhaustive", "dense": True}})):
    query(_n, _KEPT)(lambda spark, d, kw=_kw: _run(spark, d, **{k: v for k, v in kw.items()}).kept.select("ds_x", "var_x", "ds_y", "var_y", "n", clean(F.col("r_drop")).alias("r_drop")))


@query("g_run_for", _KEPT + " and (ds_x = 'book_F' or ds_y = 'book_F')")
def g_run_for(spark, d):
    return discover_for(_run(spark, d), "book_F").select("ds_x", "var_x", "ds_y", "var_y", "n", clean(F.col("r_drop")).alias("r_drop"))


@query("g_run_clusters")
def g_run_clusters(spark, d):
    return clusters(_run(spark, d))
