"""Queries: the relational operators that users of the methods need around them."""

from __future__ import annotations

from pyspark.sql import Window as W
from pyspark.sql import functions as F

from stcorr.corpus import load
from stcorr.functions.stats import clean, pearson
from stcorr.functions.units import time_unit
from stcorr.model import TIME
from stcorr.queries.base import query, r_sql, rnd, time_sql
from stcorr.sources.store import checkpointed


@query("o_01_projection", f"select l_orderkey, l_linenumber, {rnd('l_extendedprice * (1 - l_discount)', 4)} revenue from lineitem")
def o_01(spark, d):
    return load(spark, d, "lineitem").select("l_orderkey", "l_linenumber", clean(F.col("l_extendedprice") * (1 - F.col("l_discount")), 4).alias("revenue"))


@query("o_02_filter", "select o_orderkey, o_orderpriority from orders where o_orderdate::date between date '1996-01-01' and date '1996-06-30' and o_orderstatus in ('F', 'O') and o_orderpriority like '%URGENT%' and o_custkey is not null")
def o_02(spark, d):
    o = load(spark, d, "orders")
    lo, hi = (F.lit(x).cast("timestamp_ntz") for x in ("1996-01-01 00:00:00", "1996-06-30 23:59:59.999999"))
    return o.where(F.col("o_orderdate").between(lo, hi) & F.col("o_orderstatus").isin("F", "O") & F.col("o_orderpriority").like("%URGENT%") & F.col("o_custkey").isNotNull()).select("o_orderkey", "o_orderpriority")


_J = "select r_name, n_name, count(*)::bigint n from orders join customer on o_custkey = c_custkey join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey group by all"


def _star(spark, d, hint):
    o, c = load(spark, d, "orders").select("o_custkey"), load(spark, d, "customer").select("c_custkey", "c_nationkey")
    n, r = load(spark, d, "nation"), load(spark, d, "region")
    j = o.join(c.hint(hint) if hint else c, F.col("o_custkey") == F.col("c_custkey"))
    return j.join(F.broadcast(n), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(r), F.col("n_regionkey") == F.col("r_regionkey")).groupBy("r_name", "n_name").agg(F.count("*").alias("n"))


for _h in ("shuffle_hash", "merge", "broadcast"):
    query(f"o_03_join_{_h}", _J)(lambda spark, d, h=_h: _star(spark, d, h))


_M = "a as (select strftime(o_orderdate, '%Y-%m') m, count(*) n from orders group by 1), b as (select strftime(l_shipdate, '%Y-%m') m, count(*) k from lineitem group by 1)"


def _months(spark, d):
    a = load(spark, d, "orders").groupBy(F.date_format("o_orderdate", "yyyy-MM").alias("m")).agg(F.count("*").alias("n"))
    return a, load(spark, d, "lineitem").groupBy(F.date_format("l_shipdate", "yyyy-MM").alias("m")).agg(F.count("*").alias("k"))


@query("o_04_left_full", f"with {_M} select coalesce(a.m, b.m) m, coalesce(n, -1)::bigint n, coalesce(k, -1)::bigint k, 'full' how from a full join b on a.m = b.m union all select a.m, coalesce(n, -1), coalesce(k, -1), 'left' from a left join b on a.m = b.m")
def o_04(spark, d):
    a, b = _months(spark, d)
    out = a.join(b, "m", "full").withColumn("how", F.lit("full")).unionByName(a.join(b, "m", "left").withColumn("how", F.lit("left")))
    return out.fillna(-1, ["n", "k"])


@query("o_05_semi_anti", f"with {_M} select m, 'semi' how from b where m in (select m from a) union all select m, 'anti' from b where m not in (select m from a)")
def o_05(spark, d):
    a, b = _months(spark, d)
    return b.join(a, "m", "left_semi").select("m", F.lit("semi").alias("how")).union(b.join(a, "m", "left_anti").select("m", F.lit("anti")))


@query("o_06_null_safe", "with a as (select nullif(o_custkey % 5, 0) k, count(*) n from orders group by 1), b as (select nullif(l_suppkey % 5, 0) k, count(*) m from lineitem group by 1) select coalesce(a.k, -1)::bigint k, n::bigint n, m::bigint m from a join b on a.k is not distinct from b.k")
def o_06(spark, d):
    a = load(spark, d, "orders").groupBy(F.nullif(F.col("o_custkey") % 5, F.lit(0)).alias("k")).agg(F.count("*").alias("n"))
    b = load(spark, d, "lineitem").groupBy(F.nullif(F.col("l_suppkey") % 5, F.lit(0)).alias("kb")).agg(F.count("*").alias("m"))
    return a.join(b, F.col("k").eqNullSafe(F.col("kb"))).select(F.coalesce("k", F.lit(-1).cast("long")).alias("k"), "n", "m")


@query("o_07_theta", "select a.n_name x, b.n_name y from nation a join nation b on a.n_nationkey < b.n_nationkey and a.n_regionkey = b.n_regionkey")
def o_07(spark, d):
    n = load(spark, d, "nation")
    a, b = n.select(F.col("n_name").alias("x"), F.col("n_nationkey").alias("i"), F.col("n_regionkey").alias("r")), n.select(F.col("n_name").alias("y"), F.col("n_nationkey").alias("j"), F.col("n_regionkey").alias("r"))
    return a.join(b, "r").where("i < j").select("x", "y")


@query("o_08_range_join", "with w as (select range id, range * 100.0 lo, range * 100.0 + 150.0 hi from range(0, 60)) select id, count(*)::bigint n from w join part on p_retailprice >= lo and p_retailprice < hi group by id")
def o_08(spark, d):
    """Overlapping price bands: bands are listed under bins, prices under one, the exact condition decides."""
    w = spark.range(60).select("id", (F.col("id") * 100.0).alias("lo"), (F.col("id") * 100.0 + 150.0).alias("hi")).withColumn("bin", F.explode(F.sequence(F.floor(F.col("lo") / 200), F.floor(F.col("hi") / 200))))
    p = load(spark, d, "part").select("p_retailprice").withColumn("bin", F.floor(F.col("p_retailprice") / 200))
    return p.join(w, "bin").where("p_retailprice >= lo and p_retailprice < hi").groupBy("id").agg(F.count("*").alias("n"))


@query("o_09_asof", "with p as (select user_id, ts, event_id from events where event_type = 'purchase') select e.event_id, max(p.ts) last_ts from events e left join p on p.user_id = e.user_id and p.ts <= e.ts group by e.event_id")
def o_09(spark, d):
    """The latest purchase of the same user at or before each event: one shuffle by user, a running maximum."""
    e = load(spark, d, "events").select("event_id", "user_id", "ts", F.when(F.col("event_type") == "purchase", F.col("ts")).alias("pts"))
    w = W.partitionBy("user_id").orderBy("ts").rangeBetween(W.unboundedPreceding, W.currentRow)
    return e.select("event_id", F.max("pts").over(w).alias("last_ts"))


@query("o_10_aggregate", f"select l_returnflag, l_linestatus, count(*)::bigint n, {rnd('avg(l_quantity)', 4)} avg_qty, max(l_extendedprice) top from lineitem where l_shipdate <= timestamp '1998-09-02' group by all")
def o_10(spark, d):
    return load(spark, d, "lineitem").where(F.col("l_shipdate") <= F.lit("1998-09-02").cast("timestamp_ntz")).groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), clean(F.avg("l_quantity"), 4).alias("avg_qty"), F.max("l_extendedprice").alias("top"))


@query("o_11_distinct", "select strftime(o_orderdate, '%Y') y, count(distinct o_custkey)::bigint n, true near from orders group by 1")
def o_11(spark, d):
    g = load(spark, d, "orders").groupBy(F.date_format("o_orderdate", "yyyy").alias("y")).agg(F.countDistinct("o_custkey").alias("n"), F.approx_count_distinct("o_custkey", 0.02).alias("a"), F.expr("hll_sketch_estimate(hll_sketch_agg(o_custkey))").alias("h"))
    return g.select("y", "n", ((F.abs(F.col("a") - F.col("n")) <= 0.15 * F.col("n")) & (F.abs(F.col("h") - F.col("n")) <= 0.15 * F.col("n"))).alias("near"))


_RC = "select r_name, n_name, grouping_id(r_name, n_name)::bigint g, count(*)::bigint n from customer join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey group by {how} (r_name, n_name)"


def _geo(spark, d):
    return load(spark, d, "customer").join(F.broadcast(load(spark, d, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(load(spark, d, "region")), F.col("n_regionkey") == F.col("r_regionkey"))


@query("o_12_rollup", _RC.format(how="rollup"))
def o_12(spark, d):
    return _geo(spark, d).rollup("r_name", "n_name").agg(F.grouping_id().alias("g"), F.count("*").alias("n")).select("r_name", "n_name", "g", "n")


@query("o_12_cube", _RC.format(how="cube"))
def o_12b(spark, d):
    return _geo(spark, d).cube("r_name", "n_name").agg(F.grouping_id().alias("g"), F.count("*").alias("n")).select("r_name", "n_name", "g", "n")


@query("o_13_statistics", f"select l_returnflag, {rnd(r_sql('l_quantity', 'l_extendedprice'))} r, {rnd('covar_samp(l_quantity, l_discount)')} cov, {rnd('regr_slope(l_extendedprice, l_quantity)', 4)} slope, {rnd('regr_r2(l_extendedprice, l_quantity)')} r2, {rnd('var_pop(l_quantity)', 4)} v, {rnd('stddev_samp(l_tax)')} sd from lineitem group by all")
def o_13(spark, d):
    return load(spark, d, "lineitem").groupBy("l_returnflag").agg(clean(pearson(F.col("l_quantity"), F.col("l_extendedprice"))).alias("r"), clean(F.covar_samp("l_quantity", "l_discount")).alias("cov"), clean(F.regr_slope("l_extendedprice", "l_quantity"), 4).alias("slope"), clean(F.regr_r2("l_extendedprice", "l_quantity")).alias("r2"), clean(F.var_pop("l_quantity"), 4).alias("v"), clean(F.stddev_samp("l_tax")).alias("sd"))


@query("o_14_quantiles", f"select o_orderstatus, {rnd('quantile_cont(o_totalprice, 0.25)', 4)} q1, {rnd('quantile_cont(o_totalprice, 0.5)', 4)} q2, {rnd('quantile_cont(o_totalprice, 0.75)', 4)} q3 from orders group by all")
def o_14(spark, d):
    return load(spark, d, "orders").groupBy("o_orderstatus").agg(*[clean(F.percentile("o_totalprice", q), 4).alias(f"q{i}") for i, q in ((1, 0.25), (2, 0.5), (3, 0.75))])


@query("o_15_pivot", "select strftime(o_orderdate, '%Y') y, count(*) filter (o_orderstatus = 'F')::bigint f, count(*) filter (o_orderstatus = 'O')::bigint o, count(*) filter (o_orderstatus = 'P')::bigint p from orders group by 1")
def o_15(spark, d):
    g = load(spark, d, "orders").groupBy(F.date_format("o_orderdate", "yyyy").alias("y")).pivot("o_orderstatus", ["F", "O", "P"]).agg(F.count(F.lit(1)))
    return g.select("y", *[F.coalesce(F.col(c), F.lit(0)).alias(c.lower()) for c in ("F", "O", "P")])


@query("o_15_unpivot", "select l_orderkey, l_linenumber, unnest(['l_discount', 'l_tax']) name, unnest([l_discount, l_tax]) val from lineitem")
def o_15b(spark, d):
    return load(spark, d, "lineitem").unpivot(["l_orderkey", "l_linenumber"], ["l_discount", "l_tax"], "name", "val")




@query("o_16_ranking", "select c_nationkey, c_custkey, row_number() over w::int rn, rank() over w::int rk, dense_rank() over w::int dr, ntile(4) over w::int nt from customer window w as (partition by c_nationkey order by c_acctbal desc, c_custkey)")
def o_16(spark, d):
    w = W.partitionBy("c_nationkey").orderBy(F.desc("c_acctbal"), "c_custkey")
    return load(spark, d, "customer").select("c_nationkey", "c_custkey", F.row_number().over(w).alias("rn"), F.rank().over(w).alias("rk"), F.dense_rank().over(w).alias("dr"), F.ntile(4).over(w).alias("nt"))


@query("o_17_frames", f"with a as (select c_nationkey nk, strftime(o_orderdate, '%Y-%m') m, count(*) n from orders join customer on o_custkey = c_custkey group by all) select nk, m, n::bigint n, coalesce(n - lag(n) over w, 0)::bigint diff, {rnd('avg(n) over (w rows between 2 preceding and current row)')} ma, sum(n) over (w rows unbounded preceding)::bigint run from a window w as (partition by nk order by m)")
def o_17(spark, d):
    a = load(spark, d, "orders").join(load(spark, d, "customer"), F.col("o_custkey") == F.col("c_custkey")).groupBy(F.col("c_nationkey").alias("nk"), F.date_format("o_orderdate", "yyyy-MM").alias("m")).agg(F.count("*").alias("n"))
    w = W.partitionBy("nk").orderBy("m")
    return a.select("nk", "m", "n", F.coalesce(F.col("n") - F.lag("n").over(w), F.lit(0).cast("long")).alias("diff"), clean(F.avg("n").over(w.rowsBetween(-2, 0))).alias("ma"), F.sum("n").over(w.rowsBetween(W.unboundedPreceding, 0)).alias("run"))


@query("o_18_top_k", "select o_orderkey, o_totalprice from orders order by o_totalprice desc, o_orderkey limit 25")
def o_18(spark, d):
    return load(spark, d, "orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(25)


@query("o_19_set_ops", f"with {_M} select m, 'union' how from (select m from a union select m from b) union all select m, 'intersect' from (select m from a intersect select m from b) union all select m, 'except' from (select m from b except select m from a)")
def o_19(spark, d):
    a, b = (x.select("m") for x in _months(spark, d))
    tag = lambda df, t: df.select("m", F.lit(t).alias("how"))
    return tag(a.union(b).distinct(), "union").union(tag(a.intersect(b), "intersect")).union(tag(b.exceptAll(a), "except"))


@query("o_20_hash_sample", "select o_orderkey from orders where ('0x' || substr(md5(o_orderkey::varchar), 1, 4))::int < 6554")
def o_20(spark, d):
    """A sample by hash of the key: the same rows in every table and every run."""
    return load(spark, d, "orders").where(F.conv(F.substring(F.md5(F.col("o_orderkey").cast("string")), 1, 4), 16, 10).cast("int") < 6554).select("o_orderkey")


@query("o_21_strings", "select c_custkey, upper(trim(c_mktsegment)) seg, lpad(c_nationkey::varchar, 3, '0') nk, regexp_extract(c_name, '([0-9]+)', 1) num, split_part(c_name, '#', 1) head, concat_ws('|', c_name, c_mktsegment) unit from customer")
def o_21(spark, d):
    return load(spark, d, "customer").select("c_custkey", F.upper(F.trim("c_mktsegment")).alias("seg"), F.lpad(F.col("c_nationkey").cast("string"), 3, "0").alias("nk"), F.regexp_extract("c_name", "([0-9]+)", 1).alias("num"), F.split_part("c_name", F.lit("#"), F.lit(1)).alias("head"), F.concat_ws("|", "c_name", "c_mktsegment").alias("unit"))


@query("o_22_dates", "select o_orderkey, strftime(last_day(o_orderdate::date), '%Y-%m-%d') last, strftime((o_orderdate::date + interval 2 month)::date, '%Y-%m-%d') plus2, quarter(o_orderdate)::int q, weekofyear(o_orderdate)::int wk, dayofweek(o_orderdate)::int + 1 dow, datediff('day', date '1995-01-01', o_orderdate::date)::int n_days from orders")
def o_22(spark, d):
    o = load(spark, d, "orders").withColumn("dt", F.to_date("o_orderdate"))
    return o.select("o_orderkey", F.date_format(F.last_day("dt"), "yyyy-MM-dd").alias("last"), F.date_format(F.add_months("dt", 2), "yyyy-MM-dd").alias("plus2"), F.quarter("dt").alias("q"), F.weekofyear("dt").alias("wk"), F.dayofweek("dt").alias("dow"), F.date_diff("dt", F.lit("1995-01-01").cast("date")).alias("n_days"))


@query("o_23_math", f"select p_partkey, {rnd('sqrt(p_retailprice)')} s, {rnd('ln(p_retailprice)')} l, greatest(p_size, 25)::int g, least(p_size, 25)::int m, floor(p_retailprice / 100)::bigint b, {rnd('pow(p_size, 1.5)')} p from part")
def o_23(spark, d):
    return load(spark, d, "part").select("p_partkey", clean(F.sqrt("p_retailprice")).alias("s"), clean(F.ln("p_retailprice")).alias("l"), F.greatest("p_size", F.lit(25)).alias("g"), F.least("p_size", F.lit(25)).alias("m"), F.floor(F.col("p_retailprice") / 100).alias("b"), clean(F.pow("p_size", 1.5)).alias("p"))


@query("o_24_arrays", "with a as (select o_custkey, list_sort(list(distinct o_orderstatus)) st, list_sort(list(o_orderkey)) ks from orders group by 1) select o_custkey, array_to_string(st, ',') st, len(ks)::int n, list_sum(list_transform(ks, lambda x: x % 10))::bigint tens, len(list_filter(ks, lambda x: x % 2 = 0))::int even, list_contains(st, 'F') has_f from a")
def o_24(spark, d):
    a = load(spark, d, "orders").groupBy("o_custkey").agg(F.array_sort(F.collect_set("o_orderstatus")).alias("s"), F.array_sort(F.collect_list("o_orderkey")).alias("ks"))
    return a.select("o_custkey", F.array_join("s", ",").alias("st"), F.size("ks").alias("n"), F.aggregate("ks", F.lit(0).cast("long"), lambda acc, x: acc + x % 10).alias("tens"), F.size(F.filter("ks", lambda x: x % 2 == 0)).alias("even"), F.array_contains("s", "F").alias("has_f"))


@query("o_25_maps", "select o_orderstatus, count(*)::bigint n, 2::int size, 'n=' || count(*) || ',k=' || count(distinct o_custkey) txt from orders group by 1")
def o_25(spark, d):
    g = load(spark, d, "orders").groupBy("o_orderstatus").agg(F.count("*").alias("n"), F.countDistinct("o_custkey").alias("k"))
    m = g.withColumn("m", F.map_from_arrays(F.array(F.lit("n"), F.lit("k"), F.lit("z")), F.array(F.col("n"), F.col("k"), F.lit(0).cast("long")))).withColumn("m", F.map_filter("m", lambda _, v: v > 0))
    return m.select("o_orderstatus", F.element_at("m", "n").alias("n"), F.size("m").alias("size"), F.concat(F.lit("n="), F.element_at("m", "n"), F.lit(",k="), F.element_at("m", "k")).alias("txt"))


@query("o_26_json", "select event_id, (props->>'$.k')::int k1, (props->>'$.k')::int k2, (props->>'$.k')::int k3 from events")
def o_26(spark, d):
    return load(spark, d, "events").select("event_id", F.get_json_object("props", "$.k").cast("int").alias("k1"), F.from_json("props", "k int")["k"].alias("k2"), F.expr("try_variant_get(try_parse_json(props), '$.k', 'int')").alias("k3"))


@query("o_27_structs", "select c_custkey, c_nationkey nk, c_mktsegment seg from customer")
def o_27(spark, d):
    s = load(spark, d, "customer").select(F.struct("c_custkey", F.struct(F.col("c_nationkey").alias("nk"), F.col("c_mktsegment").alias("seg")).alias("in_")).alias("s"))
    return s.select(F.inline(F.array(F.struct(F.col("s.c_custkey").alias("c_custkey"), F.col("s.in_.nk").alias("nk"), F.col("s.in_")["seg"].alias("seg")))))


@query("o_28_conditional", "select l_orderkey, l_linenumber, coalesce(nullif(l_discount, 0), -1) d, case when l_quantity < 10 then 'low' when l_quantity < 30 then 'mid' else 'high' end band from lineitem")
def o_28(spark, d):
    return load(spark, d, "lineitem").select("l_orderkey", "l_linenumber", F.coalesce(F.nullif(F.col("l_discount"), F.lit(0.0)), F.lit(-1.0)).alias("d"), F.when(F.col("l_quantity") < 10, "low").when(F.col("l_quantity") < 30, "mid").otherwise("high").alias("band"))


@query("o_29_vectors", f"select vec_id, {rnd('sqrt(list_sum(list_transform(embedding, lambda x: x::double * x::double)))', 4)} norm from embeddings")
def o_29(spark, d):
    return load(spark, d, "embeddings").select("vec_id", clean(F.sqrt(F.aggregate("embedding", F.lit(0.0), lambda a, x: a + x.cast("double") * x.cast("double"))), 4).alias("norm"))


@query("o_29_column_gram", f"with e as (select vec_id, unnest(range(0, len(embedding))) i, unnest(embedding)::double v from embeddings) select x.i::int i, y.i::int j, {rnd(r_sql('x.v', 'y.v'), 5)} r from e x join e y using (vec_id) where x.i < y.i group by x.i, y.i")
def o_29b(spark, d):
    """Correlations of all vector columns by dense partial products of row blocks."""
    import numpy as np
    import pandas as pd

    def part(frames):
        for f in frames:
            if len(f):
                x = np.stack(f["embedding"].to_numpy()).astype(float)
                g, s = x.T @ x, x.sum(0)
                i, j = np.triu_indices(x.shape[1])
                yield pd.DataFrame({"i": i.astype(np.int32), "j": j.astype(np.int32), "g": g[i, j], "si": s[i], "sj": s[j], "n": len(x)})

    p = load(spark, d, "embeddings").select("embedding").mapInPandas(part, "i int, j int, g double, si double, sj double, n long").groupBy("i", "j").agg(*[F.sum(c).alias(c) for c in ("g", "si", "sj", "n")])
    own = p.where("i = j").select(F.col("i").alias("c"), (F.col("g") - F.col("si") * F.col("si") / F.col("n")).alias("var"))
    q = p.where("i < j").join(F.broadcast(own.select(F.col("c").alias("i"), F.col("var").alias("vi"))), "i").join(F.broadcast(own.select(F.col("c").alias("j"), F.col("var").alias("vj"))), "j")
    return q.select("i", "j", clean(F.try_divide(F.col("g") - F.col("si") * F.col("sj") / F.col("n"), F.sqrt(F.col("vi") * F.col("vj"))), 5).alias("r"))


@query("o_30_iteration", "with recursive r(n, k) as (select n_nationkey, n_nationkey from nation union all select n, k // 2 from r where k > 0) select n::int n, count(*)::int - 1 steps from r group by n")
def o_30(spark, d):
    """A fixed point by a loop: halving until nothing changes, lineage cut in each round."""
    s = load(spark, d, "nation").select(F.col("n_nationkey").alias("n"), F.col("n_nationkey").alias("k"), F.lit(0).alias("steps"))
    while not s.where("k > 0").isEmpty():
        s = checkpointed(s.select("n", F.floor(F.col("k") / 2).cast("int").alias("k"), F.when(F.col("k") > 0, F.col("steps") + 1).otherwise(F.col("steps")).alias("steps")))
    return s.select("n", "steps")


@query("o_31_bitmaps", "select strftime(o_orderdate, '%Y') y, count(distinct c_nationkey)::bigint n from orders join customer on o_custkey = c_custkey group by 1")
def o_31(spark, d):
    j = load(spark, d, "orders").join(load(spark, d, "customer"), F.col("o_custkey") == F.col("c_custkey")).select(F.date_format("o_orderdate", "yyyy").alias("y"), F.date_format("o_orderdate", "MM").alias("m"), "c_nationkey")
    per = j.groupBy("y", "m").agg(F.bitmap_construct_agg(F.bitmap_bit_position(F.col("c_nationkey") + 1)).alias("b"))
    return per.groupBy("y").agg(F.bitmap_count(F.bitmap_or_agg("b")).alias("n"))


_STEPS = [(a, b) for a, up in TIME.coarser.items() for b in up]
_UNIT = {x: time_sql(x, "h") for x in ("day", "month", "quarter", "year")} | {"hour": "strftime(h, '%Y-%m-%d %H')", "week": "strftime(h, '%G-W%V')"}
_CLOSURE = "r(a, b) as (select a, b from e union all select r.a, e.b from r join e on r.b = e.a) select distinct a, b from r"


@query("o_32_recursive", f"with recursive t as (select distinct date_trunc('hour', ts) h from events where ts is not null), e(a, b) as ({' union '.join(f'select {_UNIT[a]}, {_UNIT[b]} from t' for a, b in _STEPS)}), {_CLOSURE}")
def o_32(spark, d):
    """All coarser units of every unit of time that events have, from the steps of one level."""
    h = load(spark, d, "events").where("ts is not null").select(time_unit("ts", "hour").alias("hour"), F.col("ts").cast("date").alias("day")).distinct()
    unit = lambda x: F.col("hour") if x == "hour" else time_unit("day", x)
    steps = F.array(*[F.struct(unit(a).alias("a"), unit(b).alias("b")) for a, b in _STEPS])
    checkpointed(h.select(F.explode(steps).alias("s")).select("s.a", "s.b").distinct()).createOrReplaceTempView("_time_steps")
    return spark.sql(f"with recursive e as (select a, b from _time_steps), {_CLOSURE}")


@query("o_33_sql", "select strftime(o_orderdate, '%Y-%m') unit, count(*)::bigint n from orders group by 1")
def o_33(spark, d):
    """The SQL surface: a temporary view and a SQL function."""
    load(spark, d, "orders").createOrReplaceTempView("_orders_sql")
    spark.sql("create or replace temporary function unit_month(t timestamp_ntz) returns string return date_format(t, 'yyyy-MM')")
    return spark.sql("select unit_month(o_orderdate) as unit, count(*) as n from _orders_sql group by 1")
