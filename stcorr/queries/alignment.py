"""Queries: units, alignment, profiles."""

from __future__ import annotations

from pyspark.sql import functions as F

from stcorr.corpus import bases, corpus_specs, load, planted
from stcorr.functions.stats import clean
from stcorr.functions.units import canonical, census_unit, level_of, time_unit
from stcorr.model import TIME
from stcorr.operators import profile as P
from stcorr.operators import spatial
from stcorr.operators import transform as T
from stcorr.queries.base import FACTS, cells_sql, query, rnd, time_sql


@query("t_time_units", f"select o_orderkey, {time_sql('day', 'o_orderdate')} u_day, {time_sql('month', 'o_orderdate')} u_month, {time_sql('quarter', 'o_orderdate')} u_quarter, {time_sql('year', 'o_orderdate')} u_year, strftime(o_orderdate, '%G-W%V') u_week from orders")
def t_time_units(spark, d):
    return load(spark, d, "orders").select("o_orderkey", *[time_unit("o_orderdate", g).alias(f"u_{g}") for g in ("day", "month", "quarter", "year", "week")])


@query("t_hour_units", "select event_id, strftime(ts, '%Y-%m-%d %H') u_hour, strftime(ts, '%Y-%m-%d') u_day from events")
def t_hour_units(spark, d):
    return load(spark, d, "events").select("event_id", time_unit("ts", "hour").alias("u_hour"), time_unit("ts", "day").alias("u_day"))


@query("t_space_units", "select c_custkey, n_name u_nation, r_name u_region from customer join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey")
def t_space_units(spark, d):
    walk = T.crosswalk(spark, d)
    return load(spark, d, "customer").join(F.broadcast(walk), F.col("c_nationkey") == F.col("nation")).select("c_custkey", "u_nation", "u_region")


@query("t_census_prefix", "select c_custkey, substr(code, 1, 12) block_group, substr(code, 1, 11) tract, substr(code, 1, 5) county, substr(code, 1, 2) state from (select c_custkey, lpad((c_custkey * 7919)::varchar, 15, '0') code from customer)")
def t_census_prefix(spark, d):
    code = F.lpad((F.col("c_custkey") * 7919).cast("string"), 15, "0")
    return load(spark, d, "customer").select("c_custkey", *[census_unit(code, g).alias(g) for g in ("block_group", "tract", "county", "state")])


@query("t_polygons", "select c_custkey, 'cell_' || ((c_custkey % 50) // 10) || '_' || (((c_custkey // 50) % 50) // 10) unit from customer")
def t_polygons(spark, d):
    pts = load(spark, d, "customer").select("c_custkey", (F.col("c_custkey") % 50 + 0.5).alias("lon"), (F.floor(F.col("c_custkey") / 50) % 50 + 0.5).alias("lat"))
    squares = spark.createDataFrame([(f"cell_{i}_{j}", [float(x) for x in (10 * i, 10 * i + 10, 10 * i + 10, 10 * i)], [float(y) for y in (10 * j, 10 * j, 10 * j + 10, 10 * j + 10)]) for i in range(5) for j in range(5)], "unit string, xs array<double>, ys array<double>")
    return spatial.assign_polygon(pts, squares, 5.0).select("c_custkey", "unit")


_MIXED = "case o_orderkey % 3 when 0 then strftime(o_orderdate, '%Y-%m-%d') when 1 then strftime(o_orderdate, '%Y-%m') else strftime(o_orderdate, '%Y') || ' Q' || quarter(o_orderdate) end"


@query("t_infer_granularity", f"""with m as (select {_MIXED} u from orders), l as (select case when regexp_matches(u, '^\\d{{4}}-\\d{{2}}-\\d{{2}}$') then 'day' when regexp_matches(u, '^\\d{{4}}-\\d{{2}}$') then 'month' when regexp_matches(u, '^\\d{{4}}[ -]?Q[1-4]$') then 'quarter' else 'year' end l from m)
select l as seen, count(*) n_rows, (select case when count(*) filter (l = 'year') > 0 then 'year' when count(*) filter (l = 'quarter') > 0 then 'quarter' when count(*) filter (l = 'month') > 0 then 'month' else 'day' end from l) inferred from l group by l""")
def t_infer_granularity(spark, d):
    o = load(spark, d, "orders")
    k = F.col("o_orderkey") % 3
    mixed = F.when(k == 0, time_unit("o_orderdate", "day")).when(k == 1, time_unit("o_orderdate", "month")).otherwise(F.concat(F.date_format("o_orderdate", "yyyy"), F.lit(" Q"), F.quarter("o_orderdate")))
    rows = o.select(canonical(mixed).alias("u")).select(level_of(F.col("u")).alias("seen")).groupBy("seen").agg(F.count("*").alias("n_rows"))
    inferred = TIME.covering({r["seen"] for r in rows.collect()}) or "none"
    return rows.withColumn("inferred", F.lit(inferred))


def _state_sql(kind, time, space):
    return f"with {cells_sql(kind, time, space)} select unit, ds, attr, count(*)::bigint cnt, count(v)::bigint nn, count(*) filter (v = 0)::bigint nzero, {rnd('avg(v)')} mean from keyed group by all"


def _state_df(states):
    return states.select("unit", "ds", "attr", "cnt", "nn", "nzero", clean(F.try_divide(F.col("s"), F.col("nn"))).alias("mean"))


@query("t_eta_month_nation", _state_sql("TS", "month", "nation"))
def t_eta_month_nation(spark, d):
    return _state_df(T.rollup(T.finest_state(spark, d), T.crosswalk(spark, d), "TS", "month", "nation"))


@query("t_eta_day_nation", _state_sql("TS", "day", "nation"))
def t_eta_day_nation(spark, d):
    return _state_df(T.rollup(T.finest_state(spark, d), T.crosswalk(spark, d), "TS", "day", "nation"))


@query("t_rollup_year_region", _state_sql("TS", "year", "region"))
def t_rollup_year_region(spark, d):
    return _state_df(T.rollup(T.finest_state(spark, d), T.crosswalk(spark, d), "TS", "year", "region"))


@query("t_rollup_of_rollup", _state_sql("T", "year", None))
def t_rollup_of_rollup(spark, d):
    """day to month to quarter to year from states only; equals the direct way."""
    s = T.rollup(T.finest_state(spark, d), T.crosswalk(spark, d), "T", "month", None)
    s = T.coarser_cells_state(s, "month", "quarter")
    s = s.withColumn("unit", F.substring("unit", 1, 4)).groupBy("ds", "unit", "attr").agg(*T._merge())
    return _state_df(s)


@query("t_spatial_only", _state_sql("S", None, "nation"))
def t_spatial_only(spark, d):
    return _state_df(T.rollup(T.finest_state(spark, d), T.crosswalk(spark, d), "S", None, "nation"))


@query("t_grouping_sets", f"""with {FACTS} select ds, attr, strftime(d, '%Y-%m') m, strftime(d, '%Y') y, n_name, r_name, count(*)::bigint cnt, {rnd('avg(v)')} mean
from facts join nation on nk = n_nationkey join region on n_regionkey = r_regionkey group by grouping sets ((ds, attr, strftime(d, '%Y-%m'), n_name), (ds, attr, strftime(d, '%Y'), r_name), (ds, attr, n_name), (ds, attr, strftime(d, '%Y-%m')))""")
def t_grouping_sets(spark, d):
    return T.grouping_sets_state(spark, d).select("ds", "attr", F.col("month").alias("m"), F.col("year").alias("y"), F.col("u_nation").alias("n_name"), F.col("u_region").alias("r_name"), "cnt", clean(F.try_divide(F.col("s"), F.col("nn"))).alias("mean"))


@query("t_aggs", f"with {cells_sql('TS', 'year', 'nation', aggs=('avg', 'sum', 'min', 'max', 'stddev_samp'))} select unit, ds, var, {rnd('v', 4)} v from cells")
def t_aggs(spark, d):
    c = T.cells(T.rollup(T.finest_state(spark, d), T.crosswalk(spark, d), "TS", "year", "nation"), ("mean", "sum", "min", "max", "std", "count"))
    return c.select("unit", "ds", "var", clean(F.col("v"), 4).alias("v"))


@query("t_keys", f"with {FACTS} select ds, (case when count(d) > 0 then 3 else 1 end)::bigint n_keys, count(distinct attr)::bigint n_measures from facts where ds is not null group by ds")
def t_keys(spark, d):
    """Every temporal, spatial and paired key of each logical table that the base rows form, counted from its description."""
    found = [(s.name, len(s.keys()), len(s.measures)) for s in corpus_specs(spark, d) if s.name is not None]
    return spark.createDataFrame(found, "ds string, n_keys long, n_measures long")


_RAW = "select l_orderkey, l_linenumber, l_returnflag, case when l_orderkey % 7 = 0 then null else l_tax end tax from lineitem"


@query("t_impute", f"with r as ({_RAW}) select l_orderkey, l_linenumber, coalesce(tax, 0) tax_zero, {rnd('coalesce(tax, (select avg(tax) from r))')} tax_mean, {rnd('coalesce(tax, avg(tax) over (partition by l_returnflag))')} tax_group from r")
def t_impute(spark, d):
    r = load(spark, d, "lineitem").select("l_orderkey", "l_linenumber", "l_returnflag", F.when(F.col("l_orderkey") % 7 == 0, None).otherwise(F.col("l_tax")).alias("tax"))
    r = r.withColumns({"tax_zero": F.col("tax"), "tax_mean": F.col("tax"), "tax_group": F.col("tax")})
    r = P.impute_group_mean(P.impute_mean(P.impute_zero(r, "tax_zero"), "tax_mean"), "tax_group", "l_returnflag")
    return r.select("l_orderkey", "l_linenumber", "tax_zero", clean(F.col("tax_mean")).alias("tax_mean"), clean(F.col("tax_group")).alias("tax_group"))


@query("p_profiles", f"""with {cells_sql()} select ds, var, count(unit)::bigint n_keys, count(v)::bigint nn, {rnd('avg(v)')} mean, {rnd('coalesce(sqrt(regr_sxx(v, v) / nullif(count(v), 0)), 0)', 4)} spread,
{rnd('avg((v is null)::int)')} miss, {rnd('avg((coalesce(v, 1) = 0)::int)')} zero, count(*) filter (unit is null)::bigint null_keys from cells group by all""")
def p_profiles(spark, d):
    p = P.profile_variables(T.corpus_cells(spark, d))
    return p.select("ds", "var", "n_keys", "nn", clean(F.col("mean")).alias("mean"), clean(F.coalesce(F.sqrt(F.try_divide(F.col("sd"), F.col("nn"))), F.lit(0.0)), 4).alias("spread"), clean(F.col("miss")).alias("miss"), clean(F.col("zero")).alias("zero"), "null_keys")


@query("p_corpus_stats", f"with {FACTS}, f as (select ds, min(attr) a from facts group by ds) select ds, count(*) filter (attr = a)::bigint n_rows, count(distinct d)::bigint n_days, count(distinct nk)::bigint n_nations, count(distinct attr)::bigint n_attrs from facts join f using (ds) group by ds")
def p_corpus_stats(spark, d):
    return P.corpus_stats(T.finest_state(spark, d))


_NAMES = ("region", "part", "orders", "lineitem", "events", "customer", "supplier", "nation")


@query("p_roles", "select * from (values ('region', true), ('part', false), ('orders', true), ('lineitem', true), ('events', true), ('customer', true), ('supplier', true), ('nation', true)) t(tbl, space_time)")
def p_roles(spark, d):
    """Which base tables have a key of time or place."""
    return spark.createDataFrame([(n, P.is_space_time(load(spark, d, n))) for n in _NAMES], "tbl string, space_time boolean")


_PLANT = """u as (select distinct strftime(o_orderdate, '%Y-%m') || '|' || n_name unit from orders join customer on o_custkey = c_custkey join nation on c_nationkey = n_nationkey),
h as (select unit, s, (('0x' || substr(md5(unit || '#' || s), 1, 8))::bigint::double / 4294967296.0 - 0.5) * sqrt(12.0) v from u, (select unnest(['x0', 'y', 'e1', 'e2', 'e3']) s)),
w as (select unit, max(v) filter (s = 'x0') x0, max(v) filter (s = 'y') y, max(v) filter (s = 'e1') e1, max(v) filter (s = 'e2') e2, max(v) filter (s = 'e3') e3 from h group by unit),
x as (select *, 0.8 * x0 + 0.6 * e1 x1, -0.6 * x0 + 0.8 * e2 x2 from w),
pl as (select unit, unnest(['x0', 'x1', 'x2', 'x3', 'y']) var, unnest([x0, x1, x2, 0.5 * x1 - 0.5 * x2 + 0.5 * e3, y]) v from x)"""


@query("p_planted", f"with {_PLANT} select unit, 'pl_' || var ds, var, {rnd('v')} v from pl where ('0x' || substr(md5(unit || '#drop#' || var), 1, 4))::int >= 6554")
def p_planted(spark, d):
    return planted(spark, d).select("unit", "ds", "var", clean(F.col("v")).alias("v"))


@query("p_key_accounts", f"with {FACTS}, m as (select ds, min(attr) a from facts group by ds) select ds, count(*)::bigint n_rows, count(*) filter (d is null)::bigint null_time, count(*) filter (nk is null)::bigint null_place from facts join m using (ds) where attr = a group by ds")
def p_key_accounts(spark, d):
    """Rows without a time or a place, by logical table."""
    return T.key_accounts(spark, d)


_FILLED = "filled as (select ds, d, nk, attr, case when attr = 'l_quantity' then coalesce(nullif(v, 1), 0) else v end v from facts)"


@query("p_imputed", f"with {FACTS}, {_FILLED} select ds, count(*) filter (v = 0)::bigint zeros, {rnd('sum(v)', 2)} s from filled where attr = 'l_quantity' group by ds")
def p_imputed(spark, d):
    """An imputer plugged into the profiler: quantities of 1 count as missing and are filled with zero before any aggregate."""
    fill = lambda rows, c: P.impute_zero(rows.withColumn(c, F.nullif(F.col(c), F.lit(1.0))), c)
    state = T.finest_state(spark, d, imputers={"l_quantity": fill}).where("attr = 'l_quantity'")
    return state.groupBy("ds").agg(F.sum("nzero").alias("zeros"), clean(F.sum("s"), 2).alias("s"))


@query("p_base_rows", f"with {FACTS} select ds, count(*) filter (attr = a)::bigint n from facts join (select ds, min(attr) a from facts group by ds) using (ds) group by ds")
def p_base_rows(spark, d):
    out = None
    for df, _ in bases(spark, d):
        n = df.groupBy("ds").agg(F.count("*").alias("n"))
        out = n if out is None else out.unionByName(n)
    return out
