"""Queries: coefficients under the three policies, significance, personas."""

from __future__ import annotations

from pyspark.sql import functions as F

from stcorr.baselines.efficiency import naive_pipeline, our_pipeline
from stcorr.corpus import load
from stcorr.functions.stats import clean, critical_value, p_value, pearson
from stcorr.functions.units import coarser_time, time_unit
from stcorr.operators import correlate as C
from stcorr.operators import discover as D
from stcorr.operators import gram as G
from stcorr.operators.transform import corpus_cells, crosswalk
from stcorr.sources.store import checkpointed, stands
from stcorr.queries.base import FACTS, JOINABLE, KEYS, cells_sql, p_sql, pairs_sql, query, r_sql, rnd, time_sql

X, Y = ("ord_staF", "mean_o_totalprice"), ("ship_RF", "mean_l_extendedprice")
ID = "ds_x, var_x, ds_y, var_y"


_offline: dict[tuple, object] = {}


def offline(spark, key, make):
    """A product of the offline stage: made and stored once per application, read by every query after that."""
    key = (spark.sparkContext.applicationId, *key)
    if key not in _offline or not stands(_offline[key]):
        _offline[key] = checkpointed(make())
    return _offline[key]


def cells(spark, d, kind="TS", time="month", space="nation"):
    """Aligned cells as the offline stage stores them."""
    return offline(spark, ("cells", d, kind, time, space), lambda: corpus_cells(spark, d, kind, time, space))


def keys(spark, d, kind="TS", time="month", space="nation"):
    """Their distinct keys."""
    return offline(spark, ("keys", d, kind, time, space), lambda: D.keys_of(cells(spark, d, kind, time, space)))


def corrs(spark, d, overlap=10, kind="TS", time="month", space="nation", sums=C.pair_sums):
    c = cells(spark, d, kind, time, space)
    return C.correlate_all(c, D.discover_exhaustive(D.keys_of(c), overlap), sums=sums)


def pair(spark, d, x=X, y=Y, time="day"):
    """The engine restricted to one pair of tables: inner-join sums and profiles only."""
    c = cells(spark, d, "TS", time, "nation").where(F.col("ds").isin(x[0], y[0]))
    out = C.correlate_all(c, D.discover_exhaustive(D.keys_of(c), 1))
    return out.where((F.col("ds_x") == x[0]) & (F.col("var_x") == x[1]) & (F.col("ds_y") == y[0]) & (F.col("var_y") == y[1]))


_FULL = f"""with {cells_sql('TS', 'day', 'nation')}, x as (select unit, v x from cells where ds = '{X[0]}' and var = '{X[1]}'), y as (select unit, v y from cells where ds = '{Y[0]}' and var = '{Y[1]}'),
f as (select unit, x, y from x full join y using (unit)), a as (select avg(x) ax, avg(y) ay from f), z as (select coalesce(x, 0) zx, coalesce(y, 0) zy, coalesce(x, ax) mx, coalesce(y, ay) my, x, y from f, a)"""
_ALL3 = f"{rnd(r_sql('x', 'y'))} r_drop, {rnd(r_sql('zx', 'zy'))} r_zero, {rnd(r_sql('mx', 'my'))} r_mean"


@query("c_policies", f"{_FULL} select '{X[1]}' var_x, '{Y[1]}' var_y, count(*) filter (x is not null and y is not null)::bigint n, count(*)::bigint n_union, {_ALL3} from z")
def c_policies(spark, d):
    """The flagship: drop, zero and mean coefficients of one pair without an outer join."""
    return pair(spark, d).select("var_x", "var_y", "n", F.col("n_union").cast("long"), *[clean(F.col(r)).alias(r) for r in ("r_drop", "r_zero", "r_mean")])


for _name, _col in (("c_drop", "r_drop"), ("c_zero", "r_zero"), ("c_mean", "r_mean")):
    _args = {"r_drop": ("x", "y"), "r_zero": ("zx", "zy"), "r_mean": ("mx", "my")}[_col]
    query(_name, f"{_FULL} select {rnd(r_sql(*_args))} {_col} from z")(lambda spark, d, c=_col: pair(spark, d).select(clean(F.col(c)).alias(c)))


@query("c_outer_naive", f"{_FULL} select count(*) filter (x is not null and y is not null)::bigint n, count(*)::bigint n_union, {_ALL3} from z")
def c_outer_naive(spark, d):
    o = C.outer_naive(cells(spark, d, "TS", "day", "nation"), *X, *Y)
    return o.select("n", "n_union", *[clean(F.col(r)).alias(r) for r in ("r_drop", "r_zero", "r_mean")])


@query("c_raw_nulls", f"""with {FACTS}, k as (select strftime(d, '%Y-%m-%d') || '|' || n_name unit, ds, attr, case when attr = 'l_quantity' then nullif(v, 1) else v end v from facts join nation on nk = n_nationkey where d is not null),
c as (select unit, ds, attr, avg(v) v from k group by all), x as (select unit, v x from c where ds = 'ord_staF' and attr = 'o_totalprice'), y as (select unit, v y from c where ds = 'ship_RF' and attr = 'l_quantity'),
f as (select unit, x, y from x full join y using (unit)), a as (select avg(x) ax, avg(y) ay from f), z as (select coalesce(x, 0) zx, coalesce(y, 0) zy, coalesce(x, ax) mx, coalesce(y, ay) my, x, y from f, a)
select count(*) filter (x is not null and y is not null)::bigint n, {_ALL3} from z""")
def c_raw_nulls(spark, d):
    """Values that are null in the raw rows as well as units without a partner."""
    from stcorr.corpus import bases
    from stcorr.operators.transform import base_state, crosswalk, rollup
    from stcorr.operators.transform import cells as to_cells

    groups = bases(spark, d)
    orders, ship = groups[0], groups[1]
    lines = ship[0].withColumn("l_quantity", F.nullif(F.col("l_quantity"), F.lit(1.0)))
    st = base_state(orders[0].where("ds = 'ord_staF'"), orders[1]).unionByName(base_state(lines.where("ds = 'ship_RF'"), ship[1]))
    c = to_cells(rollup(st, crosswalk(spark, d), "TS", "day", "nation"))
    out = C.correlate_all(c, D.discover_exhaustive(D.keys_of(c), 1)).where("var_x = 'mean_o_totalprice' and var_y = 'mean_l_quantity'")
    return out.select("n", *[clean(F.col(r)).alias(r) for r in ("r_drop", "r_zero", "r_mean")])


_TWO = f"with {cells_sql('TS', 'month', 'nation')}, {KEYS}, joinable as (select 'book_F' ds_x, 'ship_RF' ds_y), "
_TWO_PAIRS = f"w as (select x.var var_x, y.var var_y, x.v xv, y.v yv from cells x join cells y using (unit) where x.ds = 'book_F' and y.ds = 'ship_RF') select var_x, var_y, count(*)::bigint n, {rnd(r_sql('xv', 'yv'))} r from w group by all"


@query("c_matrix", _TWO + _TWO_PAIRS)
def c_matrix(spark, d):
    return G.corr_matrix(cells(spark, d), "book_F", "ship_RF").select("var_x", "var_y", "n", clean(F.col("r")).alias("r"))


@query("c_loop", _TWO + _TWO_PAIRS)
def c_loop(spark, d):
    return G.corr_loop(cells(spark, d), "book_F", "ship_RF").select("var_x", "var_y", "n", clean(F.col("r")).alias("r"))


for _name, _vector in (("c_corpus_loop", False), ("c_corpus_matrix", True)):

    def _corpus(spark, d, vectorised=_vector):
        """Every joinable pair of tables from its materialised join, one variable pair after the other or as one product."""
        from stcorr.baselines.efficiency import corpus_correlations

        c = cells(spark, d)
        out = corpus_correlations(c, D.discover_index(D.keys_of(c), 10), vectorised)
        return out.select("ds_x", "var_x", "ds_y", "var_y", "n", clean(F.col("r")).alias("r_drop"))

    query(_name, f"with {cells_sql()}, {pairs_sql(10)} select {ID}, n::bigint n, {rnd('r')} r_drop from pairs")(_corpus)


_ALL = f"with {cells_sql()}, {pairs_sql(10)} select {ID}, n::bigint n, {rnd('r')} r_drop from pairs"


@query("c_all", _ALL)
def c_all(spark, d):
    return corrs(spark, d).select("ds_x", "var_x", "ds_y", "var_y", "n", clean(F.col("r_drop")).alias("r_drop"))


@query("c_gram", _ALL)
def c_gram(spark, d):
    return corrs(spark, d, sums=G.gram_sums).select("ds_x", "var_x", "ds_y", "var_y", "n", clean(F.col("r_drop")).alias("r_drop"))


@query("c_all_spatial", f"with {cells_sql('S', None, 'nation')}, {pairs_sql(10)} select {ID}, n::bigint n, {rnd('r')} r_drop from pairs")
def c_all_spatial(spark, d):
    return corrs(spark, d, 10, "S", None, "nation").select("ds_x", "var_x", "ds_y", "var_y", "n", clean(F.col("r_drop")).alias("r_drop"))


_NAIVE = f"""with {cells_sql()}, {KEYS}, {JOINABLE.format(o=10)}, vars as (select distinct ds, var from cells),
u as (select ds_x, ds_y, unit from joinable join keys on ds = ds_x union select ds_x, ds_y, unit from joinable join keys on ds = ds_y),
f as (select u.ds_x, vx.var var_x, u.ds_y, vy.var var_y, cx.v x, cy.v y from u join vars vx on vx.ds = u.ds_x join vars vy on vy.ds = u.ds_y
  left join cells cx on cx.unit = u.unit and cx.ds = u.ds_x and cx.var = vx.var left join cells cy on cy.unit = u.unit and cy.ds = u.ds_y and cy.var = vy.var),
a as (select {ID}, avg(x) ax, avg(y) ay from f group by all),
z as (select {ID}, x, y, coalesce(x, 0) zx, coalesce(y, 0) zy, coalesce(x, ax) mx, coalesce(y, ay) my from f join a using ({ID}))
select {ID}, count(*) filter (x is not null and y is not null)::bigint n, count(*)::bigint n_union, {_ALL3} from z group by all"""


@query("e_naive_pipeline", _NAIVE)
def e_naive_pipeline(spark, d):
    """The baseline end to end: outer joins, three fills, one coefficient per pair."""
    o = naive_pipeline(cells(spark, d), 10)
    return o.select("ds_x", "var_x", "ds_y", "var_y", "n", "n_union", *[clean(F.col(r)).alias(r) for r in ("r_drop", "r_zero", "r_mean")])


@query("e_our_pipeline", _NAIVE)
def e_our_pipeline(spark, d):
    """The same rows from inner-join sums and profiles."""
    o = our_pipeline(cells(spark, d), 10)
    return o.select("ds_x", "var_x", "ds_y", "var_y", "n", F.col("n_union").cast("long").alias("n_union"), *[clean(F.col(r)).alias(r) for r in ("r_drop", "r_zero", "r_mean")])


@query("c_listwise", f"""with {FACTS}, k as (select strftime(d, '%Y-%m') || '|' || n_name unit, ds, attr, case when attr in ('l_quantity', 'value') then nullif(v, 1) when attr = 'l_tax' then nullif(v, 0) else v end v from facts join nation on nk = n_nationkey where d is not null and ds in ('book_F', 'ship_RF')),
cells as (select unit, ds, 'mean_' || attr var, avg(v) v from k group by all), bad as (select distinct unit from cells where v is null),
w as (select x.ds ds_x, x.var var_x, y.ds ds_y, y.var var_y, x.v xv, y.v yv from cells x join cells y using (unit) where x.ds < y.ds and unit not in (select unit from bad)) select {ID}, count(*)::bigint n, {rnd(r_sql('xv', 'yv'))} r_drop from w group by all""")
def c_listwise(spark, d):
    from stcorr.corpus import bases
    from stcorr.operators.transform import base_state, crosswalk, rollup
    from stcorr.operators.transform import cells as to_cells

    groups = bases(spark, d)
    ship = groups[1][0].where("ds = 'ship_RF'").withColumn("l_quantity", F.nullif(F.col("l_quantity"), F.lit(1.0))).withColumn("l_tax", F.nullif(F.col("l_tax"), F.lit(0.0)))
    book = groups[2][0].where("ds = 'book_F'").withColumn("l_quantity", F.nullif(F.col("l_quantity"), F.lit(1.0)))
    st = base_state(ship, groups[1][1]).unionByName(base_state(book, groups[2][1]))
    c = to_cells(rollup(st, crosswalk(spark, d), "TS", "month", "nation"), ("mean",))
    return C.listwise(c, "book_F", "ship_RF").select("ds_x", "var_x", "ds_y", "var_y", "n", clean(F.col("r_drop")).alias("r_drop"))


@query("c_definition", f"select l_returnflag, count(*)::bigint n, {rnd(r_sql('l_quantity', 'l_extendedprice'))} r from lineitem group by l_returnflag")
def c_definition(spark, d):
    return spark.read.parquet(f"{d}/lineitem.parquet").groupBy("l_returnflag").agg(F.count("*").alias("n"), clean(pearson(F.col("l_quantity"), F.col("l_extendedprice"))).alias("r"))


@query("c_degenerate", f"with n as (select o_orderkey k, o_totalprice x from orders) select 'constant' which, {r_sql('x', '(3.0 + 0 * x)')} r from n union all select 'one_row', {r_sql('x', 'x')} from n where k = (select min(k) from n) union all select 'line', {rnd(r_sql('x', '(2 * x + 1)'))} from n")
def c_degenerate(spark, d):
    """Prices of orders with a constant column, those of a single row, and an exact line."""
    n = load(spark, d, "orders").select(F.col("o_orderkey").alias("k"), F.col("o_totalprice").alias("x"))
    one = n.where("k is not null").orderBy("k").limit(1).agg(F.lit("one_row").alias("which"), pearson(F.col("x"), F.col("x")).alias("r"))
    const = n.agg(F.lit("constant").alias("which"), pearson(F.col("x"), F.lit(3.0)).alias("r"))
    return const.union(one).union(n.agg(F.lit("line"), clean(pearson(F.col("x"), 2 * F.col("x") + 1))))


_P = f"with {cells_sql()}, {pairs_sql(10)}, p as (select *, {p_sql('r', 'n')} p from pairs)"


@query("c_pvalue", f"{_P} select {ID}, n::bigint n, {rnd('p')} p from p")
def c_pvalue(spark, d):
    return corrs(spark, d).select("ds_x", "var_x", "ds_y", "var_y", "n", clean(F.col("p")).alias("p"))


#: The numbers of units that orders have by each key: what correlations of such tables are tested at.
_UNITS = f"""o as (select distinct o_orderdate::date d, n_name, r_name from orders join customer on o_custkey = c_custkey join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey),
g(n) as ({" union ".join(f"select count(distinct {u}) from o" for u in [time_sql("month"), time_sql("quarter"), time_sql("year"), "n_name", "r_name", time_sql("month") + " || '|' || n_name"])})"""


@query("c_critical_r", f"with {_UNITS}, t as (select n, i, i / 100000.0 r from g, (select unnest(range(0, 100001)) i)) select n::int n, ceil(min(i) / 100.0) / 1000 r_crit from t where {p_sql('r', 'n')} <= 0.05 group by n")
def c_critical_r(spark, d):
    """The least significant |r| by number of units of orders, rounded up to three places."""
    o = load(spark, d, "orders").join(load(spark, d, "customer"), F.col("o_custkey") == F.col("c_custkey")).select("o_orderdate", F.col("c_nationkey").alias("nation"))
    o = o.join(F.broadcast(crosswalk(spark, d)), "nation").select(F.col("o_orderdate").cast("date").alias("day"), "u_nation", "u_region").distinct()
    month, quarter, year = (time_unit("day", x) for x in ("month", "quarter", "year"))
    units = (month, quarter, year, F.col("u_nation"), F.col("u_region"), F.concat(month, F.lit("|"), F.col("u_nation")))
    n = o.select(*[u.alias(f"u{i}") for i, u in enumerate(units)]).agg(*[F.countDistinct(f"u{i}").alias(f"n{i}") for i in range(len(units))])
    n = n.select(F.explode(F.array_distinct(F.array(*[F.col(c).cast("int") for c in n.columns]))).alias("n")).where("n >= 3")
    return n.select("n", (F.ceil(F.ceil(critical_value(0.05, F.col("n")) * 100000 - 1e-6) / 100 - 1e-9) / 1000).alias("r_crit"))


_ADJ = {
    "bonferroni": "least(1, p * m)",
    "holm": "least(1, max(p * (m - rk + 1)) over (order by p range between unbounded preceding and current row))",
    "bh": "least(1, min(p * m / rn) over (order by p desc range between unbounded preceding and current row))",
    "by": "least(1, min(p * m / rn * h) over (order by p desc range between unbounded preceding and current row))",
    "none": "p",
}
_RANKED = f"{_P}, t as (select *, count(*) over () m, rank() over (order by p) rk, count(*) over (order by p range between unbounded preceding and current row) rn, (select list_sum(list_transform(range(1, count(*) + 1), lambda i: 1.0 / i)) from p where p is not null) h from p where p is not null)"

for _m, _e in _ADJ.items():

    def _adjusted(spark, d, method=_m):
        return C.adjust(corrs(spark, d), method).select("ds_x", "var_x", "ds_y", "var_y", clean(F.col("p_adj"), 5).alias("p_adj"))

    query(f"c_adjust_{_m}", f"{_RANKED} select {ID}, {rnd(_e, 5)} p_adj from t")(_adjusted)

SURVIVORS = f"{_RANKED}, q as (select *, {_ADJ['bh']} p_adj from t), s as (select * from q where p_adj <= 0.05)"


@query("c_bh_large", f"{SURVIVORS} select {ID}, n::bigint n, {rnd('r')} r_drop from s")
def c_bh_large(spark, d):
    """Survivors from eight ranges of p; no window spans them."""
    return C.adjust(corrs(spark, d), "bh", 0.05, parts=8).where("significant").select("ds_x", "var_x", "ds_y", "var_y", "n", clean(F.col("r_drop")).alias("r_drop"))


@query("c_filter", f"{SURVIVORS} select {ID}, {rnd('r')} r_drop from s where abs(r) >= 0.4")
def c_filter(spark, d):
    return C.filter_correlations(C.adjust(corrs(spark, d)), 0.4).select("ds_x", "var_x", "ds_y", "var_y", clean(F.col("r_drop")).alias("r_drop"))


@query("c_critical", f"{_P} select {ID}, n::bigint n, {rnd('p')} p from p where p <= 0.05")
def c_critical(spark, d):
    """Raw significance where a bound on |r| by n leaves out most pairs before p is computed."""
    return C.critical_filter(corrs(spark, d).drop("p")).select("ds_x", "var_x", "ds_y", "var_y", "n", clean(F.col("p")).alias("p"))


@query("c_problem41", f"with {cells_sql()}, {pairs_sql(10)} select {ID}, n::bigint n, {rnd('r')} r_drop from pairs where (ds_x = 'ord_pri1' or ds_y = 'ord_pri1') and abs(r) >= 0.2")
def c_problem41(spark, d):
    """One table in: all variables that correlate with one of its own at 0.2 or more."""
    c = cells(spark, d)
    keys = D.keys_of(c)
    joinable = D.index_search(keys, "ord_pri1", 10).select(F.least("ds_j", F.lit("ord_pri1")).alias("ds_x"), F.greatest("ds_j", F.lit("ord_pri1")).alias("ds_y"), "overlap")
    near = c.join(joinable.select(F.explode(F.array("ds_x", "ds_y")).alias("ds")).distinct(), "ds", "left_semi")
    return C.correlate_all(near, joinable).where(F.abs("r_drop") >= 0.2).select("ds_x", "var_x", "ds_y", "var_y", "n", clean(F.col("r_drop")).alias("r_drop"))


@query("c_corpus", f"with {cells_sql()}, {pairs_sql(10)} select {ID}, n::bigint n, {rnd('r')} r_drop from pairs where abs(r) >= 0.2")
def c_corpus(spark, d):
    """The whole collection in, strategies by the cost model: all pairs at 0.2 or more."""
    return our_pipeline(cells(spark, d), 10, "cost").where(F.abs("r_drop") >= 0.2).select("ds_x", "var_x", "ds_y", "var_y", "n", clean(F.col("r_drop")).alias("r_drop"))


@query("c_signals", f"with {cells_sql()}, {KEYS}, {JOINABLE.format(o=10)}, k as (select ds, count(*) k from keys group by ds), p as (select ds, var, avg((v is null)::int) miss, avg((coalesce(v, 1) = 0)::int) zero from cells group by all) select ds_x, x.var var_x, ds_y, y.var var_y, {rnd('greatest(x.miss, y.miss)')} miss_max, {rnd('greatest(x.zero, y.zero)')} zero_max, {rnd('1 - overlap / (a.k + b.k - overlap)')} join_miss from joinable join k a on a.ds = ds_x join k b on b.ds = ds_y join p x on x.ds = ds_x join p y on y.ds = ds_y")
def c_signals(spark, d):
    return corrs(spark, d).select("ds_x", "var_x", "ds_y", "var_y", clean(F.col("miss_max")).alias("miss_max"), clean(F.col("zero_max")).alias("zero_max"), clean(F.col("join_miss")).alias("join_miss"))


_BY_LEVEL = " union all ".join(f"select n_name nation, '{x}' level, {time_sql(x)} unit, count(*) x, avg(v) y from f group by all" for x in ("month", "quarter", "year"))


@query("c_p_exact", f"with f as (select o_orderdate::date d, n_name, o_totalprice v from orders join customer on o_custkey = c_custkey join nation on c_nationkey = n_nationkey), u as ({_BY_LEVEL}), g as (select nation, level, count(y) n, {r_sql('x', 'y')} r from u group by nation, level) select nation, level, n::int n, {rnd('r')} r, {rnd(p_sql('r', 'n'))} p from g")
def c_p_exact(spark, d):
    """Significance of r between number and mean price of a nation's orders, at few and many pairs, odd and even."""
    o = load(spark, d, "orders").join(load(spark, d, "customer"), F.col("o_custkey") == F.col("c_custkey")).select("o_orderdate", "o_totalprice", F.col("c_nationkey").alias("nation"))
    months = o.groupBy("nation", time_unit("o_orderdate", "month").alias("unit")).agg(F.count("*").alias("x"), F.count("o_totalprice").alias("nn"), F.sum("o_totalprice").alias("s"))
    levels = F.array(*[F.struct(F.lit(x).alias("level"), coarser_time(F.col("unit"), "month", x).alias("u")) for x in ("month", "quarter", "year")])
    u = months.select("nation", F.explode(levels).alias("l"), "x", "nn", "s").groupBy("nation", "l").agg(F.sum("x").alias("x"), F.try_divide(F.sum("s"), F.sum("nn")).alias("y"))
    g = u.groupBy("nation", F.col("l.level").alias("level")).agg(F.count("y").cast("int").alias("n"), pearson(F.col("x"), F.col("y")).alias("r"))
    g = g.join(F.broadcast(crosswalk(spark, d)), "nation")
    return g.select(F.col("u_nation").alias("nation"), "level", "n", clean(F.col("r")).alias("r"), clean(p_value(F.col("r"), F.col("n"))).alias("p"))
