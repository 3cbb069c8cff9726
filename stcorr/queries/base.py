"""Registration of queries with their SQL, and the SQL pieces that many of them share."""

from __future__ import annotations

from collections.abc import Callable

QUERIES: dict[str, Callable] = {}
ORACLES: dict[str, str] = {}


def query(name: str, sql: str | None = None) -> Callable:
    def add(f: Callable) -> Callable:
        QUERIES[name] = f
        if sql is not None:
            ORACLES[name] = sql
        return f

    return add


#: One row per base row, logical table and attribute: (ds, d, nk, attr, v).
FACTS = """
facts as (
  select 'ord_pri' || substr(o_orderpriority, 1, 1) ds, o_orderdate::date d, c_nationkey nk, 'o_totalprice' attr, o_totalprice::double v from orders join customer on o_custkey = c_custkey
  union all select 'ord_sta' || o_orderstatus, o_orderdate::date, c_nationkey, 'o_totalprice', o_totalprice from orders join customer on o_custkey = c_custkey
  union all select 'ship_' || l_returnflag || l_linestatus, l_shipdate::date, s_nationkey, a, v from (
    select *, unnest(['l_quantity', 'l_extendedprice', 'l_discount', 'l_tax']) a, unnest([l_quantity, l_extendedprice, l_discount, l_tax]) v from lineitem join supplier on l_suppkey = s_suppkey)
  union all select 'book_' || l_linestatus, o_orderdate::date, c_nationkey, a, v from (
    select *, unnest(['l_quantity', 'l_extendedprice']) a, unnest([l_quantity, l_extendedprice]) v from lineitem join orders on l_orderkey = o_orderkey join customer on o_custkey = c_custkey)
  union all select 'ev_' || event_type, ts::date, c_nationkey, a, v from (
    select *, unnest(['value', 'k']) a, unnest([value, (props->>'$.k')::double]) v from events join customer on user_id = c_custkey)
  union all select 'cust_' || c_mktsegment, null, c_nationkey, 'c_acctbal', c_acctbal from customer
  union all select 'supp', null, s_nationkey, 's_acctbal', s_acctbal from supplier
)"""

_TIME = {"day": "strftime(d, '%Y-%m-%d')", "month": "strftime(d, '%Y-%m')", "quarter": "strftime(d, '%Y') || '-Q' || quarter(d)", "year": "strftime(d, '%Y')"}
_SPACE = {"nation": "n_name", "region": "r_name"}


def time_sql(level: str, col: str = "d") -> str:
    return _TIME[level].replace("(d", f"({col}")


def unit_sql(kind: str, time: str | None, space: str | None) -> str:
    parts = ([_TIME[time]] if "T" in kind else []) + ([_SPACE[space]] if "S" in kind else [])
    return " || '|' || ".join(f"({p})" for p in parts)


def cells_sql(kind: str = "TS", time: str | None = "month", space: str | None = "nation", where: str = "true", aggs: tuple[str, ...] = ("avg",)) -> str:
    """CTEs facts, keyed and cells(unit, ds, var, v): the mean of every attribute, and the number of rows."""
    need = " and d is not null" if "T" in kind else ""
    name = {"avg": "mean", "sum": "sum", "min": "min", "max": "max", "stddev_samp": "std"}
    means = "\n  union all ".join(f"select unit, ds, '{name[a]}_' || attr var, {a}(v) v from keyed group by unit, ds, attr" for a in aggs)
    return f"""{FACTS},
keyed as (select {unit_sql(kind, time, space)} unit, ds, attr, v, d, nk from facts join nation on nk = n_nationkey join region on n_regionkey = r_regionkey where {where}{need}),
cells as (
  {means}
  union all select unit, ds, 'count', max(n)::double from (select unit, ds, attr, count(*) n from keyed group by all) group by unit, ds
)"""


KEYS = "keys as (select distinct unit, ds from cells where unit is not null)"
JOINABLE = "joinable as (select x.ds ds_x, y.ds ds_y, count(*) overlap from keys x join keys y using (unit) where x.ds < y.ds group by all having count(*) >= {o})"


def p_sql(r: str, n: str) -> str:
    """Two-sided p of r at n pairs by finite series (even and odd degrees of freedom)."""
    a, w, v = f"abs({r})", f"(1 - {r} * {r})", f"({n} - 2)"
    even = f"1 - {a} * coalesce(list_sum(list_transform(range(0, ({v} // 2)::bigint), lambda j: exp(lgamma(j + 0.5) - lgamma(j + 1)) / sqrt(pi()) * pow({w}, j))), 0)"
    odd = f"1 - 2 / pi() * (asin({a}) + {a} * sqrt({w}) * coalesce(list_sum(list_transform(range(0, (({v} - 1) // 2)::bigint), lambda j: exp(lgamma(j + 1) - lgamma(j + 1.5)) * sqrt(pi()) / 2 * pow({w}, j))), 0))"
    return f"case when {n} < 3 or {r} is null then null when abs({r}) >= 1 then 0 when {v} % 2 = 0 then {even} else {odd} end"


def r_sql(x: str, y: str) -> str:
    """Pearson aggregate that is null for a constant side."""
    return f"(regr_sxy({y}, {x}) / nullif(sqrt(regr_sxx({y}, {x}) * regr_syy({y}, {x})), 0))"


def pairs_sql(o: int = 10) -> str:
    """CTEs keys, joinable and pairs(ds_x, var_x, ds_y, var_y, n, r): drop policy; follows cells. A spread that is only rounding counts as none."""
    return f"""{KEYS}, {JOINABLE.format(o=o)},
m as (select ds, var, avg(v) mean from cells group by all),
cc as (select unit, ds, var, v - mean c, v from cells join m using (ds, var)),
raw as (select x.ds ds_x, x.var var_x, y.ds ds_y, y.var var_y, count(*) n, regr_sxy(y.c, x.c) sxy, regr_sxx(y.c, x.c) sxx, regr_syy(y.c, x.c) syy, sum(x.c * x.c) qx, sum(y.c * y.c) qy
  from cc x join cc y using (unit) join joinable j on j.ds_x = x.ds and j.ds_y = y.ds where x.c is not null and y.c is not null group by all),
pairs as (select ds_x, var_x, ds_y, var_y, n, case when n >= 2 and sxx > 1e-11 * qx and syy > 1e-11 * qy then greatest(-1, least(1, sxy / sqrt(sxx * syy))) end r from raw)"""


def rnd(expr: str, places: int = 6) -> str:
    return f"round({expr} + {0.0031 * 10.0**-places!r}, {places}) + 0.0"
