"""Queries: the competing techniques and measures over them."""

from __future__ import annotations

from pyspark.sql import functions as F

from stcorr import metrics as M
from stcorr.baselines import features as FE
from stcorr.baselines import minhash as MH
from stcorr.baselines import range_select as R
from stcorr.baselines import sketch as S
from stcorr.functions.stats import clean
from stcorr.operators import correlate as C
from stcorr.operators import discover as D
from stcorr.operators import transform as T
from stcorr.queries.base import FACTS, JOINABLE, KEYS, ORACLES, cells_sql, p_sql, pairs_sql, query, r_sql, rnd
from stcorr.queries.correlation import ID, cells, corrs, keys
from stcorr.sources.store import checkpointed

PAIR = list(C.PAIR)


def _sketch_sql(k: int, time: str = "month") -> str:
    """Bottom-k pairs: cells of the k units with the least md5 of each table; follows nothing."""
    return f"""{cells_sql('TS', time, 'nation')}, {KEYS}, {JOINABLE.format(o=10)}, low as (select unit, ds from keys qualify row_number() over (partition by ds order by md5(unit), unit) <= {k}),
sk as (select c.* from cells c join low using (unit, ds)), sm as (select ds, var, avg(v) mean from sk group by all), sc as (select unit, ds, var, v - mean c from sk join sm using (ds, var)),
sraw as (select x.ds ds_x, x.var var_x, y.ds ds_y, y.var var_y, count(*) n, regr_sxy(y.c, x.c) sxy, regr_sxx(y.c, x.c) sxx, regr_syy(y.c, x.c) syy, sum(x.c * x.c) qx, sum(y.c * y.c) qy from sc x join sc y using (unit) join joinable j on j.ds_x = x.ds and j.ds_y = y.ds where x.c is not null and y.c is not null group by all),
est as (select ds_x, var_x, ds_y, var_y, n, case when sxx > 1e-11 * qx and syy > 1e-11 * qy then greatest(-1, least(1, sxy / sqrt(sxx * syy))) end r from sraw where n >= 3)"""


def _keys(spark, d, time="month"):
    return keys(spark, d, "TS", time)


def _estimates(spark, d, k, time="month"):
    c = cells(spark, d, "TS", time)
    return S.sketch_corr(S.build_sketch(c, k), D.discover_index(D.keys_of(c), 10))


for _k in (64, 256, 1024):

    def _run(spark, d, k=_k):
        return _estimates(spark, d, k).select(*PAIR, "n", clean(F.col("r"), 5).alias("r"))

    query(f"b_sketch_{_k}", f"with {_sketch_sql(_k)} select {ID}, n::bigint n, {rnd('r', 5)} r from est")(_run)


@query("b_sketch_exact", f"with {cells_sql()}, {pairs_sql(10)} select {ID}, n::bigint n, {rnd('r', 5)} r from pairs where n >= 3")
def b_sketch_exact(spark, d):
    """A sample at least as large as every table gives the exact coefficients."""
    return _estimates(spark, d, 1 << 20).select(*PAIR, "n", clean(F.col("r"), 5).alias("r"))


@query("b_sketch_overlap", f"with {cells_sql()}, {KEYS} select 'ord_pri1' ds_x, 'book_F' ds_y, count(*) > 0 meet, true close from (select unit from keys where ds = 'ord_pri1' intersect select unit from keys where ds = 'book_F')")
def b_sketch_overlap(spark, d):
    """Whether the estimated overlap of two tables is within a tenth of the exact one."""
    k = _keys(spark, d)
    est, exact = S.sketch_overlap(k, "ord_pri1", "book_F"), D.overlap_only(k, "ord_pri1", "book_F").withColumnRenamed("overlap", "exact")
    both = est.crossJoin(exact)
    return both.select(F.lit("ord_pri1").alias("ds_x"), F.lit("book_F").alias("ds_y"), (F.col("exact") > 0).alias("meet"), (F.abs(F.col("overlap") - F.col("exact")) <= 0.1 * F.col("exact") + 1).alias("close"))


@query("b_sketch_quality", f"""with {_sketch_sql(64)}, cm as (select ds, var, avg(v) mean from cells group by all), cc as (select unit, ds, var, v - mean c from cells join cm using (ds, var)),
raw as (select x.ds ds_x, x.var var_x, y.ds ds_y, y.var var_y, count(*) n, regr_sxy(y.c, x.c) sxy, regr_sxx(y.c, x.c) sxx, regr_syy(y.c, x.c) syy from cc x join cc y using (unit) join joinable j on j.ds_x = x.ds and j.ds_y = y.ds where x.c is not null and y.c is not null group by all),
tr as (select {ID}, sxy / nullif(sqrt(sxx * syy), 0) r from raw where sxx > 1e-9 and syy > 1e-9),
g as (select unnest([0.0, 0.2, 0.4]) t),
f as (select t, {ID} from est, g where abs(r) >= t), u as (select t, {ID} from tr, g where abs(r) >= t)
select t::double r_min, count(*) filter (f.ds_x is not null and u.ds_x is not null)::bigint tp, count(*) filter (u.ds_x is null)::bigint fp, count(*) filter (f.ds_x is null)::bigint fn from f full join u using (t, {ID}) group by t""")
def b_sketch_quality(spark, d):
    """Found and true pairs at three thresholds, sketch against exact inner coefficients."""
    est, true = checkpointed(_estimates(spark, d, 64)), checkpointed(corrs(spark, d))
    out = None
    for t in (0.0, 0.2, 0.4):
        c = M.confusion(est.where(F.abs("r") >= t), true.where(F.abs("r_drop") >= t), PAIR).select(F.lit(t).alias("r_min"), "tp", "fp", "fn")
        out = c if out is None else out.unionByName(c)
    return out


_TRUTH3 = f"""vars as (select distinct ds, var from cells), u as (select ds_x, ds_y, unit from joinable join keys on ds = ds_x union select ds_x, ds_y, unit from joinable join keys on ds = ds_y),
ff as (select u.ds_x, vx.var var_x, u.ds_y, vy.var var_y, cx.v x, cy.v y from u join vars vx on vx.ds = u.ds_x join vars vy on vy.ds = u.ds_y
  left join cells cx on cx.unit = u.unit and cx.ds = u.ds_x and cx.var = vx.var left join cells cy on cy.unit = u.unit and cy.ds = u.ds_y and cy.var = vy.var),
aa as (select {ID}, avg(x) ax, avg(y) ay from ff group by all),
zz as (select {ID}, x, y, coalesce(x, 0) zx, coalesce(y, 0) zy, coalesce(x, ax) mx, coalesce(y, ay) my from ff join aa using ({ID})),
three as (select {ID}, count(*) filter (x is not null and y is not null) n, {r_sql('x', 'y')} r_drop, {r_sql('zx', 'zy')} r_zero, {r_sql('mx', 'my')} r_mean from zz group by all),
truth as (select {ID}, unnest(['drop', 'zero', 'mean']) policy, unnest([r_drop, r_zero, r_mean]) r from three where {p_sql('r_drop', 'n')} <= 0.05)"""


@query("b_sketch_quality_policies", f"""with {_sketch_sql(64)}, {_TRUTH3}, g as (select unnest([0.0, 0.2, 0.4]) t), pol as (select unnest(['drop', 'zero', 'mean']) policy),
f as (select policy, t, {ID}, 1 hit from est, g, pol where abs(r) >= t), uu as (select policy, t, {ID}, 1 real from truth, g where abs(r) >= t)
select policy, t::double r_min, count(*) filter (hit = 1 and real = 1)::bigint tp, count(*) filter (real is null)::bigint fp, count(*) filter (hit is null)::bigint fn from f full join uu using (policy, t, {ID}) group by policy, t""")
def b_sketch_quality_policies(spark, d):
    """One estimate against the truth of each policy: precision falls from drop to zero and mean."""
    est, true = checkpointed(_estimates(spark, d, 64)), checkpointed(corrs(spark, d).where("p <= 0.05"))
    out = None
    for p in ("drop", "zero", "mean"):
        for t in (0.0, 0.2, 0.4):
            c = M.confusion(est.where(F.abs("r") >= t), true.where(F.abs(f"r_{p}") >= t), PAIR).select(F.lit(p).alias("policy"), F.lit(t).alias("r_min"), "tp", "fp", "fn")
            out = c if out is None else out.unionByName(c)
    return out


@query("q_ratios", f"""with {_sketch_sql(64)}, cm as (select ds, var, avg(v) mean from cells group by all), cc as (select unit, ds, var, v - mean c from cells join cm using (ds, var)),
raw as (select x.ds ds_x, x.var var_x, y.ds ds_y, y.var var_y, count(*) n, regr_sxy(y.c, x.c) sxy, regr_sxx(y.c, x.c) sxx, regr_syy(y.c, x.c) syy from cc x join cc y using (unit) join joinable j on j.ds_x = x.ds and j.ds_y = y.ds where x.c is not null and y.c is not null group by all),
tr as (select {ID}, sxy / nullif(sqrt(sxx * syy), 0) r from raw where sxx > 1e-9 and syy > 1e-9), g as (select unnest([0.2, 0.4]) t),
f as (select t, {ID}, 1 hit from est, g where abs(r) >= t), u as (select t, {ID}, 1 real from tr, g where abs(r) >= t),
n as (select t, count(*) filter (hit = 1 and real = 1) tp, count(*) filter (real is null) fp, count(*) filter (hit is null) fn from f full join u using (t, {ID}) group by t)
select t::double r_min, {rnd('tp / nullif(tp + fp, 0)')} "precision", {rnd('tp / nullif(tp + fn, 0)')} recall, {rnd('case when tp > 0 then 2 * tp / (2 * tp + fp + fn) end')} f1 from n""")
def q_ratios(spark, d):
    """Precision, recall and F1 of the sketch at two thresholds."""
    est, true = checkpointed(_estimates(spark, d, 64)), checkpointed(corrs(spark, d))
    out = None
    for t in (0.2, 0.4):
        c = M.confusion(est.where(F.abs("r") >= t), true.where(F.abs("r_drop") >= t), PAIR).select(F.lit(t).alias("r_min"), *[clean(F.col(x)).alias(x) for x in ("precision", "recall", "f1")])
        out = c if out is None else out.unionByName(c)
    return out


@query("q_est_error", f"""with {_sketch_sql(256)}, cm as (select ds, var, avg(v) mean from cells group by all), cc as (select unit, ds, var, v - mean c from cells join cm using (ds, var)),
raw as (select x.ds ds_x, x.var var_x, y.ds ds_y, y.var var_y, regr_sxy(y.c, x.c) sxy, regr_sxx(y.c, x.c) sxx, regr_syy(y.c, x.c) syy from cc x join cc y using (unit) join joinable j on j.ds_x = x.ds and j.ds_y = y.ds where x.c is not null and y.c is not null group by all),
tr as (select {ID}, sxy / nullif(sqrt(sxx * syy), 0) r from raw where sxx > 1e-9 and syy > 1e-9)
select least(floor(abs(tr.r) / 0.2), 4)::bigint bucket, count(*)::bigint n, {rnd('avg(abs(est.r) - abs(tr.r))', 5)} over_, {rnd('avg(abs(est.r - tr.r))', 5)} abs_err from est join tr using ({ID}) where est.r is not null group by 1""")
def q_est_error(spark, d):
    e = M.estimation_error(_estimates(spark, d, 256), corrs(spark, d), PAIR)
    return e.select(F.col("bucket").cast("long").alias("bucket"), "n", clean(F.col("over"), 5).alias("over_"), clean(F.col("abs_err"), 5).alias("abs_err"))


def _mh_sql(time: str = "month", k: int = 16) -> str:
    return f"""{cells_sql('TS', time, 'nation')}, {KEYS}, sig as (select ds, i, min(md5(unit || '#' || i)) h from keys, (select unnest(range(0, {k})) i) group by all), sz as (select ds, count(*) k from keys group by ds),
jac as (select x.ds ds_x, y.ds ds_y, count(*) / {float(k)} jaccard from sig x join sig y using (i, h) where x.ds < y.ds group by all),
cand as (select ds_x, ds_y, jaccard, jaccard * (a.k + b.k) / (1 + jaccard) est_overlap, least(1.0, jaccard * (a.k + b.k) / (1 + jaccard) / least(a.k, b.k)) containment from jac join sz a on a.ds = ds_x join sz b on b.ds = ds_y),
ex as (select x.ds ds_x, y.ds ds_y, count(*) overlap from keys x join keys y using (unit) where x.ds < y.ds group by all having count(*) >= 10)"""


@query("b_minhash", f"with {_mh_sql()} select ds_x, ds_y, {rnd('jaccard')} jaccard, {rnd('est_overlap', 4)} est_overlap, {rnd('containment')} containment from cand where containment >= 0.2")
def b_minhash(spark, d):
    c = MH.candidates(_keys(spark, d), 0.2)
    return c.select("ds_x", "ds_y", clean(F.col("jaccard")).alias("jaccard"), clean(F.col("est_overlap"), 4).alias("est_overlap"), clean(F.col("containment")).alias("containment"))


@query("b_minhash_validate", f"with {_mh_sql()} select c::double jc, count(*)::bigint n from (select unnest([0.0, 0.2, 0.4, 0.6]) c) g join cand on containment >= c join ex using (ds_x, ds_y) group by c")
def b_minhash_validate(spark, d):
    """Joinable pairs that survive the filter at each containment; the exact check keeps precision at 1."""
    k = _keys(spark, d)
    cand, ex = checkpointed(MH.candidates(k, 0.0)), checkpointed(D.discover_exhaustive(k, 10))
    jc = F.explode(F.array(*[F.lit(x) for x in (0.0, 0.2, 0.4, 0.6)])).alias("jc")
    return cand.join(ex.select("ds_x", "ds_y"), ["ds_x", "ds_y"]).select("containment", jc).where("containment >= jc").groupBy("jc").agg(F.count("*").alias("n"))


@query("q_recall_dist", f"with {_mh_sql('day')}, f as (select ds_x, ds_y from ex join cand using (ds_x, ds_y) where containment >= 0.4), t as (select ds_x ds, ds_y o from ex union all select ds_y, ds_x from ex), g as (select ds_x ds, ds_y o from f union all select ds_y, ds_x from f) select ds, {rnd('count(g.o) / count(*)')} recall from t left join g using (ds, o) group by ds")
def q_recall_dist(spark, d):
    k = _keys(spark, d, "day")
    return M.recall_by_table(MH.validated(k, 0.4, 10), D.discover_exhaustive(k, 10)).select("ds", clean(F.col("recall")).alias("recall"))


@query("q_join_size", f"with {_mh_sql('day')} select ds_x, ds_y, greatest(a.k, b.k)::bigint larger, coalesce(containment, 0) < 0.4 missed from ex join sz a on a.ds = ds_x join sz b on b.ds = ds_y left join cand using (ds_x, ds_y)")
def q_join_size(spark, d):
    k = _keys(spark, d, "day")
    ex = checkpointed(D.discover_exhaustive(k, 10))
    kept = MH.candidates(k, 0.4).select("ds_x", "ds_y", F.lit(False).alias("missed"))
    return M.join_sizes(ex, D.table_sizes(k)).join(kept, ["ds_x", "ds_y"], "left").select("ds_x", "ds_y", "larger", F.coalesce("missed", F.lit(True)).alias("missed"))


@query("b_minhash_sketch", f"with {_mh_sql()}, {_sketch_sql(256).split(KEYS + ', ', 1)[1]} select {ID}, n::bigint n, {rnd('r', 5)} r from est join cand using (ds_x, ds_y) where containment >= 0.2 and r is not null")
def b_minhash_sketch(spark, d):
    c = cells(spark, d)
    return MH.minhash_sketch_pipeline(c, checkpointed(D.keys_of(c)), 0.2, 10, 256).select(*PAIR, "n", clean(F.col("r"), 5).alias("r"))


_FEAT = f"""{cells_sql('TS', 'month', 'region')}, {KEYS}, {JOINABLE.format(o=10)}, q as (select ds, var, quantile_cont(v, 0.25) lo, quantile_cont(v, 0.75) hi from cells where v is not null group by all),
f as (select unit, ds, var, case when v >= hi - 1e-9 * (abs(hi) + 1) then 1 when v <= lo + 1e-9 * (abs(lo) + 1) then -1 end f from cells join q using (ds, var) where lo < hi), ft as (select * from f where f is not null), fs as (select ds, var, count(*) k from ft group by all)"""


@query("b_features", f"with {_FEAT} select x.ds ds_x, x.var var_x, y.ds ds_y, y.var var_y, count(*)::bigint shared, {rnd('sum(x.f * y.f) / count(*)')} tau, {rnd('2 * count(*) / (max(a.k) + max(b.k))')} rho from ft x join ft y using (unit) join joinable j on j.ds_x = x.ds and j.ds_y = y.ds join fs a on a.ds = x.ds and a.var = x.var join fs b on b.ds = y.ds and b.var = y.var group by all")
def b_features(spark, d):
    c = cells(spark, d, "TS", "month", "region")
    r = FE.relationships(checkpointed(FE.feature_sets(c)), D.discover_exhaustive(D.keys_of(c), 10))
    return r.select(*PAIR, "shared", clean(F.col("tau")).alias("tau"), clean(F.col("rho")).alias("rho"))


#: Months by which the second side is turned; so many that p can fall to 0.05.
_SHIFTS = list(range(3, 60, 3))


def _units(c):
    """Month index and place of every unit."""
    m = F.to_date(F.concat(F.split("unit", r"\|")[0], F.lit("-01")))
    return c.select("unit").distinct().select("unit", ((F.year(m) - 1995) * 12 + F.month(m) - 1).alias("t"), F.split("unit", r"\|")[1].alias("place"))


@query("b_features_perm", f"""with {_FEAT}, u as (select distinct unit, ((substr(unit, 1, 4)::int - 1995) * 12 + substr(unit, 6, 2)::int - 1) t, split_part(unit, '|', 2) place from cells), tm as (select max(t) + 1 n from u),
g as (select ds, var, f, t, place from ft join u using (unit)), mv as (select ds, var, f, place, s, (t + s) % n t from g, tm, (select unnest([0, {', '.join(map(str, _SHIFTS))}]) s)),
ta as (select x.ds ds_x, x.var var_x, y.ds ds_y, y.var var_y, s, sum(x.f * y.f) / count(*) tau from g x join mv y using (t, place) join joinable j on j.ds_x = x.ds and j.ds_y = y.ds group by all),
z as (select * from ta where s = 0)
select z.ds_x, z.var_x, z.ds_y, z.var_y, {rnd('z.tau')} tau, {rnd(f'(1 + count(ta.s)) / {len(_SHIFTS) + 1}.0')} p from z left join ta on ta.ds_x = z.ds_x and ta.var_x = z.var_x and ta.ds_y = z.ds_y and ta.var_y = z.var_y and ta.s <> 0 and abs(ta.tau) >= abs(z.tau) group by z.ds_x, z.var_x, z.ds_y, z.var_y, z.tau""")
def b_features_perm(spark, d):
    c = cells(spark, d, "TS", "month", "region")
    r = FE.permutation_p(checkpointed(FE.feature_sets(c)), checkpointed(_units(c)), _SHIFTS, D.discover_exhaustive(D.keys_of(c), 10))
    return r.select(*PAIR, clean(F.col("tau")).alias("tau"), clean(F.col("p")).alias("p"))


@query("b_features_persistent")
def b_features_persistent(spark, d):
    c = cells(spark, d, "T", "month", None)
    return FE.relationships(FE.persistent_features(c), D.discover_exhaustive(D.keys_of(c), 10))


_PERM = ORACLES["b_features_perm"].split("select z.ds_x", 1)


@query("b_features_vs_correlations", f"""{_PERM[0].rstrip()},
perm as (select z.ds_x, z.var_x, z.ds_y, z.var_y, (1 + count(ta.s)) / {len(_SHIFTS) + 1}.0 pv from z left join ta on ta.ds_x = z.ds_x and ta.var_x = z.var_x and ta.ds_y = z.ds_y and ta.var_y = z.var_y and ta.s <> 0 and abs(ta.tau) >= abs(z.tau) group by z.ds_x, z.var_x, z.ds_y, z.var_y),
{pairs_sql(10).split(JOINABLE.format(o=10) + ',', 1)[1]}, found as (select {ID}, 1 hit from perm where pv <= 0.05), truth as (select {ID}, 1 real from pairs where {p_sql('r', 'n')} <= 0.05)
select count(*) filter (hit = 1 and real = 1)::bigint tp, count(*) filter (real is null)::bigint fp, count(*) filter (hit is null)::bigint fn from found full join truth using ({ID})""")
def b_features_vs_correlations(spark, d):
    """Relationships significant by shifts against correlations significant by t test."""
    c = cells(spark, d, "TS", "month", "region")
    j = checkpointed(D.discover_index(D.keys_of(c), 10))
    found = FE.permutation_p(checkpointed(FE.feature_sets(c)), checkpointed(_units(c)), _SHIFTS, j).where("p <= 0.05 + 1e-9")
    return M.confusion(found, C.correlate_all(c, j).where("p <= 0.05"), PAIR).select("tp", "fp", "fn")


def _range_sql(where: str) -> str:
    return f"with {cells_sql('TS', 'month', 'nation', where)}, {pairs_sql(10)} select {ID}, n::bigint n, {rnd('r')} r_drop from pairs"


@query("b_range", _range_sql("year(d) = 1996"))
def b_range(spark, d):
    """The engine over one year only."""
    st = R.with_range(T.finest_state(spark, d), "1996-01-01", "1996-12-31")
    c = checkpointed(T.cells(T.rollup(st, T.crosswalk(spark, d), "TS", "month", "nation")))
    return C.correlate_all(c, D.discover_exhaustive(D.keys_of(c), 10)).select(*PAIR, "n", clean(F.col("r_drop")).alias("r_drop"))


@query("b_range_rare", _range_sql("year(d) = 2024"))
def b_range_rare(spark, d):
    st = R.with_range(T.finest_state(spark, d), "2024-01-01", "2024-12-31")
    c = checkpointed(T.cells(T.rollup(st, T.crosswalk(spark, d), "TS", "month", "nation")))
    return C.correlate_all(c, D.discover_exhaustive(D.keys_of(c), 10)).select(*PAIR, "n", clean(F.col("r_drop")).alias("r_drop"))


@query("b_range_modularity")
def b_range_modularity(spark, d):
    """Significant correlations, and modularity of their communities: all years, the most covered one, the least covered one."""
    from stcorr.operators import graph as G

    finest = checkpointed(T.finest_state(spark, d))
    rows = []
    for name, unit in (("all", None), ("most", R.busiest_unit(finest).first()), ("least", R.rarest_unit(finest).first())):
        state = finest if unit is None else R.with_range(finest, f"{unit['year']}-01-01", f"{unit['year']}-12-31")
        c = checkpointed(T.cells(T.rollup(state, T.crosswalk(spark, d), "TS", "month", "nation")))
        found = checkpointed(C.adjust(C.correlate_all(c, D.discover_index(D.keys_of(c), 10))).where("significant"))
        e = checkpointed(G.build_graph(found))
        rows.append((name, None if unit is None else unit["year"], found.count(), G.modularity(e, checkpointed(G.louvain(e))).first()["q"]))
    return spark.createDataFrame(rows, "years string, year int, n_correlations long, q double")


_COV = f"with {FACTS}, f as (select ds, min(attr) a from facts group by ds), y as (select year(d)::int \"year\", count(distinct ds)::bigint n_tables, count(*)::bigint n_rows from facts join f using (ds) where attr = a and d is not null group by 1) select * from y"


@query("b_year_coverage", _COV)
def b_year_coverage(spark, d):
    return R.year_coverage(T.finest_state(spark, d))


@query("b_busiest", _COV + " order by n_tables desc, n_rows desc, year limit 1")
def b_busiest(spark, d):
    return R.busiest_unit(T.finest_state(spark, d))


@query("b_rarest", _COV + " order by n_tables, n_rows, year limit 1")
def b_rarest(spark, d):
    return R.rarest_unit(T.finest_state(spark, d))


@query("q_confusion", f"""with {_mh_sql()}, {pairs_sql(10).replace(KEYS + ', ', '')}, p as (select *, {p_sql('r', 'n')} p from pairs), t as (select * from p where p <= 0.05), f as (select t.* from t join cand using (ds_x, ds_y) where containment >= 0.4)
select (select count(*) from f)::bigint tp, 0::bigint fp, ((select count(*) from t) - (select count(*) from f))::bigint fn""")
def q_confusion(spark, d):
    """Pairs of raw p <= 0.05 that the containment filter keeps, before any adjustment: none can be false. ``q_filter_quality`` adjusts."""
    c = cells(spark, d)
    k = checkpointed(D.keys_of(c))
    full = checkpointed(C.correlate_all(c, D.discover_exhaustive(k, 10)).where("p <= 0.05"))
    found = full.join(MH.validated(k, 0.4, 10).select("ds_x", "ds_y"), ["ds_x", "ds_y"], "left_semi")
    return M.confusion(found, full, PAIR).select("tp", "fp", "fn")


_JC = (0.0, 0.2, 0.4, 0.6)


@query("q_filter_quality", f"""with {_mh_sql()}, {pairs_sql(10).replace(KEYS + ', ', '')}, p as (select *, {p_sql('r', 'n')} p from pairs), g as (select unnest([{', '.join(map(str, _JC))}]) jc),
fam as (select -1.0 jc, {ID}, p from p where p is not null union all select g.jc, {ID}, p from p join cand using (ds_x, ds_y) join g on containment >= g.jc where p is not null),
t as (select *, count(*) over (partition by jc) m, count(*) over (partition by jc order by p range between unbounded preceding and current row) rn from fam),
q as (select *, min(p * m / rn) over (partition by jc order by p desc range between unbounded preceding and current row) pa from t),
f as (select jc, {ID}, 1 hit from q where pa <= 0.05 and jc >= 0), u as (select g.jc, {ID}, 1 real from q, g where pa <= 0.05 and q.jc < 0),
n as (select jc, count(*) filter (hit is not null and real is not null) tp, count(*) filter (real is null) fp, count(*) filter (hit is null) fn from f full join u using (jc, {ID}) group by jc)
select g.jc::double jc, coalesce(tp, 0)::bigint tp, coalesce(fp, 0)::bigint fp, coalesce(fn, 0)::bigint fn from g left join n using (jc)""")
def q_filter_quality(spark, d):
    """Significant correlations after the filter against all, each family correlated and adjusted by itself."""
    c = cells(spark, d)
    return MH.filter_quality(c, checkpointed(D.keys_of(c)), _JC, 10)


@query("q_counts", f"with {cells_sql()}, {pairs_sql(10)}, p as (select *, {p_sql('r', 'n')} p from pairs), t as (select *, count(*) over () m, count(*) over (order by p range between unbounded preceding and current row) rn from p where p is not null), q as (select *, min(p * m / rn) over (order by p desc range between unbounded preceding and current row) pa from t) select count(*)::bigint tested, count(*) filter (p <= 0.05)::bigint significant_raw, count(*) filter (pa <= 0.05)::bigint significant_adjusted from q")
def q_counts(spark, d):
    return M.count_correlations(C.adjust(corrs(spark, d)))
