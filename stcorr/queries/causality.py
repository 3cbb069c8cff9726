"""Queries: variable selection and causal tasks over the planted chain."""

from __future__ import annotations

from pyspark.sql import functions as F

from stcorr.causal import tasks as CT
from stcorr.causal.lingam import direct_lingam, pc_skeleton
from stcorr.corpus import planted
from stcorr.functions.stats import clean
from stcorr.operators import correlate as C
from stcorr.operators import discover as D
from stcorr.operators.graph import build_graph, louvain
from stcorr.queries.alignment import _PLANT
from stcorr.queries.base import cells_sql, p_sql, query, rnd
from stcorr.sources.store import checkpointed

_PL = f"with {_PLANT}, cells as (select unit, 'pl_' || var ds, var, v from pl where ('0x' || substr(md5(unit || '#drop#' || var), 1, 4))::int >= 6554)"


def _cells(spark, d):
    return checkpointed(planted(spark, d))


def _corrs(c):
    return checkpointed(C.correlate_all(c, D.discover_exhaustive(D.keys_of(c), 10)))


@query("v_no_join", f"{_PL} select distinct ds, var from cells where ds = 'pl_x3'")
def v_no_join(spark, d):
    return CT.select_no_join(_cells(spark, d), "pl_x3")


_OV = "ov as (select y.ds, count(*) n from cells x join cells y using (unit) where x.ds = 'pl_x3' and y.ds <> x.ds group by y.ds)"


@query("v_join_all", f"{_PL}, {_OV} select distinct ds, var from cells where ds = 'pl_x3' or ds in (select ds from ov where n >= 10)")
def v_join_all(spark, d):
    return CT.select_join_all(_cells(spark, d), "pl_x3", 10)


@query("v_join_containment", f"{_PL}, {_OV} select distinct ds, var from cells where ds = 'pl_x3' or ds in (select ds from ov where n >= 10 and n > 0.2 * (select count(*) from cells where ds = 'pl_x3'))")
def v_join_containment(spark, d):
    return CT.select_join_containment(_cells(spark, d), "pl_x3", 10)


@query("v_join_corr", f"{_PL}, c as (select y.ds, y.var, count(*) n, corr(x.v, y.v) r from cells x join cells y using (unit) where x.ds = 'pl_x3' and y.ds <> x.ds group by all) select ds, var from c where {p_sql('r', 'n')} <= 0.05 union select 'pl_x3', 'x3'")
def v_join_corr(spark, d):
    c = _cells(spark, d)
    return CT.select_join_corr(_corrs(c), c, "pl_x3", "x3")


@query("v_join_cluster")
def v_join_cluster(spark, d):
    c = _cells(spark, d)
    corrs = _corrs(c)
    labels = louvain(build_graph(C.adjust(corrs).where("significant")), "local")
    return CT.select_join_cluster(corrs, labels, c, "pl_x3", "x3")


@query("v_augment", f"{_PL}, uu as (select unit from cells where ds = 'pl_x3'), ww as (select uu.unit, a.v x1, b.v x2, c.v x3 from uu left join cells a on a.unit = uu.unit and a.ds = 'pl_x1' left join cells b on b.unit = uu.unit and b.ds = 'pl_x2' left join cells c on c.unit = uu.unit and c.ds = 'pl_x3') select unit, {rnd('coalesce(x1, (select avg(x1) from ww))')} x1, {rnd('coalesce(x2, (select avg(x2) from ww))')} x2, {rnd('coalesce(x3, (select avg(x3) from ww))')} x3 from ww")
def v_augment(spark, d):
    a = CT.augment(_cells(spark, d), "pl_x3", [("pl_x1", "x1"), ("pl_x2", "x2"), ("pl_x3", "x3")])
    return a.select("unit", *[clean(F.col(f"`pl_{v}.{v}`")).alias(v) for v in ("x1", "x2", "x3")])


def _distracted(spark, d):
    """The planted tables among tables of orders at the same units, which have nothing to do with them."""
    from stcorr.operators.transform import corpus_cells

    other = corpus_cells(spark, d, "TS", "month", "nation", ("mean", "count")).where(F.col("ds").startswith("ord_"))
    return checkpointed(planted(spark, d).unionByName(other))


@query("v_tasks")
def v_tasks(spark, d):
    """F1 of each selector on each task, the planted tables alone."""
    return CT.evaluate_tasks(_cells(spark, d)).select("task", "selector", "n_vars", "found", "f1")


@query("v_tasks_corpus")
def v_tasks_corpus(spark, d):
    """The same over a corpus with distractors: joining everything brings their variables in."""
    return CT.evaluate_tasks(_distracted(spark, d)).select("task", "selector", "n_vars", "found", "f1")


@query("v_tasks_seconds")
def v_tasks_seconds(spark, d):
    """Seconds of causal discovery by selector, over the corpus with distractors."""
    return CT.evaluate_tasks(_distracted(spark, d)).groupBy("selector").agg(F.avg("n_vars").alias("n_vars"), F.sum("seconds").alias("seconds"), F.avg("f1").alias("f1"))


_DIST = f"with {cells_sql().replace('cells as (', 'corpus as (')}, {_PLANT}, cells as (select unit, 'pl_' || var ds, var, v from pl where ('0x' || substr(md5(unit || '#drop#' || var), 1, 4))::int >= 6554 union all select unit, ds, var, v from corpus where ds like 'ord~_%' escape '~')"


@query("v_selected", f"""{_DIST}, vs as (select distinct ds, var from cells), sz as (select ds, count(distinct unit) k from cells group by ds), tk as (select 'pl_x' || unnest(range(0, 4)) p),
ov as (select p, y.ds, count(distinct y.unit) n from tk join cells x on x.ds = p join cells y on y.unit = x.unit and y.ds <> x.ds group by p, y.ds)
select p "primary", (select count(*) from vs where vs.ds = p or vs.ds in (select ov.ds from ov where ov.p = tk.p and n >= 10))::bigint n_all,
  (select count(*) from vs where vs.ds = p or vs.ds in (select ov.ds from ov where ov.p = tk.p and n >= 10 and n > 0.2 * (select k from sz where sz.ds = tk.p)))::bigint n_containment from tk""")
def v_selected(spark, d):
    """How many variables two selectors bring to each planted table out of a corpus with distractors."""
    c = _distracted(spark, d)
    pairs = checkpointed(D.discover_index(D.keys_of(c), 10))
    out = None
    for i in range(4):
        primary = f"pl_x{i}"
        n_all, n_in = (w.agg(F.count("*").alias(n)) for w, n in ((CT.select_join_all(c, primary, 10, pairs), "n_all"), (CT.select_join_containment(c, primary, 10, pairs=pairs), "n_containment")))
        row = n_all.crossJoin(n_in).select(F.lit(primary).alias("primary"), "n_all", "n_containment")
        out = row if out is None else out.unionByName(row)
    return out


@query("v_tasks_sketch")
def v_tasks_sketch(spark, d):
    """The same with sketched correlations."""
    from stcorr.baselines.sketch import build_sketch

    c = _cells(spark, d)
    est = C.correlate_all(build_sketch(c, 256), D.discover_index(D.keys_of(c), 10))
    return CT.evaluate_tasks(c, corrs=C.adjust(est)).select("task", "selector", "n_vars", "found", "f1")


@query("v_tasks_range")
def v_tasks_range(spark, d):
    """The same after a selection of one year."""
    return CT.evaluate_tasks(checkpointed(planted(spark, d).where(F.substring("unit", 1, 4) == "1996"))).select("task", "selector", "n_vars", "found", "f1")


def _matrix(spark, d):
    wide = planted(spark, d, drop=False).groupBy("unit").pivot("var", ["x0", "x1", "x2", "x3", "y"]).agg(F.first("v"))
    return wide.withColumn("one", F.lit(0))


@query("v_lingam")
def v_lingam(spark, d):
    """Every variable's place in the discovered order, and its strongest direct cause with the coefficient."""
    import pandas as pd

    def work(frame: pd.DataFrame) -> pd.DataFrame:
        names = ["x0", "x1", "x2", "x3", "y"]
        order, b = direct_lingam(frame[names].to_numpy(float))
        rows = []
        for place, i in enumerate(order):
            k = int(abs(b[i]).argmax())
            rows.append((names[i], place, names[k] if b[i, k] else None, round(float(b[i, k]), 2)))
        return pd.DataFrame(rows, columns=["var", "place", "cause", "effect"])

    return _matrix(spark, d).groupBy("one").applyInPandas(work, "var string, place int, cause string, effect double")


@query("v_pc_skeleton")
def v_pc_skeleton(spark, d):
    """The undirected skeleton of the chain from its correlation matrix."""
    import numpy as np
    import pandas as pd

    def work(frame: pd.DataFrame) -> pd.DataFrame:
        names = ["x0", "x1", "x2", "x3", "y"]
        x = frame[names].to_numpy(float)
        return pd.DataFrame([(names[i], names[j]) for i, j in sorted(pc_skeleton(np.corrcoef(x.T), len(x), alpha=0.001))], columns=["a", "b"])

    return _matrix(spark, d).groupBy("one").applyInPandas(work, "a string, b string")
