"""Queries: streams replayed to their end against the same tables in batch."""

from __future__ import annotations

from pyspark.sql import functions as F

from stcorr.corpus import load
from stcorr.functions.stats import clean
from stcorr.queries.base import query, r_sql, rnd
from stcorr.streaming import incremental as I


def _stream(spark, d, late=None, extra=None):
    e = load(spark, d, "events")
    e = e.unionByName(e.where(extra)) if extra is not None else e
    return I.event_stream(spark, I.replay_folder(e, late_day=late), e.schema, "60 days")


@query("s_tumbling", f"select date_trunc('day', ts)::timestamp w, event_type, count(*)::bigint n, {rnd('sum(value)', 3)} s from events group by all")
def s_tumbling(spark, d):
    o = I.windowed_counts(_stream(spark, d))
    return o.select(F.col("start").cast("timestamp_ntz").alias("w"), "event_type", "n", clean(F.col("s"), 3).alias("s"))


@query("s_sliding", "select (date_trunc('day', ts) - to_days(o))::timestamp w, event_type, count(*)::bigint n from events, (select unnest([0, 1]) o) group by all")
def s_sliding(spark, d):
    o = I.windowed_counts(_stream(spark, d), "2 days", "1 day")
    return o.select(F.col("start").cast("timestamp_ntz").alias("w"), "event_type", "n")


@query("s_sessions", "with g as (select user_id, ts, case when ts - lag(ts) over w < interval 12 hours then 0 else 1 end b from events window w as (partition by user_id order by ts)), s as (select *, sum(b) over (partition by user_id order by ts rows unbounded preceding) k from g) select user_id, min(ts)::timestamp w, count(*)::bigint n from s group by user_id, k")
def s_sessions(spark, d):
    return I.sessions(_stream(spark, d)).select("user_id", F.col("start").cast("timestamp_ntz").alias("w"), "n")


@query("s_late_merge", f"select event_type, strftime(ts, '%Y-%m-%d') as day, c_nationkey nation, count(*)::bigint cnt, {rnd('sum(value)', 3)} s from events join customer on user_id = c_custkey group by all")
def s_late_merge(spark, d):
    """A day that arrives last merges into its state."""
    nations = load(spark, d, "customer").select(F.col("c_custkey").alias("user_id"), F.col("c_nationkey").alias("nation"))
    st = I.state_by_batch(_stream(spark, d, late="2024-01-03"), nations)
    return st.select("event_type", F.date_format("day", "yyyy-MM-dd").alias("day"), "nation", "cnt", clean(F.col("s"), 3).alias("s"))


@query("s_incremental_profile", f"with c as (select event_type, ts::date || '|' || c_nationkey u, avg(value) v from events join customer on user_id = c_custkey group by all) select event_type, count(*)::bigint n_keys, {rnd('avg(v)')} mean from c group by 1")
def s_incremental_profile(spark, d):
    nations = load(spark, d, "customer").select(F.col("c_custkey").alias("user_id"), F.col("c_nationkey").alias("nation"))
    st = I.state_by_batch(_stream(spark, d), nations)
    return st.groupBy("event_type").agg(F.count("*").alias("n_keys"), clean(F.avg(F.col("s") / F.col("cnt"))).alias("mean"))


@query("s_incremental_postings", "select ts::date || '|' || c_nationkey unit, list_sort(list(distinct 'ev_' || event_type)) tables from events join customer on user_id = c_custkey group by 1")
def s_incremental_postings(spark, d):
    """Posting lists that grow with every micro-batch."""
    nations = load(spark, d, "customer").select(F.col("c_custkey").alias("user_id"), F.col("c_nationkey").alias("nation"))
    return I.postings_by_batch(_stream(spark, d), nations)


@query("s_dedup", "select event_id, event_type from events")
def s_dedup(spark, d):
    """One in a hundred events arrives twice."""
    return I.deduplicated(_stream(spark, d, extra=F.col("event_id") % 100 == 0)).select("event_id", "event_type")


@query("s_running_correlation", f"select event_type, count(*)::bigint n, {rnd(r_sql('value', 'k'), 5)} r from (select event_type, value, (props->>'$.k')::double k from events) group by 1")
def s_running_correlation(spark, d):
    s = _stream(spark, d).withColumn("k", F.get_json_object("props", "$.k").cast("double"))
    return I.running_correlation(s, "value", "k", "event_type").select("event_type", "n", clean(F.col("r"), 5).alias("r"))
