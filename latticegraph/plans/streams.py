"""Streaming queries, each equal to its batch form on the given events."""

from __future__ import annotations

from pyspark.sql import functions as F

from latticegraph.plans.catalog import query
from latticegraph.session import fresh_path
from latticegraph.streaming import edges as S
from latticegraph.tables import load


def _events(spark, d):
    return S.replay(spark, f"{d}/events.parquet", load(spark, d, "events").schema)


_DAY = "strftime(date_trunc('day', ts), '%Y-%m-%d')"


def _start(c="start"):
    return F.date_format(c, "yyyy-MM-dd")



@query("stream_tumbling", f"select {_DAY} as start, event_type, count(*) as n, round(sum(value), 4) as total from events group by 1, 2")
def stream_tumbling(spark, d):
    return S.drained(S.tumbling(_events(spark, d)), "complete").select(_start().alias("start"), "event_type", "n", F.round("total", 4).alias("total"))


@query("stream_sliding", "select strftime(date_trunc('day', ts) - to_days(cast(o as integer)), '%Y-%m-%d') as start, event_type, count(*) as n from events, (select unnest([0, 1]) as o) group by 1, 2")
def stream_sliding(spark, d):
    return S.drained(S.sliding(_events(spark, d)), "complete").select(_start().alias("start"), "event_type", "n")


@query("stream_session", "with g as (select user_id, ts, case when ts - lag(ts) over (partition by user_id order by ts) < interval 6 hours then 0 else 1 end as f from events), s as (select user_id, ts, sum(f) over (partition by user_id order by ts rows unbounded preceding) as k from g), w as (select user_id, k, min(ts) as a, count(*) as n from s group by 1, 2) select user_id, strftime(a, '%Y-%m-%d %H:%M:%S') as start, n from w")
def stream_session(spark, d):
    return S.drained(S.sessions(_events(spark, d)), "complete").select("user_id", F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), "n")


@query("stream_dedup", "select distinct user_id, cast(json_extract(props, '$.k') as bigint) as k from events")
def stream_dedup(spark, d):
    return S.drained(S.distinct_edges(_events(spark, d)))


@query("stream_degree_state", "select user_id, count(*) as outdeg from events group by 1")
def stream_degree_state(spark, d):
    return S.drained(S.out_degrees(_events(spark, d)), "complete")


@query("stream_static_join", "select event_id, c_mktsegment from events join customer on user_id = c_custkey")
def stream_static_join(spark, d):
    table = load(spark, d, "customer").select(F.col("c_custkey").alias("user_id"), "c_mktsegment")
    return S.drained(S.with_static(_events(spark, d), table, "user_id").select("event_id", "c_mktsegment"))


@query("stream_stream_join", "select a.user_id, a.event_id as first_id, b.event_id as second_id from events a join events b on a.user_id = b.user_id and a.event_type = 'click' and b.event_type = 'purchase' and b.ts >= a.ts and b.ts <= a.ts + interval 12 hours")
def stream_stream_join(spark, d):
    return S.drained(S.click_to_purchase(_events(spark, d), "click", "purchase"))


@query("stream_to_blocks", "select cast(k % 3 as integer) as strip_id, count(*) as n_edges from (select cast(json_extract(props, '$.k') as bigint) as k from events) group by 1")
def stream_to_blocks(spark, d):
    def cut(batch):
        k = F.get_json_object("props", "$.k").cast("long")
        return batch.select(F.col("user_id").alias("src"), k.alias("dst"), F.pmod(k, F.lit(3)).cast("int").alias("strip_id"))

    rows = S.append_to_blocks(_events(spark, d), cut, fresh_path(spark, "stream-blocks"))
    return rows.groupBy(F.col("strip_id").cast("int").alias("strip_id")).agg(F.count("*").alias("n_edges"))
