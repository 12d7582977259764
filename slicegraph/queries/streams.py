"""Streams and their batch twins."""

from __future__ import annotations

from pyspark.sql import functions as F

from slicegraph.plans.shared import shared_path
from slicegraph.queries.registry import Registry
from slicegraph.sources.tables import table
from slicegraph.streaming import streams as S

R = Registry()


def _events(s, d):
    return S.event_stream(s, f"{d}/events.parquet")


def _batch(s, d):
    return table(s, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))


def _text(df):
    return df.withColumn("start", F.date_format("start", "yyyy-MM-dd HH:mm:ss"))


R.add("win_tumbling", lambda s, d: _text(S.tumbling(_batch(s, d))), "select strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M:%S') as start, event_type, count(*) as n from events group by 1, 2")
R.add("win_sliding", lambda s, d: _text(S.sliding(_batch(s, d))), "select strftime(start, '%Y-%m-%d %H:%M:%S') as start, count(*) as n from (select unnest([date_trunc('day', ts)::timestamp, date_trunc('day', ts)::timestamp - interval 1 day]) as start from events) group by 1")
R.add("win_session", lambda s, d: _text(S.sessions(_batch(s, d))), "with m as (select user_id, ts, case when ts < lag(ts) over (partition by user_id order by ts) + interval 6 hour then 0 else 1 end as fresh from events), g as (select user_id, ts, sum(fresh) over (partition by user_id order by ts rows unbounded preceding) as k from m) select user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') as start, count(*) as n from g group by user_id, k")
R.add("st_tumbling", lambda s, d: S.drain(S.tumbling(_events(s, d)), "complete"))
R.add("st_sliding", lambda s, d: S.drain(S.sliding(_events(s, d)), "complete"))
R.add("st_session", lambda s, d: S.drain(S.sessions(_events(s, d)), "complete"))
R.add("st_tumbling_append", lambda s, d: S.drain(S.tumbling(_events(s, d)), "append"))
R.add("st_edge_append", lambda s, d: S.edge_append(_events(s, d).select(F.col("user_id").alias("src"), F.pmod(F.crc32(F.col("event_type").cast("binary")), F.lit(1000)).alias("dst")), shared_path(s, "edge-store")))
R.add("st_late", lambda s, d: S.late_rows(s, _batch(s, d)))
R.add("st_dedup", lambda s, d: S.drain(S.deduplicated(_events(s, d))))
R.add("st_degree", lambda s, d: S.drain(S.degrees(_events(s, d).select(F.col("user_id").alias("dst"))), "complete"))
R.add("st_reservoir", lambda s, d: S.drain(S.reservoir(_events(s, d).select(F.col("user_id").alias("dst"), F.col("event_id").alias("src"))), "update"))
R.add("st_static_join", lambda s, d: S.drain(S.static_join(_events(s, d), table(s, d, "customer").select(F.col("c_custkey").alias("user_id"), F.col("c_mktsegment").alias("segment")))))
R.add("st_interval_join", lambda s, d: S.drain(S.interval_join(_events(s, d), "view", "purchase")))


def _queue(s, d):
    """Seed files read one per trigger."""
    path = shared_path(s, "seed-files")
    table(s, d, "part", ["p_partkey"]).repartition(4).write.parquet(path)
    return S.drain(s.readStream.schema("p_partkey long").option("maxFilesPerTrigger", 1).parquet(path))


R.add("st_queue", _queue)


def _restart(s, d):
    e = table(s, d, "events", ["event_id", "user_id"])
    return S.restarted(s, [e.where("event_id % 2 = 0"), e.where("event_id % 2 = 1")], shared_path(s, "restart-in"))


R.add("st_modes_restart", _restart)
