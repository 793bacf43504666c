"""Streaming queries; each has the batch form of the same question as its SQL."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..operators.hosts import fetch_log
from ..session import shared_folder
from ..sources.graphs import page_keys
from ..streaming import streams as s
from .crawling import CACHE_SQL, HOSTS_SQL, TTL
from .registry import query

c = F.col


def events(t):
    return t("events").select("event_id", c("ts").cast("timestamp").alias("ts"), "user_id", "event_type", "value")


def halves(t):
    e = events(t)
    middle = e.agg(F.percentile_approx("event_id", 0.5, 100_000)).first()[0]
    return [e.where(c("event_id") <= middle), e.where(c("event_id") > middle)]


def stream(t, name, parts=None):
    at, schema = s.staged(parts or halves(t), name)
    return s.source(t.spark, at, (parts or [events(t)])[0].schema)


@query("stream_tumbling", "SELECT epoch_us(CAST(date_trunc('day', ts) AS TIMESTAMP)) AS day_us, event_type, count(*) AS n FROM events GROUP BY ALL")
def _(t):
    w = stream(t, "tumbling").groupBy(F.window("ts", "1 day").alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"))
    return s.finished(w.select(F.unix_micros("w.start").alias("day_us"), "event_type", "n"), "tumbling", "complete")


@query("stream_sliding", "SELECT d - k * 86400000000 AS start_us, count(*) AS n FROM (SELECT epoch_us(CAST(date_trunc('day', ts) AS TIMESTAMP)) AS d FROM events), (VALUES (0), (1)) v(k) GROUP BY 1")
def _(t):
    w = stream(t, "sliding").groupBy(F.window("ts", "2 days", "1 day").alias("w")).agg(F.count(F.lit(1)).alias("n"))
    return s.finished(w.select(F.unix_micros("w.start").alias("start_us"), "n"), "sliding", "complete")


@query("stream_session", "WITH g AS (SELECT *, CASE WHEN epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts, event_id) < 21600000000 THEN 0 ELSE 1 END AS fresh FROM events), k AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS visit FROM g) SELECT user_id, epoch_us(min(ts)) AS start_us, count(*) AS n FROM k GROUP BY user_id, visit")
def _(t):
    w = stream(t, "session").groupBy("user_id", F.session_window("ts", "6 hours").alias("w")).agg(F.count(F.lit(1)).alias("n"))
    return s.finished(w.select("user_id", F.unix_micros("w.start").alias("start_us"), "n"), "session", "complete")


@query("stream_watermark_late", "WITH m AS (SELECT max(epoch_us(ts)) - 2 * 86400000000 AS mark FROM events WHERE event_id % 10 > 1), r AS (SELECT epoch_us(CAST(date_trunc('day', ts) AS TIMESTAMP)) AS day_us, event_id FROM events) SELECT day_us, count(*) AS n FROM r, m WHERE event_id % 10 <> 0 OR day_us + 86400000000 > floor(mark / 1000) * 1000 GROUP BY day_us")
def _(t):
    """A tenth of the rows comes last, when the watermark (two days) has passed most of their windows; those are dropped.

    What is late is told by the watermark before the last batch, so a batch in between lets the first one's count.
    """
    e = events(t)
    late = stream(t, "late", [e.where("event_id % 10 > 1"), e.where("event_id % 10 = 1"), e.where("event_id % 10 = 0")])
    w = late.withWatermark("ts", "2 days").groupBy(F.window("ts", "1 day").alias("w")).agg(F.count(F.lit(1)).alias("n"))
    return s.finished(w.select(F.unix_micros("w.start").alias("day_us"), "n"), "late", "update", (["day_us"], "n"))


@query("stream_dedup", "SELECT event_id, user_id FROM events")
def _(t):
    """Every row arrives twice."""
    e = events(t)
    d = stream(t, "dedup", [e, e]).withWatermark("ts", "60 days").dropDuplicatesWithinWatermark(["event_id"])
    return s.finished(d.select("event_id", "user_id"), "dedup", "append")


@query("stream_static_join", "SELECT c_mktsegment, count(*) AS n FROM events JOIN customer ON user_id = c_custkey GROUP BY 1")
def _(t):
    j = s.classify_on_arrival(stream(t, "static"), lambda x: x.withColumnRenamed("user_id", "c_custkey"), t("customer").select("c_custkey", "c_mktsegment"), "c_custkey")
    return s.finished(j.groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("n")), "static", "complete")


@query("stream_stream_join", "SELECT e.event_id AS error_id, v.event_id AS view_id FROM events e JOIN events v ON e.user_id = v.user_id AND v.ts >= e.ts AND v.ts <= e.ts + INTERVAL 6 HOUR WHERE e.event_type = 'error' AND v.event_type = 'view'")
def _(t):
    a = stream(t, "left").where("event_type = 'error'").select(c("event_id").alias("error_id"), c("user_id").alias("u"), c("ts").alias("at")).withWatermark("at", "40 days")
    b = stream(t, "right").where("event_type = 'view'").select(c("event_id").alias("view_id"), "user_id", "ts").withWatermark("ts", "40 days")
    j = a.join(b, (c("u") == c("user_id")) & (c("ts") >= c("at")) & (c("ts") <= c("at") + F.expr("interval 6 hours")))
    return s.finished(j.select("error_id", "view_id"), "joined", "append")


def log_stream(t, name):
    log = fetch_log(t("events")).select("event_id", "us", "host", "ok")
    middle = log.agg(F.percentile_approx("us", 0.5, 100_000)).first()[0]
    return stream(t, name, [log.where(c("us") <= middle), log.where(c("us") > middle)])


@query("stream_host_state", f"WITH {HOSTS_SQL} SELECT host, state, failures, attempts FROM states")
def _(t):
    return s.finished(s.host_states_stream(log_stream(t, "hosts")), "hosts", "update", (["host"], "attempts"))


@query("stream_dns_cache", f"WITH {CACHE_SQL} SELECT event_id, host, CASE WHEN age IS NULL THEN 'miss' WHEN age > {TTL} THEN 'expired' ELSE 'hit' END AS outcome FROM aged")
def _(t):
    return s.finished(s.dns_cache_stream(log_stream(t, "dns"), TTL), "dns", "append")


@query("stream_dns_cache_evict", f"WITH {CACHE_SQL} SELECT event_id, host, CASE WHEN age <= {TTL} THEN 'hit' ELSE 'miss' END AS outcome FROM aged")
def _(t):
    """States expire by event time; an expired one answers like none."""
    return s.finished(s.dns_cache_evicting(log_stream(t, "evict"), TTL), "evict", "append")


@query("stream_restart", "SELECT event_type, count(*) AS n, min(event_id) AS first FROM events GROUP BY event_type")
def _(t):
    """Stopped after the first half, started again from its checkpoint when the second is there."""
    return s.restarted(halves(t), "restart", "complete", lambda e: e.groupBy("event_type").agg(F.count(F.lit(1)).alias("n"), F.min("event_id").alias("first")))


@query("stream_foreach_batch", r"SELECT regexp_extract(regexp_extract(url, '^[a-z]+://[^/?#]*([^?#]*)', 1), '^/([a-z]+)/([0-9]+)', 1) AS lang, count(*) AS n FROM pages GROUP BY 1")
def _(t):
    """Pages stored in bulk as they arrive, batch by batch."""
    from ..sources.store import bulk_store

    at, target = s.staged([t("pages").where("page_id % 2 = 0"), t("pages").where("page_id % 2 = 1")], "pages")[0], shared_folder(t.spark, "stored")
    q = s.source(t.spark, at, t("pages").schema).writeStream.foreachBatch(lambda df, _: bulk_store(page_keys(df).select("page_id", "lang"), target, 10_000, ["lang"])).option("checkpointLocation", shared_folder(t.spark, "check-pages")).trigger(availableNow=True).start()
    q.awaitTermination()
    return t.spark.read.parquet(target).groupBy("lang").agg(F.count(F.lit(1)).alias("n"))
