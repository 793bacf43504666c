"""Host states and the cache of name look-ups, from a log in batch form; the streaming twins are in streaming/.

log: (event_id, us, host, ok) with us in microseconds.
"""

from __future__ import annotations

from collections import OrderedDict

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

c = F.col
MAX_RETRY = 3
TTL_US = 3_600_000_000


def fetch_log(events: DataFrame) -> DataFrame:
    """events as a crawl log: the user is the host, an error a failed attempt, props.k the address."""
    return events.select("event_id", F.unix_micros(c("ts").cast("timestamp")).alias("us"), c("user_id").alias("host"), (c("event_type") != "error").alias("ok"), F.from_json("props", "k long")["k"].alias("addr"), "value")


def host_states(log: DataFrame, max_retry: int = MAX_RETRY) -> DataFrame:
    """host, state, failures (in a row at the end), worst (longest run), attempts.

    A failure makes a host slow and a success ok again; max_retry failures in a row make it bad for the rest of the crawl.
    """
    w = W.partitionBy("host").orderBy("us", "event_id")
    runs = log.withColumn("group", F.count_if(c("ok")).over(w.rowsBetween(W.unboundedPreceding, 0)))
    per = runs.groupBy("host", "group").agg(F.count_if(~c("ok")).alias("failed"), F.count(F.lit(1)).alias("n"))
    out = per.groupBy("host").agg(F.max("failed").alias("worst"), F.max_by("failed", "group").alias("failures"), F.sum("n").alias("attempts"))
    return out.select("host", F.when(c("worst") >= max_retry, "bad").when(c("failures") > 0, "slow").otherwise("ok").alias("state"), "failures", "worst", "attempts")


def excluded_attempts(log: DataFrame, max_retry: int = MAX_RETRY) -> DataFrame:
    """host, wasted: attempts after the one that made the host bad, which a crawl would not have made."""
    w = W.partitionBy("host").orderBy("us", "event_id")
    runs = log.withColumn("group", F.count_if(c("ok")).over(w.rowsBetween(W.unboundedPreceding, 0)))
    runs = runs.withColumn("in_a_row", F.count_if(~c("ok")).over(W.partitionBy("host", "group").orderBy("us", "event_id").rowsBetween(W.unboundedPreceding, 0)))
    runs = runs.withColumn("bad_before", F.count_if(c("in_a_row") >= max_retry).over(w.rowsBetween(W.unboundedPreceding, -1)))
    return runs.groupBy("host").agg(F.count_if(c("bad_before") > 0).alias("wasted"))


def shard_of(host, shards: int):
    """The shard of the crawler that a host is dealt to, from the first digits of its MD5."""
    return F.pmod(F.conv(F.substring(F.md5(host.cast("string").cast("binary")), 1, 8), 16, 10).cast("long"), F.lit(shards)).cast("int")


def dns_cache(log: DataFrame, ttl_us: int = TTL_US, capacity: int | None = None, shards: int = 1) -> DataFrame:
    """event_id, host, outcome: hit, expired or miss of each look-up.

    An entry is good for ttl after its last use. Without a capacity one sort by host tells. With one, each shard of the
    crawler (hosts are dealt to shards by hash) keeps the hosts it used last and reads its look-ups in time order, so memory
    is the capacity and the number of shards sets the parallelism. capacity=0 is no cache: every look-up is a miss.
    """
    if capacity == 0:
        return log.select("event_id", "host", F.lit("miss").alias("outcome"))
    if capacity is None:
        before = F.lag("us").over(W.partitionBy("host").orderBy("us", "event_id"))
        timed = log.select("event_id", "host", (c("us") - before).alias("age"))
        return timed.select("event_id", "host", F.when(c("age").isNull(), "miss").when(c("age") > ttl_us, "expired").otherwise("hit").alias("outcome"))

    def run(batches):
        caches: dict[int, OrderedDict[int, int]] = {}
        for b in batches:
            out = []
            for host, us, shard in zip(*(b.column(i).to_pylist() for i in (1, 2, 3)), strict=True):
                cache = caches.setdefault(shard, OrderedDict())
                last = cache.pop(host, None)
                out.append("miss" if last is None else "expired" if us - last > ttl_us else "hit")
                cache[host] = us
                if len(cache) > capacity:
                    cache.popitem(last=False)
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(out, pa.string())], names=["event_id", "host", "outcome"])

    dealt = log.select("event_id", "host", "us", shard_of(c("host"), shards).alias("shard"))
    return dealt.repartition(shards, "shard").sortWithinPartitions("shard", "us", "event_id").mapInArrow(run, "event_id long, host long, outcome string")
