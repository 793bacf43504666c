"""The crawl frontier. frontier: (topic, node, host, priority, depth, tunnel, src); caps and quotas are per topic and host."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.urls import domain

c = F.col


@dataclass(frozen=True)
class FrontierConfig:
    incoming_cap: int | None = 25_000  # None: every link stays queued
    outgoing_cap: int = 1_000
    per_host: int = 2
    per_domain: int = 5
    decay: float = 0.5

    @classmethod
    def experiment(cls) -> "FrontierConfig":
        return cls(incoming_cap=30_000, outgoing_cap=30_000)

    @classmethod
    def whole(cls) -> "FrontierConfig":
        """Queues of any length, for crawls to exhaustion whose outcome is a fixpoint."""
        return cls(incoming_cap=None)


def priority(confidence, tunnel, decay: float = 0.5):
    """The last accepted page's confidence, halved for each step through rejected pages."""
    return confidence * F.pow(F.lit(decay), tunnel)


def enqueue(frontier: DataFrame, found: DataFrame) -> DataFrame:
    """One row for each (topic, node): the highest priority of all ways to it, and the way over the shortest tunnel, then of the
    least depth, then from the least source."""
    both = frontier.unionByName(found) if frontier is not None else found
    way = F.struct("tunnel", "depth", "src")
    one = both.groupBy("topic", "node").agg(F.min("host").alias("host"), F.max("priority").alias("priority"), F.min(way).alias("x"))
    return one.select("topic", "node", "host", "priority", "x.depth", "x.tunnel", "x.src").select(*both.columns)


def cap_queues(frontier: DataFrame, cap: int | None, salts: int = 32) -> DataFrame:
    """The best `cap` links of each topic, or all. Two steps, so that a large topic is cut down in many tasks first."""
    if cap is None:
        return frontier
    order = [F.round("priority", 9).desc(), c("depth"), c("node")]
    part = F.pmod(F.xxhash64("node"), F.lit(salts))
    first = W.partitionBy("topic", "salt").orderBy(*order)
    some = frontier.withColumn("salt", part).withColumn("r", F.row_number().over(first)).where(c("r") <= cap).drop("r", "salt")
    return some.withColumn("r", F.row_number().over(W.partitionBy("topic").orderBy(*order))).where(c("r") <= cap).drop("r")


def next_batch(frontier: DataFrame, order: str, n: int, domains: DataFrame | None = None, max_depth: int | None = None, per_host: int | None = None, per_domain: int | None = None) -> DataFrame:
    """The next n links of each topic.

    depth_first: deepest, then most promising (learning). prioritised_breadth: most promising, least deep, with quotas that
    spread the batch over hosts and domains (harvesting). fifo: oldest first (`round` if there, else depth), no priority.
    """
    f = frontier
    if domains is not None:
        f = f.join(F.broadcast(domains.select(c("domain").alias("only")).distinct()), domain(c("host")) == c("only"), "left_semi")
    if max_depth is not None:
        f = f.where(c("depth") <= max_depth)
    best = F.round("priority", 9).desc()
    keys = {"depth_first": [c("depth").desc(), best, c("node")], "prioritised_breadth": [best, c("depth"), c("node")], "fifo": [c("round" if "round" in f.columns else "depth"), c("node")]}[order]
    for key, quota in ((c("host"), per_host), (domain(c("host")), per_domain)):
        if quota is not None:
            f = f.withColumn("q", key).withColumn("r", F.row_number().over(W.partitionBy("topic", "q").orderBy(*keys))).where(c("r") <= quota).drop("q", "r")
    return f.withColumn("rank", F.row_number().over(W.partitionBy("topic").orderBy(*keys)).cast("long")).where(c("rank") <= n)


def prefetch(frontier: DataFrame, outgoing: DataFrame, low_water: int, n: int) -> DataFrame:
    """topic, host to resolve ahead: hosts of the best incoming links of topics whose outgoing queue runs low."""
    have = outgoing.groupBy("topic").agg(F.count(F.lit(1)).alias("have"))
    low = frontier.select("topic").distinct().join(have, "topic", "left").where(F.coalesce("have", F.lit(0)) < low_water).select("topic")
    return next_batch(frontier.join(F.broadcast(low), "topic", "left_semi"), "prioritised_breadth", n).select("topic", "host").distinct()


def push_hubs(frontier: DataFrame, hubs: DataFrame) -> DataFrame:
    """Hubs go in front of everything else: the topic's highest priority plus the hub score."""
    most = frontier.groupBy("topic").agg(F.max("priority").alias("most"))
    return frontier.join(F.broadcast(most), "topic").join(hubs.select("topic", "node", "hub"), ["topic", "node"], "left").withColumn("priority", F.when(c("hub").isNotNull(), c("most") + c("hub")).otherwise(c("priority"))).drop("most", "hub")


def lock_domains(df: DataFrame, locked: list[str], host: str = "host") -> DataFrame:
    """df without hosts of locked domains or their subdomains; the list is a handful of names."""
    hit = F.lit(False)
    for d in locked:
        hit = hit | (c(host) == d) | c(host).endswith("." + d)
    return df.where(~hit)
