"""Measures of accuracy and cost."""

from __future__ import annotations

import re
import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.urls import prefixes
from .ranking import global_rank

c = F.col


def precision_at(hits: DataFrame, truth: DataFrame, n: int = 10) -> DataFrame:
    """precision, found among the n best hits (doc_id, rank); truth (doc_id)."""
    top = hits.where(c("rank") <= n).join(truth.select("doc_id").distinct().withColumn("good", F.lit(1)), "doc_id", "left")
    return top.agg(F.coalesce(F.sum("good"), F.lit(0)).alias("found"), (F.coalesce(F.sum("good"), F.lit(0)) / n).alias("precision"))


def recall(found: DataFrame, truth: DataFrame) -> DataFrame:
    """found, relevant, recall."""
    t = truth.select("doc_id").distinct()
    both = t.join(found.select("doc_id").distinct().withColumn("hit", F.lit(1)), "doc_id", "left")
    return both.agg(F.coalesce(F.sum("hit"), F.lit(0)).alias("found"), F.count(F.lit(1)).alias("relevant")).withColumn("recall", F.when(c("relevant") > 0, c("found") / c("relevant")).otherwise(0.0))


def found_by_prefix(results: DataFrame, authority: DataFrame) -> DataFrame:
    """authority with `hits`, the results beneath its prefix: results (host, path) under prefix host + directory.

    An equality join on the directories of each path, not a comparison of all pairs.
    """
    under = results.select(F.explode(F.transform(prefixes(c("path")), lambda p: F.concat(c("host"), p))).alias("prefix")).groupBy("prefix").agg(F.count(F.lit(1)).alias("hits"))
    return authority.join(under, "prefix", "left").withColumn("hits", F.coalesce("hits", F.lit(0)))


def cut_table(results: DataFrame, authority: DataFrame, cuts: list[int], top: int) -> DataFrame:
    """cut, n_results, found_top, found_all: authorities with a result beneath them among the best results.

    results (node, host, path, confidence). Each authority's best result decides from which cut on it is found.
    """
    ranked = global_rank(results.withColumn("key", F.round("confidence", 9)), [c("key").desc(), c("node")], "r")
    first = ranked.select(F.explode(F.transform(prefixes(c("path")), lambda p: F.concat(c("host"), p))).alias("prefix"), "r").groupBy("prefix").agg(F.min("r").alias("first"))
    met = authority.join(first, "prefix")
    rows = F.explode(F.array(*[F.struct(F.lit(i).alias("cut"), F.lit(n).alias("n_results")) for i, n in enumerate(cuts)]))
    return met.select(rows.alias("x"), "first", "rank").select("x.*", "first", "rank").groupBy("cut", "n_results").agg(F.count_if((c("first") <= c("n_results")) & (c("rank") <= top)).alias("found_top"), F.count_if(c("first") <= c("n_results")).alias("found_all"))


def crawl_summary(log: DataFrame) -> DataFrame:
    """visited, stored, links, positive, hosts, max_depth of a crawl's log; links are those extracted from stored pages."""
    fresh = c("outcome") != "again"
    return log.agg(
        F.count_distinct("node").alias("visited"), F.count_if(c("outcome") == "stored").alias("stored"), F.coalesce(F.sum("n_links"), F.lit(0)).alias("links"),
        F.count_distinct(F.when(c("accepted"), c("node"))).alias("positive"), F.count_distinct("host").alias("hosts"), F.max(F.when(fresh, c("depth"))).alias("max_depth"))


def harvest_ratio(log: DataFrame) -> DataFrame:
    """round, visited, positive, ratio so far."""
    per = log.groupBy("round").agg(F.count(F.lit(1)).alias("visited"), F.count_if("accepted").alias("positive"))
    w = W.orderBy("round").rowsBetween(W.unboundedPreceding, 0)  # one row a round
    return per.select("round", "visited", "positive", (F.sum("positive").over(w) / F.sum("visited").over(w)).alias("ratio"))


def estimator_gap(estimates: DataFrame, held_out: DataFrame) -> DataFrame:
    """topic, space, gap: estimated minus held-out precision; at most 0 on average for a careful estimator."""
    return estimates.select("topic", "space", c("prec").alias("estimate")).join(held_out.select("topic", "space", "precision"), ["topic", "space"]).select("topic", "space", "estimate", "precision", (c("estimate") - c("precision")).alias("gap"))


def decisions(votes: DataFrame, truth: DataFrame, by: list[str]) -> DataFrame:
    """Per group of `by`: n, yes, precision, recall, abstained; votes (doc_id, topic, res), truth (doc_id, topic, y)."""
    v = votes.join(truth, ["doc_id", "topic"])
    s = v.groupBy(*by).agg(F.count(F.lit(1)).alias("n"), F.count_if(c("res") == 1).alias("yes"), F.count_if((c("res") == 1) & (c("y") == 1)).alias("tp"), F.count_if(c("y") == 1).alias("pos"), F.count_if(c("res") == 0).alias("zero"))
    return s.select(*by, "n", "yes", F.when(c("yes") > 0, c("tp") / c("yes")).otherwise(0.0).alias("precision"), F.when(c("pos") > 0, c("tp") / c("pos")).otherwise(0.0).alias("recall"), (c("zero") / c("n")).alias("abstained"))


def training_drift(training: DataFrame, confidence: DataFrame, truth: DataFrame) -> DataFrame:
    """epoch, topic, n, mean_conf, purity, change: what promotion does to the training data; truth (doc_id, truth)."""
    s = training.join(confidence, ["topic", "doc_id"], "left").join(truth, "doc_id", "left").groupBy("epoch", "topic").agg(F.count(F.lit(1)).alias("n"), F.avg("confidence").alias("mean_conf"), F.avg((c("truth") == c("topic")).cast("double")).alias("purity"))
    return s.withColumn("change", c("mean_conf") - F.lag("mean_conf").over(W.partitionBy("topic").orderBy("epoch")))


def archetype_log(training: DataFrame) -> DataFrame:
    """epoch, topic, added, removed against the epoch before."""
    now = training.select("epoch", "topic", "doc_id")
    before = now.select((c("epoch") + 1).alias("epoch"), "topic", "doc_id").withColumn("had", F.lit(1))
    last = now.agg(F.max("epoch").alias("last"))
    both = now.withColumn("has", F.lit(1)).join(before, ["epoch", "topic", "doc_id"], "full").crossJoin(F.broadcast(last)).where((c("epoch") <= c("last")) & (c("epoch") > 0))
    return both.groupBy("epoch", "topic").agg(F.count_if(c("had").isNull()).alias("added"), F.count_if(c("has").isNull()).alias("removed"))


def throughput(log: DataFrame, us: str = "us", minutes: int = 60) -> DataFrame:
    """slot, n: documents per slot of so many minutes."""
    return log.groupBy(F.floor(c(us) / (minutes * 60_000_000)).alias("slot")).agg(F.count(F.lit(1)).alias("n"))


def human_cost(spark: SparkSession, n_train_seen: int, n_results_seen: int, crawl_min: float, seconds_per_link: float = 6.0) -> DataFrame:
    """links_inspected, minutes: what a person looks at, and the time with the crawl."""
    seen = n_train_seen + n_results_seen
    return spark.createDataFrame([(seen, round(crawl_min + seen * seconds_per_link / 60, 6))], "links_inspected long, minutes double")


def human_costs(sessions: DataFrame, per_minute: float, seconds_per_link: float = 6.0) -> DataFrame:
    """who, links_inspected, minutes of sessions (who, inspected boolean), a row a page: links looked at, and the time with the crawl."""
    seen = F.count_if("inspected")
    return sessions.groupBy("who").agg(seen.alias("links_inspected"), F.round(F.count(F.lit(1)) / per_minute + seen * seconds_per_link / 60, 6).alias("minutes"))


def fingerprint_report(pages: DataFrame) -> DataFrame:
    """level, rows, distinct, lost of each duplicate test over fingerprinted pages, and what hashing the URL alone loses."""
    from ..operators.dedup import LEVELS

    out = None
    for n, keys in LEVELS.items():
        one = pages.agg(F.count(F.lit(1)).alias("rows"), F.count_distinct(*keys).alias("kept")).withColumn("level", F.lit(n))
        out = one if out is None else out.unionByName(one)
    return out.select("level", "rows", "kept", (c("rows") - c("kept")).alias("lost"))


def frontier_report(frontier: DataFrame, cap: int) -> DataFrame:
    """topic, queued, dropped at the cap."""
    return frontier.groupBy("topic").agg(F.count(F.lit(1)).alias("queued")).withColumn("dropped", F.greatest(c("queued") - cap, F.lit(0)))


def host_report(states: DataFrame, lookups: DataFrame) -> DataFrame:
    """ok, slow, bad hosts and the share of look-ups that the cache answered."""
    a = states.agg(F.count_if(c("state") == "ok").alias("ok"), F.count_if(c("state") == "slow").alias("slow"), F.count_if(c("state") == "bad").alias("bad"))
    return a.crossJoin(F.broadcast(lookups.agg(F.avg((c("outcome") == "hit").cast("double")).alias("hit_rate"))))


def plan_cost(df: DataFrame) -> DataFrame:
    """exchanges, joins, stages, bytes_scanned (the sizes that the plan's leaves state), rows and seconds of running a plan once."""
    began = time.time()
    rows = df.count()
    took = round(time.time() - began, 3)
    run = df._jdf.queryExecution()
    text = run.executedPlan().toString()
    leaves = run.optimizedPlan().collectLeaves()
    size = sum(int(str(leaves.apply(i).stats().sizeInBytes())) for i in range(leaves.size()))
    exchanges = len(re.findall(r"(?<!Reused)(?<!Broadcast)Exchange ", text))
    return df.sparkSession.createDataFrame([(exchanges, text.count("Join "), exchanges + 1, min(size, 2**62), rows, took)], "exchanges int, joins int, stages int, bytes_scanned long, rows long, seconds double")
