"""Link analysis: base sets, expansion, hub and authority scores for all topics at once. links: (src, dst)."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..session import cut

c = F.col
REDIRECT_DEPTH = 25


def base_set(assigned: DataFrame, topic: str | None = None) -> DataFrame:
    """topic, node, confidence of the documents that were classified positively."""
    real = assigned.where(~c("topic").endswith("OTHERS"))
    real = real if topic is None else real.where(c("topic") == topic)
    return real.select("topic", c("doc_id").alias("node"), "confidence")


def expand(base: DataFrame, links: DataFrame, max_pred: int = 50) -> DataFrame:
    """topic, node: the base set, all its successors, and at most max_pred predecessors of each base node (lowest ids)."""
    nodes = base.select("topic", "node").distinct()
    links = links.where("src <> dst").select("src", "dst").distinct()
    after = nodes.join(links, nodes.node == links.src).select("topic", c("dst").alias("node"))
    w = W.partitionBy("dst").orderBy("src")
    capped = links.withColumn("r", F.row_number().over(w)).where(c("r") <= max_pred)
    before = nodes.join(capped, nodes.node == capped.dst).select("topic", c("src").alias("node"))
    return nodes.unionByName(after).unionByName(before).distinct()


def induced(nodes: DataFrame, links: DataFrame) -> DataFrame:
    """topic, src, dst with both ends among a topic's nodes."""
    links = links.where("src <> dst").select("src", "dst").distinct()
    e = nodes.join(links, nodes.node == links.src).select("topic", "src", "dst")
    ends = nodes.select(c("topic").alias("t2"), c("node").alias("n2"))
    return e.join(ends, (c("topic") == c("t2")) & (c("dst") == c("n2")), "left_semi")


def weighted(edges: DataFrame, variant: str = "plain", hosts: DataFrame | None = None, confidence: DataFrame | None = None) -> DataFrame:
    """topic, src, dst, wa (weight towards authorities), wh (towards hubs).

    plain: 1. host_damped: k links from one host to one page weigh 1/k each, and k links from one page to one host
    likewise for hubs; hosts (node, host). relevance: the confidence of the page that hands out; confidence (topic, node, confidence).
    """
    if variant == "plain":
        return edges.withColumns({"wa": F.lit(1.0), "wh": F.lit(1.0)})
    if variant == "host_damped":
        h1, h2 = (hosts.select(c("node").alias(n), c("host").alias(h)) for n, h in (("src", "sh"), ("dst", "dh")))
        e = edges.join(h1, "src").join(h2, "dst")
        return e.select(
            "topic", "src", "dst", (1.0 / F.count(F.lit(1)).over(W.partitionBy("topic", "sh", "dst"))).alias("wa"),
            (1.0 / F.count(F.lit(1)).over(W.partitionBy("topic", "src", "dh"))).alias("wh"),
        )
    if variant == "relevance":
        a = confidence.select("topic", c("node").alias("src"), c("confidence").alias("wa"))
        h = confidence.select("topic", c("node").alias("dst"), c("confidence").alias("wh"))
        zero = F.lit(0.0)
        return edges.join(a, ["topic", "src"], "left").join(h, ["topic", "dst"], "left").select("topic", "src", "dst", F.greatest(F.coalesce("wa", zero), zero).alias("wa"), F.greatest(F.coalesce("wh", zero), zero).alias("wh"))
    raise ValueError(variant)


def _unit(scores: DataFrame) -> DataFrame:
    total = scores.groupBy("topic").agg(F.sqrt(F.sum(c("x") * c("x"))).alias("z"))
    return scores.join(F.broadcast(total), "topic").select("topic", "node", F.when(c("z") > 0, c("x") / c("z")).otherwise(0.0).alias("x"))


def hubs_authorities(edges: DataFrame, iters: int = 10, tol: float | None = None, every: int = 5) -> DataFrame:
    """topic, node, authority, hub from edges with weights. Two shuffles an iteration, each cut from its lineage.

    With tol the loop ends once no authority moves by more than that over `every` iterations.
    """
    edges = cut(edges)
    hub = edges.select("topic", c("src").alias("node")).distinct().withColumn("x", F.lit(1.0))
    auth, last = None, None
    for i in range(1, iters + 1):
        # raw sums are cut before they are scaled: their total and they themselves are both read
        auth = _unit(cut(edges.join(hub.withColumnRenamed("node", "src"), ["topic", "src"]).groupBy("topic", c("dst").alias("node")).agg(F.sum(c("wa") * c("x")).alias("x"))))
        hub = _unit(cut(edges.join(auth.withColumnRenamed("node", "dst"), ["topic", "dst"]).groupBy("topic", c("src").alias("node")).agg(F.sum(c("wh") * c("x")).alias("x"))))
        if tol is not None and i % every == 0:
            if last is not None:
                moved = auth.join(last.withColumnRenamed("x", "y"), ["topic", "node"]).agg(F.max(F.abs(c("x") - c("y")))).first()[0]
                if moved is not None and moved <= tol:
                    break
            last = auth
    both = auth.withColumnRenamed("x", "authority").join(hub.withColumnRenamed("x", "hub"), ["topic", "node"], "full")
    return both.select("topic", "node", F.coalesce("authority", F.lit(0.0)).alias("authority"), F.coalesce("hub", F.lit(0.0)).alias("hub"))


def top(scores: DataFrame, by: str, n: int) -> DataFrame:
    """The n best nodes of each topic by authority or hub score."""
    w = W.partitionBy("topic").orderBy(F.round(by, 9).desc(), "node")
    return scores.where(F.round(by, 9) > 0).withColumn("rank", F.row_number().over(w).cast("long")).where(c("rank") <= n).select("topic", "node", by, "rank")


def top_authorities(scores: DataFrame, n: int = 20) -> DataFrame:
    return top(scores, "authority", n)


def top_hubs(scores: DataFrame, n: int = 20) -> DataFrame:
    return top(scores, "hub", n)


def resolve_redirects(links: DataFrame, redirects: DataFrame, max_depth: int = REDIRECT_DEPTH) -> DataFrame:
    """links with each target replaced by the end of its redirect chain; chains longer than max_depth, and loops, drop the link."""
    redirects = redirects.groupBy("from_url").agg(F.min("to_url").alias("to_url"))
    at = links.select("src", c("dst").alias("here"))
    done = None
    for i in range(max_depth + 1):
        step = cut(at.join(redirects, c("here") == c("from_url"), "left"))
        settled = step.where("to_url is null").select("src", c("here").alias("dst"))
        done = settled if done is None else done.unionByName(settled)
        if i == max_depth:
            break
        at = step.where("to_url is not null").select("src", c("to_url").alias("here"))
        if at.isEmpty():
            break
    return done
