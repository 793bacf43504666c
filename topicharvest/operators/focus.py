"""Focus rules. links: (src, dst); classes: (node, topic); a topic that ends in OTHERS is no real topic."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..session import cut

c = F.col


def real(topic: Column) -> Column:
    return topic.isNotNull() & ~topic.endswith("OTHERS") & (topic != "ROOT")


def sharp_focus(links: DataFrame, classes: DataFrame) -> DataFrame:
    """Links whose two ends are of the same real class."""
    p, q = classes.select(c("node").alias("src"), c("topic").alias("p")), classes.select(c("node").alias("dst"), c("topic").alias("q"))
    return links.join(p, "src").join(q, "dst").where((c("p") == c("q")) & real(c("q"))).select("src", "dst", c("q").alias("topic"))


def soft_focus(links: DataFrame, classes: DataFrame) -> DataFrame:
    """Links whose target is of any real class."""
    q = classes.select(c("node").alias("dst"), c("topic").alias("q"))
    return links.join(q, "dst").where(real(c("q"))).select("src", "dst", c("q").alias("topic"))


def step(topic_before: Column, topic_here: Column, tunnel: Column, focus: str) -> tuple[Column, Column]:
    """(accepted, tunnel afterwards) of a page reached from one of class topic_before over `tunnel` rejected pages."""
    ok = real(topic_here) if focus == "soft" else real(topic_here) & (topic_here == topic_before) if focus == "sharp" else F.lit(True)
    return ok, F.when(ok, 0).otherwise(tunnel + 1)


def reach(links: DataFrame, classes: DataFrame, seeds: DataFrame, focus: str = "soft", tunnel_max: int = 2, max_rounds: int = 100) -> DataFrame:
    """node, tunnel, depth, accepted: all pages that a crawl visits if nothing is dropped, each with its least tunnel.

    A page reached again over a shorter tunnel is opened again, so the outcome doesn't depend on order: a fixpoint in
    rounds, each of which touches only what improved. seeds (node); `topic` for sharp focus is the seed's class.
    """
    links = cut(links.where("src <> dst").select("src", "dst").distinct())
    kind = cut(classes.select("node", c("topic").alias("here")))
    best = cut(seeds.select("node").distinct().join(kind, "node", "left").select("node", c("here").alias("topic"), F.lit(0).alias("tunnel"), F.lit(0).alias("depth")))
    front = best
    for depth in range(1, max_rounds + 1):
        got = front.where(c("tunnel") <= tunnel_max).join(links, front.node == links.src).select(c("dst").alias("node"), c("topic").alias("before"), c("tunnel").alias("t0"))
        got = got.join(kind, "node", "left")
        ok, after = step(c("before"), c("here"), c("t0"), focus)
        got = got.select("node", F.when(ok, c("here")).otherwise(c("before")).alias("topic"), after.alias("tunnel")).where(c("tunnel") <= tunnel_max + 1)
        keys = ["node"] if focus != "sharp" else ["node", "topic"]
        got = got.groupBy(*keys).agg(*([F.min_by("topic", "tunnel").alias("topic")] if focus != "sharp" else []), F.min("tunnel").alias("tunnel"))
        old = best.groupBy(*keys).agg(F.min("tunnel").alias("had"))
        front = cut(got.join(old, keys, "left").where("had is null or tunnel < had").select("node", "topic", "tunnel", F.lit(depth).alias("depth")))
        if front.isEmpty():
            break
        best = cut(best.unionByName(front))
    return best.groupBy("node").agg(F.min("tunnel").alias("tunnel"), F.min("depth").alias("depth")).withColumn("accepted", c("tunnel") == 0)
