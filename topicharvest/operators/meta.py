"""Decisions of several classifiers combined. votes: (doc_id, topic, space, res, confidence), res = +1 or -1."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

c = F.col


def meta(votes: DataFrame, weights: DataFrame | None = None, t1: float = 0.0, t2: float = 0.0) -> DataFrame:
    """doc_id, topic, s, res in {-1, 0, 1}, confidence (the voters' mean). Strict on both sides; in between it abstains."""
    v = votes.withColumn("weight", F.lit(1.0)) if weights is None else votes.join(F.broadcast(weights), ["topic", "space"])
    out = v.groupBy("doc_id", "topic").agg(F.round(F.sum(c("weight") * c("res")), 9).alias("s"), F.avg("confidence").alias("confidence"), F.count(F.lit(1)).alias("h"))
    return out.select("doc_id", "topic", "s", F.when(c("s") > t1, 1).when(c("s") < t2, -1).otherwise(0).alias("res"), "confidence")


def meta_unanimous(votes: DataFrame, h: int) -> DataFrame:
    return meta(votes, None, h - 0.5, -(h - 0.5))


def meta_majority(votes: DataFrame) -> DataFrame:
    return meta(votes)


def meta_weighted(votes: DataFrame, estimates: DataFrame) -> DataFrame:
    """Each classifier weighs as much as its estimated precision."""
    return meta(votes, estimates.select("topic", "space", c("prec").alias("weight")))


@dataclass(frozen=True)
class MetaPolicy:
    """Unanimous while learning, weighted while harvesting, the single best space when run time is critical."""

    critical: bool = False

    def rule(self, phase: str) -> str:
        if phase == "learning":
            return "unanimous"
        return "best" if self.critical else "weighted"

    def decide(self, phase: str, votes: DataFrame, estimates: DataFrame, h: int) -> DataFrame:
        rule = self.rule(phase)
        if rule == "unanimous":
            return meta_unanimous(votes, h)
        if rule == "weighted":
            return meta_weighted(votes, estimates)
        from .estimate import best_space

        one = votes.join(F.broadcast(best_space(estimates).select("topic", "space")), ["topic", "space"], "left_semi")
        return meta(one)
