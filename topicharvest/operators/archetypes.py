"""Promotion of documents to training data between epochs."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

c = F.col
N_AUTH = N_CONF = 20


def mean_confidence(training: DataFrame, confidence: DataFrame) -> DataFrame:
    """topic, mu over a topic's own training documents."""
    return training.select("topic", "doc_id").join(confidence, ["topic", "doc_id"]).groupBy("topic").agg(F.avg("confidence").alias("mu"))


def candidates(confidence: DataFrame, authorities: DataFrame, n_auth: int = N_AUTH, n_conf: int = N_CONF) -> DataFrame:
    """topic, doc_id, confidence, origin: the n_auth best authorities and the n_conf most confident documents, each once.

    confidence (topic, doc_id, confidence), positive decisions only; authorities (topic, node, rank).
    """
    w = W.partitionBy("topic").orderBy(F.round("confidence", 9).desc(), "doc_id")
    best = confidence.withColumn("r", F.row_number().over(w)).where(c("r") <= n_conf).select("topic", "doc_id", F.lit("conf").alias("origin"))
    auth = authorities.where(c("rank") <= n_auth).select("topic", c("node").alias("doc_id"), F.lit("auth").alias("origin"))
    either = best.unionByName(auth).groupBy("topic", "doc_id").agg(F.min("origin").alias("origin"))
    return either.join(confidence, ["topic", "doc_id"])


def promote(training: DataFrame, confidence: DataFrame, authorities: DataFrame, n_auth: int = N_AUTH, n_conf: int = N_CONF, gate: bool = True, drop_seeds: bool = False) -> DataFrame:
    """The next epoch's training (epoch, topic, doc_id, origin).

    Candidates above the mean confidence of the present training documents are taken in order of confidence, at most
    min(n_auth, n_conf) a topic; promoted documents that fall under the mean go, seeds only with drop_seeds. gate=False takes
    every positive document. A document trains one topic: the one where it is most confident.
    """
    mu = mean_confidence(training, confidence)
    if gate:
        found = candidates(confidence, authorities, n_auth, n_conf).join(F.broadcast(mu), "topic").where(F.round("confidence", 9) > F.round("mu", 9))
    else:
        found = confidence.withColumn("origin", F.lit("conf"))
    fresh = found.join(training.select("doc_id"), "doc_id", "left_anti")
    one = W.partitionBy("doc_id").orderBy(F.round("confidence", 9).desc(), "topic")
    fresh = fresh.withColumn("r", F.row_number().over(one)).where("r = 1")
    if gate:
        w = W.partitionBy("topic").orderBy(F.round("confidence", 9).desc(), "doc_id")
        fresh = fresh.withColumn("r", F.row_number().over(w)).where(c("r") <= min(n_auth, n_conf))
    kept = training
    if gate:
        low = training.join(confidence, ["topic", "doc_id"]).join(F.broadcast(mu), "topic").where(F.round("confidence", 9) < F.round("mu", 9))
        low = low if drop_seeds else low.where("origin <> 'seed'")
        kept = training.join(low.select("topic", "doc_id"), ["topic", "doc_id"], "left_anti")
    epoch = F.lit(1) + (training.agg(F.max("epoch")).first()[0] or 0)
    return kept.select(epoch.alias("epoch"), "topic", "doc_id", "origin").unionByName(fresh.select(epoch.alias("epoch"), "topic", "doc_id", "origin"))


def apply_feedback(training: DataFrame, feedback: DataFrame) -> DataFrame:
    """User verdicts: 1 adds a document to a topic, 0 takes it out; feedback (doc_id, topic, verdict)."""
    out = training.join(feedback.where("verdict = 0").select("topic", "doc_id"), ["topic", "doc_id"], "left_anti").select("epoch", "topic", "doc_id", "origin")
    epoch = training.agg(F.max("epoch")).first()[0] or 0
    added = feedback.where("verdict = 1").select(F.lit(epoch).alias("epoch"), "topic", "doc_id", F.lit("feedback").alias("origin")).join(out.select("topic", "doc_id"), ["topic", "doc_id"], "left_anti")
    return out.unionByName(added)


def trimmed(docs: DataFrame, feedback: DataFrame) -> DataFrame:
    """docs with the texts that a user shortened; feedback (doc_id, trimmed_text)."""
    t = feedback.where("trimmed_text is not null").groupBy("doc_id").agg(F.min("trimmed_text").alias("trimmed_text"))
    return docs.join(t, "doc_id", "left").withColumn("text", F.coalesce("trimmed_text", "text")).select(docs.columns)


def retrain_due(assigned: DataFrame, n: int = 100, tau: float = 0.0) -> DataFrame:
    """topic, confident, due: whether n documents lie above the threshold."""
    return assigned.groupBy("topic").agg(F.count_if(F.round("confidence", 9) > tau).alias("confident")).withColumn("due", c("confident") >= n)
