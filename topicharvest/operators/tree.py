"""Top-down classification in a topic tree, and the population of its catch-all classes.

topics: (topic, parent). A document goes to the child with the most confident yes; without a yes it ends in `<node>/OTHERS`.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..session import cut, kept
from .svm import Trained

c = F.col
ROOT, OTHERS = "ROOT", "OTHERS"


def single_topic(spark: SparkSession, name: str) -> DataFrame:
    """A tree of one topic and its catch-all sibling."""
    return spark.createDataFrame([(name, ROOT, 1, False), (OTHERS, ROOT, 1, True)], "topic string, parent string, level int, is_others boolean")


def classify_tree(vectors: DataFrame, trained: Trained, topics: DataFrame, docs: DataFrame, space: str = "t") -> DataFrame:
    """doc_id, topic, confidence, level. The loop is over levels; only documents that got a yes go down."""
    tree = {}
    for r in topics.collect():  # a user's topic tree
        tree.setdefault(r.parent, []).append(r.topic)
    edges = F.broadcast(topics.select("topic", "parent"))
    model = F.broadcast(trained.model.where(c("space") == space).select("topic", "feature", c("w").alias("v")))
    meta = F.broadcast(trained.meta.where(c("space") == space).select("topic", "b", "norm_w"))
    at = docs.select("doc_id").withColumn("node", F.lit(ROOT))
    done, level, parents = None, 0, {ROOT}
    while parents:
        level += 1
        pairs = at.join(edges, at.node == c("parent")).select("doc_id", "node", "topic").withColumn("x", F.lit(0.0))
        hits = at.join(vectors, "doc_id").join(model, "feature").join(edges, "topic").where(c("parent") == c("node")).select("doc_id", "node", "topic", (c("w") * c("v")).alias("x"))
        scored = pairs.unionByName(hits).groupBy("doc_id", "node", "topic").agg(F.sum("x").alias("s")).join(meta, "topic")
        f = c("s") + c("b")
        scored = scored.select("doc_id", "node", "topic", f.alias("f"), F.when(c("norm_w") > 0, f / c("norm_w")).otherwise(0.0).alias("conf"))
        placed = cut(_placed(scored, level))
        parents = {topic for p in parents for topic in tree.get(p, []) if topic in tree}
        further = c("ok") & c("topic").isin(*parents) if parents else F.lit(False)
        stop = placed.where(~further).drop("ok")
        done = stop if done is None else done.unionByName(stop)
        at = placed.where(further).select("doc_id", c("topic").alias("node"))
    return done


def _placed(scored: DataFrame, level: int) -> DataFrame:
    """doc_id, topic, confidence, level, ok: the most confident yes of each document, or the catch-all class of its node."""
    best = scored.groupBy("doc_id", "node").agg(
        F.min(F.when(F.round("f", 9) > 0, F.struct((-F.round("conf", 9)).alias("k"), "topic", "conf"))).alias("yes"), F.max("conf").alias("most"))
    return best.select("doc_id", F.coalesce("yes.topic", F.concat("node", F.lit(f"/{OTHERS}"))).alias("topic"), F.coalesce("yes.conf", "most").alias("confidence"), F.lit(level).alias("level"), c("yes").isNotNull().alias("ok"))


def descend(scores: DataFrame, topics: DataFrame) -> DataFrame:
    """classify_tree where all scores (doc_id, topic, f, conf) are known: doc_id, topic, confidence, level."""
    edges = topics.select("topic", c("parent").alias("node")).distinct()
    inner = {r.node for r in edges.select("node").distinct().collect()}  # a user's topic tree
    if len(inner) > 1:
        scores = kept(scores)
    done, level, at = None, 0, None
    while level < len(inner):
        level += 1
        scored = scores.join(F.broadcast(edges), "topic")
        scored = scored.where(c("node") == ROOT) if at is None else scored.join(at, ["doc_id", "node"])
        placed = _placed(scored, level)
        placed = kept(placed) if len(inner) > 1 else placed
        further = c("ok") & c("topic").isin(*inner)
        stop = placed.where(~further).drop("ok")
        done = stop if done is None else done.unionByName(stop)
        at = placed.where(further).select("doc_id", c("topic").alias("node"))
    return done


def others_sample(docs: DataFrame, strategy: str = "siblings", n: int = 50, vectors: DataFrame | None = None, training: DataFrame | None = None, key: str = "doc_id") -> DataFrame:
    """Ids for a catch-all class. siblings: other topics' training documents; arbitrary: by hash; common: those whose words are the commonest of the corpus."""
    if strategy == "siblings":
        return training.select(key).distinct().orderBy(key).limit(n)
    if strategy == "arbitrary":
        return docs.select(key).orderBy(F.md5(F.concat(F.lit("others "), c(key).cast("string")).cast("binary")), key).limit(n)
    if strategy == "common":
        df = vectors.groupBy("feature").agg(F.count(F.lit(1)).alias("df"))
        mean = vectors.join(df, "feature").groupBy(key).agg(F.avg("df").alias("common"))
        return mean.join(docs.select(key), key, "left_semi").orderBy(F.round("common", 6).desc(), key).select(key).limit(n)
    raise ValueError(strategy)
