"""The local search engine over crawl results: filters, rankings and their combination, previews, neighbours, directories."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .ranking import global_rank

c = F.col
BLOCK = 256


def search(postings: DataFrame, query: DataFrame, mode: str = "exact", assigned: DataFrame | None = None, topics: list[str] | None = None) -> DataFrame:
    """doc_id, matched: documents with all words of the query (exact) or any (vague), inside the chosen classes. query: (term)."""
    words = query.select("term").distinct()
    n = words.count()
    if topics is not None:
        postings = postings.join(assigned.where(c("topic").isin(topics)).select("doc_id"), "doc_id", "left_semi")
    hits = postings.join(F.broadcast(words), "term").groupBy("doc_id").agg(F.count(F.lit(1)).alias("matched"))  # a query's words
    return hits.where(c("matched") == n) if mode == "exact" else hits


def rank_by(hits: DataFrame, scores: DataFrame, score: str = "score", n: int | None = None) -> DataFrame:
    """doc_id, score, rank of the hits under any score: cosine, confidence or authority."""
    some = hits.select("doc_id").join(scores.select("doc_id", F.round(score, 6).alias("score")), "doc_id")
    order = [c("score").desc(), c("doc_id")]
    if n is not None:
        some = some.orderBy(*order).limit(n)
        return some.withColumn("rank", F.row_number().over(W.orderBy(*order)).cast("long"))  # n rows
    return global_rank(some, order)


def combine_ranks(parts: dict[str, tuple[DataFrame, float]]) -> DataFrame:
    """doc_id, score: the weighted sum of several scores, each scaled to 0..1 over its own list; absent documents count 0."""
    total = None
    for scores, weight in parts.values():
        ends = scores.agg(F.min("score").alias("lo"), F.max("score").alias("hi"))
        scaled = scores.crossJoin(F.broadcast(ends)).select("doc_id", (weight * F.when(c("hi") > c("lo"), (c("score") - c("lo")) / (c("hi") - c("lo"))).otherwise(1.0)).alias("s"))
        total = scaled if total is None else total.unionByName(scaled)
    return total.groupBy("doc_id").agg(F.sum("s").alias("score"))


def preview(hits: DataFrame, docs: DataFrame, word: str, n_chars: int = 160) -> DataFrame:
    """doc_id, preview: the text around the first place of a word (or the beginning)."""
    at = F.greatest(F.instr(F.lower("text"), word) - 40, F.lit(1))
    return docs.join(hits.select("doc_id"), "doc_id", "left_semi").select("doc_id", F.regexp_replace(F.substring(c("text"), at, F.lit(n_chars)), r"\s+", " ").alias("preview"))


def seed_from_queries(lists: list[DataFrame], pick: DataFrame | None = None) -> DataFrame:
    """doc_id of several result lists merged, optionally only those that a person picked."""
    out = lists[0].select("doc_id")
    for more in lists[1:]:
        out = out.unionByName(more.select("doc_id"))
    out = out.distinct()
    return out if pick is None else out.join(F.broadcast(pick.select("doc_id")), "doc_id", "left_semi")


def refine(hits: DataFrame, training: DataFrame, feedback: DataFrame, retrain, classify) -> DataFrame:
    """One round of relevance feedback: training changes, retrain(training) gives a model, and only the hits are judged anew."""
    from .archetypes import apply_feedback

    model = retrain(apply_feedback(training, feedback))
    return classify(model, hits.select("doc_id"))


def portal(assigned: DataFrame, topics: DataFrame, top: int = 10) -> DataFrame:
    """topic, parent, n_docs (with all below), doc_id, rank of the `top` most confident documents of each topic."""
    own = assigned.select("topic", "doc_id", "confidence")
    up = topics.select(c("topic").alias("child"), c("parent").alias("up"))
    below = own.join(F.broadcast(up), own.topic == c("child")).where("up <> 'ROOT'").select(c("up").alias("topic"), "doc_id", "confidence")
    both = own.unionByName(below)
    n = both.groupBy("topic").agg(F.count(F.lit(1)).alias("n_docs"))
    w = W.partitionBy("topic").orderBy(F.round("confidence", 9).desc(), "doc_id")
    best = both.withColumn("rank", F.row_number().over(w).cast("long")).where(c("rank") <= top).select("topic", "doc_id", "rank")
    return best.join(n, "topic").join(F.broadcast(topics.select("topic", "parent")), "topic")


def nearest(vectors: DataFrame, queries: DataFrame, k: int, key: str = "vec_id", vec: str = "embedding", block: int = BLOCK) -> DataFrame:
    """q, vec_id, s: each query's k most similar vectors by cosine, exactly.

    Queries are compared in blocks of a fixed size with all vectors, and each block keeps its k best per partition before
    anything is shuffled, so memory and shuffle follow the number of queries, not of pairs.
    """
    import numpy as np
    import pandas as pd

    from ..session import cut

    spark = vectors.sparkSession
    queries = cut(queries.select(c(key).alias("q"), c(vec).alias("v")))
    blocks = 1 + max(0, queries.count() - 1) // block
    out = None
    for i in range(blocks):
        rows = queries.where(F.pmod(F.xxhash64("q"), F.lit(blocks)) == i).collect()  # a block
        if not rows:
            continue
        ids = np.array([r.q for r in rows])
        m = np.array([r.v for r in rows], dtype=np.float64)
        m /= np.maximum(np.linalg.norm(m, axis=1, keepdims=True), 1e-300)
        held = spark.sparkContext.broadcast((ids, m))

        def run(batches, held=held):
            ids, m = held.value
            for pdf in batches:
                if not len(pdf):
                    continue
                x = np.array(pdf[vec].tolist(), dtype=np.float64)
                x /= np.maximum(np.linalg.norm(x, axis=1, keepdims=True), 1e-300)
                s = np.round(m @ x.T, 6)
                other = pdf[key].to_numpy()
                s[ids[:, None] == other[None, :]] = -np.inf
                parts = []
                for r in range(len(ids)):
                    best = np.lexsort((other, -s[r]))[:k]
                    best = best[np.isfinite(s[r][best])]
                    parts.append(pd.DataFrame({"q": ids[r], key: other[best], "s": s[r][best]}))
                yield pd.concat(parts)

        some = vectors.select(key, vec).mapInPandas(run, f"q long, {key} long, s double")
        out = some if out is None else out.unionByName(some)
    w = W.partitionBy("q").orderBy(c("s").desc(), key)
    return out.withColumn("r", F.row_number().over(w)).where(c("r") <= k).select("q", key, "s")
