"""Bags of words, document frequencies, tf-idf vectors, similarity. Vectors are rows (id, feature, w)."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.text import tokens, without_stopwords
from ..session import BROADCAST_KEYS, BROADCAST_ROWS, cut, kept, small

c = F.col


def term_freq(docs: DataFrame, text: str = "text", key: str = "doc_id", lang: str | None = None, stop: bool = False) -> DataFrame:
    """key, term, tf. The words of a document are counted before the shuffle, so it carries distinct terms only."""
    words = tokens(c(text))
    if stop:
        words = without_stopwords(words, c(lang) if lang else None)
    return docs.select(key, F.explode(words).alias("term")).groupBy(key, "term").agg(F.count(F.lit(1)).alias("tf"))


def doc_freq(postings: DataFrame) -> DataFrame:
    return postings.groupBy("term").agg(F.count(F.lit(1)).alias("df"))


def doc_freq_texts(docs: DataFrame, text: str = "text") -> DataFrame:
    """doc_freq of documents whose postings aren't needed: only counts of terms are shuffled."""
    return doc_freq(docs.select(F.explode(F.array_distinct(tokens(c(text)))).alias("term")))


def idf(df: DataFrame, n: int, smooth: bool = False) -> DataFrame:
    """A snapshot of one training epoch: ln(N/df), or ln(1+N/df)."""
    ratio = F.lit(float(n)) / c("df")
    return df.select("term", F.log(1 + ratio if smooth else ratio).alias("idf"))


def tfidf(postings: DataFrame, idf_: DataFrame, key: str = "doc_id", norm: bool = False) -> DataFrame:
    """key, feature, w; terms without an idf, and those in every document, vanish."""
    v = postings.join(idf_, "term").select(key, c("term").alias("feature"), (c("tf") * c("idf")).alias("w")).where("w <> 0")
    return unit(v, key) if norm else v


def norms(vectors: DataFrame, key: str = "doc_id") -> DataFrame:
    return vectors.groupBy(key).agg(F.sqrt(F.sum(c("w") * c("w"))).alias("norm"))


def unit(vectors: DataFrame, key: str = "doc_id") -> DataFrame:
    return vectors.join(norms(vectors, key), key).select(key, "feature", (c("w") / c("norm")).alias("w"))


def unit_vectors(postings: DataFrame, n: int, key: str = "doc_id", most: int = BROADCAST_ROWS, df: DataFrame | None = None) -> DataFrame:
    """As tfidf(norm=True) with the postings' own document frequencies (or df, already written) among n documents, for postings that are to stay where they are.

    The weights of the `most` most frequent terms at most go to the postings, and of these only the rest, of rare terms, is shuffled.
    """
    df = kept(doc_freq(postings)) if df is None else df
    least, sent, rare = None, 0, False
    for r in df.groupBy("df").count().orderBy(c("df").desc()).collect():  # as many rows as there are different frequencies
        if sent + r["count"] > most:
            rare = True
            break
        least, sent = r.df, sent + r["count"]
    often = idf(df.where(F.lit(False) if least is None else c("df") >= least), n)
    raw = tfidf(postings, F.broadcast(often), key)
    if rare:
        rest = postings.join(F.broadcast(often.select("term")), "term", "left_anti")
        raw = raw.unionByName(kept(tfidf(rest, idf(df if least is None else df.where(c("df") < least), n), key)))
    return raw.join(small(cut(norms(raw, key)), BROADCAST_KEYS), key).select(key, "feature", (c("w") / c("norm")).alias("w"))


def cosine(a: DataFrame, b: DataFrame, left: str, right: str) -> DataFrame:
    """left, right, score: the pairs that share a feature, by an equality join on it."""
    dots = a.select(left, "feature", c("w").alias("wa")).join(b.select(right, "feature", c("w").alias("wb")), "feature").groupBy(left, right).agg(F.sum(c("wa") * c("wb")).alias("dot"))
    na, nb = norms(a, left).withColumnRenamed("norm", "na"), norms(b, right).withColumnRenamed("norm", "nb")
    return dots.join(na, left).join(nb, right).select(left, right, (c("dot") / (c("na") * c("nb"))).alias("score"))


def euclidean(a: DataFrame, b: DataFrame, left: str, right: str) -> DataFrame:
    """left, right, dist of the pairs that share a feature: |a|^2 + |b|^2 - 2ab."""
    dots = a.select(left, "feature", c("w").alias("wa")).join(b.select(right, "feature", c("w").alias("wb")), "feature").groupBy(left, right).agg(F.sum(c("wa") * c("wb")).alias("dot"))
    na, nb = norms(a, left).withColumnRenamed("norm", "na"), norms(b, right).withColumnRenamed("norm", "nb")
    square = c("na") * c("na") + c("nb") * c("nb") - 2 * c("dot")
    return dots.join(na, left).join(nb, right).select(left, right, F.sqrt(F.greatest(square, F.lit(0.0))).alias("dist"))


def query_document(spark: SparkSession, text: str, key: str = "q", value: int = 0) -> DataFrame:
    """Postings of a virtual document that is made of a query's words."""
    return query_documents(spark.createDataFrame([(value, text)], f"{key} long, text string"), key)


def query_documents(queries: DataFrame, key: str = "q") -> DataFrame:
    """Postings of virtual documents, each made of the words of all rows of one query (key, text)."""
    return term_freq(queries, key=key)
