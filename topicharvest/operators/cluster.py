"""Sub-classes of a class: K-means, the number of clusters by entropy, labels by characteristic terms. points: (id, v array<double>)."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..session import cut
from .features import mutual_information, select_features

c = F.col


def _nearest(points: DataFrame, centres: list[list[float]]) -> DataFrame:
    """The nearest centre of each point (the first of equals); the centres are k rows and travel inside the plan."""
    table = F.array(*[F.array(*[F.lit(float(x)) for x in v]) for v in centres])
    square = F.transform(table, lambda m: F.round(F.aggregate(F.zip_with("v", m, lambda a, b: (a - b) * (a - b)), F.lit(0.0), lambda s, x: s + x), 9))
    return points.withColumn("d", square).select("id", "v", (F.array_position("d", F.array_min("d")) - 1).cast("int").alias("cluster"))


def kmeans(points: DataFrame, k: int, iters: int = 10, engine: str = "plain") -> DataFrame:
    """id, cluster. plain: Lloyd's steps from the k lowest ids; an empty cluster keeps its centre. mllib: the library's."""
    if engine == "mllib":
        from pyspark.ml.clustering import KMeans
        from pyspark.ml.functions import array_to_vector

        data = cut(points.select("id", array_to_vector("v").alias("features")))
        return KMeans(k=k, maxIter=iters, seed=1).fit(data).transform(data).select("id", c("prediction").alias("cluster"))
    points = cut(points)
    centres = [list(r.v) for r in points.orderBy("id").limit(k).collect()]
    for _ in range(iters):
        means = _nearest(points, centres).select("cluster", F.posexplode("v").alias("at", "x")).groupBy("cluster", "at").agg(F.avg("x").alias("m"))
        for r in means.collect():  # k x width numbers
            centres[r.cluster][r["at"]] = r.m
    return _nearest(points, centres).select("id", "cluster")


def impurity(clusters: DataFrame, labels: DataFrame) -> DataFrame:
    """impurity: the entropy of labels (id, label, weight) inside clusters, weighted by the clusters' sizes."""
    n = clusters.join(labels, "id").groupBy("cluster", "label").agg(F.sum("weight").alias("n"))
    per = n.groupBy("cluster").agg(F.sum("n").alias("z"))
    h = n.join(per, "cluster").groupBy("cluster").agg(F.sum(-(c("n") / c("z")) * F.log(c("n") / c("z"))).alias("h"))
    sizes = clusters.groupBy("cluster").agg(F.count(F.lit(1)).alias("size"))
    return h.join(sizes, "cluster").agg((F.sum(c("size") * c("h")) / F.sum("size")).alias("impurity"))


def choose_k(points: DataFrame, labels: DataFrame, ks: tuple[int, ...] = (2, 3, 4, 5, 6), iters: int = 5) -> DataFrame:
    """k, impurity, chosen: the smallest k of least impurity."""
    out = None
    for k in ks:
        one = impurity(kmeans(points, k, iters), labels).withColumn("k", F.lit(k))
        out = one if out is None else out.unionByName(one)
    out = cut(out.select("k", F.round("impurity", 6).alias("impurity")))
    best = out.agg(F.min(F.struct("impurity", "k")).alias("b")).select(c("b.k").alias("best"))
    return out.crossJoin(F.broadcast(best)).select("k", "impurity", (c("k") == c("best")).alias("chosen"))


def label_clusters(clusters: DataFrame, postings: DataFrame, n: int = 5) -> DataFrame:
    """cluster, terms: the n most characteristic terms of each cluster against the others."""
    training = clusters.select(F.lit("cluster").alias("parent"), c("cluster").cast("string").alias("topic"), c("id").alias("doc_id"))
    top = select_features(mutual_information(postings, training), n, pre=500)
    ordered = F.transform(F.array_sort(F.collect_list(F.struct("rank", "term"))), lambda x: x["term"])
    return top.groupBy(c("topic").cast("int").alias("cluster")).agg(F.array_join(ordered, " ").alias("terms"))


SAMPLE = 2_000
#: Queries that workers hold at a time; more of them take as many passes over the points.
QUERY_BLOCK = 2_048


@dataclass(frozen=True)
class _Lines:
    """Projections of an index: one line a table, cut into buckets of one length."""

    a: np.ndarray
    shift: np.ndarray
    length: float

    def buckets(self, v: np.ndarray) -> np.ndarray:
        return np.floor(v @ self.a.T / self.length + self.shift)


def _met(lines: _Lines | None, q: np.ndarray, v: np.ndarray) -> np.ndarray:
    """queries x points: whether they share a bucket in some table; all do without an index."""
    if lines is None:
        return np.ones((len(q), len(v)), dtype=bool)
    out = np.zeros((len(q), len(v)), dtype=bool)
    mine, theirs = lines.buckets(q), lines.buckets(v)
    for t in range(mine.shape[1]):
        for b in np.unique(mine[:, t]):
            out[np.ix_(mine[:, t] == b, theirs[:, t] == b)] = True
    return out


def _best_of(points: DataFrame, queries: DataFrame, k: int, lines: _Lines | None = None) -> DataFrame:
    """query, compared, best (array of dist, id): each task keeps the k nearest that its points have for a query, so no pair is shuffled."""
    import pyarrow as pa

    spark = points.sparkSession
    kind = "query long, n long, best array<struct<dist: double, id: long>>"

    def one(block: list) -> DataFrame:
        held = spark.sparkContext.broadcast((np.array([r[0] for r in block]), np.array([r[1] for r in block], dtype=float), lines))

        def run(batches):
            names, q, index = held.value
            n = np.zeros(len(names), dtype=np.int64)
            near = [(np.empty(0), np.empty(0, dtype=np.int64)) for _ in names]
            for b in batches:
                if not b.num_rows:
                    continue
                ids = b.column(0).to_numpy(zero_copy_only=False)
                v = b.column(1).flatten().to_numpy(zero_copy_only=False).reshape(len(ids), -1)
                met = _met(index, q, v) & (names[:, None] != ids[None, :])
                n += met.sum(1)
                for i, row in enumerate(met):
                    some = np.flatnonzero(row)
                    dist = np.concatenate([near[i][0], np.sqrt(((v[some] - q[i]) ** 2).sum(1))])
                    who = np.concatenate([near[i][1], ids[some]])
                    if len(who) > k:
                        least = np.flatnonzero(dist <= np.partition(dist, k - 1)[k - 1])
                        least = least[np.lexsort((who[least], dist[least]))][:k]
                        dist, who = dist[least], who[least]
                    near[i] = dist, who
            best = [[{"dist": float(d), "id": int(w)} for d, w in zip(*x, strict=True)] for x in near]
            yield pa.RecordBatch.from_arrays([pa.array(names, pa.int64()), pa.array(n), pa.array(best, pa.list_(pa.struct([("dist", pa.float64()), ("id", pa.int64())])))], names=["query", "n", "best"])

        each = points.select("id", "v").mapInArrow(run, kind)
        return cut(each.groupBy("query").agg(F.sum("n").alias("compared"), F.slice(F.array_sort(F.flatten(F.collect_list("best"))), 1, k).alias("best")))

    out, block = spark.createDataFrame([], kind.replace("n long", "compared long")), []
    for r in queries.select("id", "v").toLocalIterator():
        block.append(r)
        if len(block) == QUERY_BLOCK:
            out, block = out.unionByName(one(block)), []
    return out.unionByName(one(block)) if block else out


def nearest_by_lsh(points: DataFrame, queries: DataFrame, k: int = 10, tables: int = 6, seed: int = 3) -> DataFrame:
    """query, id, dist, compared: the k nearest points of each query among those that share a bucket with it in some table.

    A table cuts the line of one random projection into buckets. Their length is twice the distance that the queries' k nearest have within
    at most SAMPLE points (the lowest hashes of the ids), which is no less than in all points; every point is listed in every table. A neighbour
    at half a bucket's length shares a table's bucket with a chance of about 0.6. Points without a vector have no neighbours.
    """
    return _by_lsh(points, queries, k, tables, seed).select("query", F.explode("best").alias("x"), "compared").select("query", "x.id", "x.dist", "compared")


def _by_lsh(points: DataFrame, queries: DataFrame, k: int, tables: int = 6, seed: int = 3) -> DataFrame:
    points, queries = points.where("v is not null"), queries.where("v is not null")
    one = points.first()
    if one is None:
        return _best_of(points, queries, k)
    rng = np.random.default_rng(seed)
    sample = cut(points.orderBy(F.xxhash64("id"), "id").limit(SAMPLE))
    far = _best_of(sample, queries, k).select(F.try_element_at("best", F.lit(-1))["dist"].alias("d")).where("d is not null").agg(F.avg("d")).first()[0] or 1.0
    drawn = [(rng.normal(size=len(one.v)), float(rng.random())) for _ in range(tables)]
    return _best_of(points, queries, k, _Lines(np.array([a for a, _ in drawn]), np.array([s for _, s in drawn]), 2 * far))


def lsh_recall(points: DataFrame, k: int = 10) -> DataFrame:
    """query, compared, recall: points whose id divides by 100 against all points, beside the exact k nearest."""
    points = cut(points.where("v is not null"))
    queries = cut(points.where(c("id") % 100 == 0))
    exact = _best_of(points, queries, k).where(F.size("best") > 0).select("query", c("best.id").alias("exact"))
    found = _by_lsh(points, queries, k).select("query", "compared", c("best.id").alias("found"))
    recall = F.size(F.array_intersect("exact", "found")) / F.size("exact")
    return exact.join(found, "query").select("query", "compared", recall.alias("recall"))
