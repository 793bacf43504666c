"""What the methods are compared with: other classifiers, plain search, plain crawls, plain link authority."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..session import cut
from .ranking import global_rank

c = F.col


def naive_bayes(postings: DataFrame, training: DataFrame) -> DataFrame:
    """doc_id, topic, logp: multinomial with add-one smoothing over the training vocabulary; training (topic, doc_id)."""
    counts = postings.join(training, "doc_id").groupBy("topic", "term").agg(F.sum("tf").alias("n"))
    counts = cut(counts)
    vocabulary = counts.select("term").distinct().count()
    total = counts.groupBy("topic").agg(F.sum("n").alias("total"))
    docs_per = training.groupBy("topic").agg(F.count_distinct("doc_id").alias("d"))
    all_docs = docs_per.agg(F.sum("d").alias("all"))
    prior = F.broadcast(docs_per.crossJoin(F.broadcast(all_docs)).join(total, "topic").select("topic", F.log(c("d") / c("all")).alias("prior"), F.log(1 / (c("total") + vocabulary)).alias("unseen"), (c("total") + vocabulary).alias("z")))
    known = postings.join(counts.select("term").distinct(), "term", "left_semi")
    # every known term has the unseen share under every topic; seen ones add what lies above it
    sizes = known.groupBy("doc_id").agg(F.sum("tf").alias("size"))
    seen = known.join(counts.join(prior, "topic"), "term").groupBy("doc_id", "topic").agg(F.sum(c("tf") * (F.log((c("n") + 1) / c("z")) - c("unseen"))).alias("more"))
    every = sizes.crossJoin(prior)
    return every.join(seen, ["doc_id", "topic"], "left").select("doc_id", "topic", (c("prior") + c("size") * c("unseen") + F.coalesce("more", F.lit(0.0))).alias("logp"))


def best_topic(scores: DataFrame, value: str = "logp") -> DataFrame:
    w = W.partitionBy("doc_id").orderBy(F.round(value, 6).desc(), "topic")
    return scores.withColumn("r", F.row_number().over(w)).where("r = 1").select("doc_id", "topic")


def max_entropy(vectors: DataFrame, training: DataFrame, features: DataFrame, max_iter: int = 50, reg: float = 0.01) -> DataFrame:
    """doc_id, topic: multinomial logistic regression over the selected features."""
    import numpy as np
    from pyspark.ml.classification import LogisticRegression
    from pyspark.ml.linalg import SparseVector, VectorUDT
    from pyspark.sql.types import LongType, StructField, StructType

    spark = vectors.sparkSession
    names = [r[0] for r in features.select("term").distinct().orderBy("term").collect()]
    at = F.broadcast(spark.createDataFrame([(f, i) for i, f in enumerate(names)], "feature string, i int"))
    topics = [r[0] for r in training.select("topic").distinct().orderBy("topic").collect()]
    numbered = F.broadcast(spark.createDataFrame([(x, float(i)) for i, x in enumerate(topics)], "topic string, label double"))
    # only the training documents become vectors, and these are sparse; all documents are scored by the model's coefficients
    known = vectors.join(at, "feature").select("doc_id", "i", "w")
    mine = known.join(F.broadcast(training.select("doc_id").distinct()), "doc_id", "left_semi").groupBy("doc_id").agg(F.array_sort(F.collect_list(F.struct("i", "w"))).alias("v"))
    schema, width = StructType([StructField("doc_id", LongType()), StructField("features", VectorUDT())]), len(names)
    sparse = spark.createDataFrame(mine.rdd.map(lambda r: (r.doc_id, SparseVector(width, [x.i for x in r.v], [x.w for x in r.v]))), schema)
    fit = LogisticRegression(maxIter=max_iter, regParam=reg, family="multinomial").fit(cut(sparse.join(training.join(numbered, "topic"), "doc_id")))
    matrix, bias = fit.coefficientMatrix.toArray(), fit.interceptVector.toArray()  # topics x features
    model = spark.createDataFrame([(f, np.asarray(matrix[:, i]).tolist()) for i, f in enumerate(names)], "feature string, by_topic array<double>")
    sums = [F.sum(c("w") * F.get("by_topic", F.lit(k))).alias(f"s{k}") for k in range(len(topics))]
    scores = vectors.join(F.broadcast(model), "feature").groupBy("doc_id").agg(*sums)
    # the first of equal topics, as the library takes it
    each = F.array(*(F.struct((-(c(f"s{k}") + float(bias[k]))).alias("less"), F.lit(k).alias("k"), F.lit(x).alias("topic")) for k, x in enumerate(topics)))
    return scores.select("doc_id", F.array_min(each)["topic"].alias("topic"))


def keyword_top(vectors: DataFrame, query: DataFrame, n: int = 10) -> DataFrame:
    """The top n of a precomputed index for a keyword query: cosine over the query's terms. query: (feature, w)."""
    from .weights import cosine

    hits = cosine(query.withColumn("q", F.lit(0)), vectors, "q", "doc_id").select("doc_id", F.round("score", 6).alias("score"))
    top = hits.orderBy(c("score").desc(), "doc_id").limit(n)
    return top.withColumn("rank", F.row_number().over(W.orderBy(c("score").desc(), "doc_id")).cast("long"))  # n rows


def crawl_unfocused(links: DataFrame, seeds: DataFrame, max_depth: int) -> DataFrame:
    """node, depth: breadth first, everything is followed."""
    seen = cut(seeds.select("node").distinct().withColumn("depth", F.lit(0)))
    front = seen
    for depth in range(1, max_depth + 1):
        front = cut(front.join(links, front.node == links.src).select(c("dst").alias("node")).distinct().join(seen, "node", "left_anti").withColumn("depth", F.lit(depth)))
        if front.isEmpty():
            break
        seen = cut(seen.unionByName(front))
    return seen


def vicinity(links: DataFrame, seeds: DataFrame, hops: int = 2) -> DataFrame:
    """Pages that a person would open around the seeds: links both ways."""
    both = links.select(c("src").alias("a"), c("dst").alias("b")).unionByName(links.select(c("dst").alias("a"), c("src").alias("b"))).distinct()
    seen = seeds.select("node").distinct()
    for _ in range(hops):
        seen = cut(seen.unionByName(seen.join(both, seen.node == c("a")).select(c("b").alias("node"))).distinct())
    return seen


def authority_list(keys: DataFrame) -> DataFrame:
    """host, lang, prefix, n_pub, rank: the yardstick, (host, language) directories by their pages."""
    n = keys.groupBy("host", "lang").agg(F.count(F.lit(1)).alias("n_pub")).withColumn("prefix", F.concat("host", F.lit("/"), "lang", F.lit("/")))
    return global_rank(n, [c("n_pub").desc(), c("prefix")])


def global_authority(links: DataFrame, kind: str = "indegree", iters: int = 10, damping: float = 0.85) -> DataFrame:
    """node, score without a query: in-degree, or a damped random walk (dangling mass is spread evenly)."""
    links = cut(links.where("src <> dst").distinct())
    if kind == "indegree":
        return links.groupBy(c("dst").alias("node")).agg(F.count(F.lit(1)).cast("double").alias("score"))
    nodes = cut(links.select(c("src").alias("node")).unionByName(links.select(c("dst").alias("node"))).distinct())
    n = nodes.count()
    out = links.groupBy("src").agg(F.count(F.lit(1)).alias("deg"))
    weighted = cut(links.join(out, "src"))
    score = nodes.withColumn("score", F.lit(1.0 / n))
    for _ in range(iters):
        got = weighted.join(score, weighted.src == score.node).groupBy("dst").agg(F.sum(c("score") / c("deg")).alias("x"))
        spread = cut(nodes.join(got, nodes.node == got.dst, "left").select("node", F.coalesce("x", F.lit(0.0)).alias("x")))
        lost = 1.0 - (spread.agg(F.sum("x")).first()[0] or 0.0)
        score = spread.select("node", ((1 - damping) / n + damping * (c("x") + lost / n)).alias("score"))
    return score
