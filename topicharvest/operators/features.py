"""Feature ranking per topic among its siblings, and the feature spaces.

training: rows (parent, topic, doc_id). Features are strings with the name of their space in front: t: p: n: a: s:
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.text import anchor_terms, tokens
from ..session import BROADCAST_KEYS, kept, small

c = F.col
PRESELECT, SELECT = 5000, 2000


def mutual_information(postings: DataFrame, training: DataFrame, event: str = "document") -> DataFrame:
    """parent, topic, term, n_xv, tf, mi. Sibling totals come from a window over the counts, not from a join of all pairs."""
    if event not in ("document", "occurrence"):
        raise ValueError(event)
    cells = postings.join(training, "doc_id").groupBy("parent", "topic", "term").agg(F.count(F.lit(1)).alias("docs"), F.sum("tf").alias("tf"))
    return _information(cells, training, event)


def _information(cells: DataFrame, training: DataFrame, event: str = "document") -> DataFrame:
    """The same from counts (parent, topic, term, docs, tf)."""
    cells = cells.withColumn("n_xv", c("docs") if event == "document" else c("tf"))
    if event == "document":
        sizes = training.groupBy("parent", "topic").agg(F.count_distinct("doc_id").alias("n_v"))
    else:
        sizes = cells.groupBy("parent", "topic").agg(F.sum("tf").alias("n_v"))
    sizes = sizes.withColumn("n", F.sum("n_v").over(W.partitionBy("parent")))
    cells = cells.withColumn("n_x", F.sum("n_xv").over(W.partitionBy("parent", "term")))
    both = cells.join(F.broadcast(sizes), ["parent", "topic"])  # as many rows as topics
    share = c("n_xv") / c("n")
    return both.select("parent", "topic", "term", "n_xv", "tf", (share * F.log(c("n_xv") * c("n") / (c("n_x") * c("n_v")))).alias("mi"))


def preselect(mi: DataFrame, k: int | None = PRESELECT) -> DataFrame:
    """The k most frequent terms of each topic."""
    if k is None:
        return mi
    w = W.partitionBy("parent", "topic").orderBy(c("tf").desc(), "term")
    return mi.withColumn("r", F.row_number().over(w)).where(c("r") <= k).drop("r")


def select_features(mi: DataFrame, k: int | None = SELECT, by: str = "mi", pre: int | None = PRESELECT) -> DataFrame:
    """parent, topic, term, mi, rank: preselected by frequency, ranked by MI (or by frequency alone: by='tf')."""
    w = W.partitionBy("parent", "topic").orderBy(F.round(c(by), 12).desc(), "term")
    ranked = preselect(mi, pre).withColumn("rank", F.row_number().over(w).cast("long"))
    return (ranked if k is None else ranked.where(c("rank") <= k)).select("parent", "topic", "term", "mi", "rank")


def frequent_information(postings: DataFrame, training: DataFrame, k: int = PRESELECT, buckets: int = 1 << 20, more: int = 8) -> DataFrame:
    """mutual_information of every term that is among the k most frequent of a topic, and of some others, for spaces too large to be shuffled.

    Terms are dealt to buckets by hash; a bucket's sum is no less than the frequency of any of its terms. The fullest buckets of the topics
    are counted term by term, which gives a least frequency for the k best, and then all others whose sum reaches it.
    """
    own = postings.join(small(training, BROADCAST_KEYS), "doc_id").withColumn("bucket", F.pmod(F.xxhash64("term"), F.lit(buckets)).cast("int"))
    sums = kept(own.groupBy("parent", "topic", "bucket").agg(F.sum("tf").alias("s")))
    return _most_frequent(sums, lambda some: mutual_information(own.join(small(some, BROADCAST_KEYS), ["parent", "bucket"], "left_semi").select("doc_id", "term", "tf"), training), k, more)


def frequent_pairs(docs: DataFrame, training: DataFrame, k: int = PRESELECT, window: int = 5, buckets: int = 1 << 20, more: int = 8) -> DataFrame:
    """frequent_information of space_pairs(docs, window), docs (doc_id, ws) with the words in order: a task sums up its buckets and, of the
    buckets asked for, its pairs, so that neither pairs nor their names leave it one document at a time."""
    own = docs.join(small(training, BROADCAST_KEYS), "doc_id").select("parent", "topic", "ws")
    sums = own.mapInArrow(_bucket_kernel(window, buckets), "parent string, topic string, bucket int, s double")
    sums = kept(sums.groupBy("parent", "topic", "bucket").agg(F.sum("s").alias("s")))

    def counted(some):
        wanted = {}
        for parent, one in some.toPandas().groupby("parent"):  # a number for each bucket of a parent at most, kept as bits
            bits = np.zeros(buckets, dtype=bool)
            bits[one.bucket.to_numpy()] = True
            wanted[parent] = np.packbits(bits)
        held = docs.sparkSession.sparkContext.broadcast(wanted)
        cells = own.mapInArrow(_cell_kernel(window, buckets, held), "parent string, topic string, term string, docs long, tf double")
        return _information(cells.groupBy("parent", "topic", "term").agg(F.sum("docs").alias("docs"), F.sum("tf").alias("tf")), training)

    return _most_frequent(sums, counted, k, more)


def _most_frequent(sums: DataFrame, counted, k: int, more: int) -> DataFrame:
    """counted(buckets) of all buckets (parent, bucket) that the k most frequent terms of a topic can be in; sums (parent, topic, bucket, s)."""
    spark, sizes = sums.sparkSession, {}
    for r in sums.groupBy("parent", "topic", "s").count().collect():  # how many buckets have a sum: as many rows as there are different sums
        sizes.setdefault((r.parent, r.topic), []).append((r.s, r["count"]))
    first: dict = {}  # the sum from which a topic's buckets are wanted
    for key, each in sizes.items():
        sent = 0
        for s, n in sorted(each, reverse=True):
            if key in first and sent + n > more * k:
                break
            first[key], sent = s, sent + n
    least = None
    while True:
        at = F.broadcast(spark.createDataFrame([(*key, float(s)) for key, s in first.items()], "parent string, topic string, at double"))
        mi = kept(counted(kept(sums.join(at, ["parent", "topic"]).where(c("s") >= c("at")).select("parent", "bucket").distinct())))
        if least is not None:
            return mi
        # of a topic with fewer terms than k in its fullest buckets, all buckets are wanted
        best = mi.select("parent", "topic", "tf", F.row_number().over(W.partitionBy("parent", "topic").orderBy(c("tf").desc())).alias("r")).where(c("r") == k)
        least = {(r.parent, r.topic): r.tf for r in best.collect()}
        low = {key: min(s, least.get(key, 0)) for key, s in first.items()}
        if not any(low[key] <= s < first[key] for key, each in sizes.items() for s, _ in each):
            return mi
        first = low


def space_terms(postings: DataFrame) -> DataFrame:
    return postings.select("doc_id", F.concat(F.lit("t:"), "term").alias("feature"), c("tf").cast("double").alias("w"))


def space_pairs(docs: DataFrame, window: int | None = 5, features: DataFrame | None = None, text: str = "text", only: list[str] | None = None) -> DataFrame:
    """Unordered pairs of different words within `window` words; window=None: any two selected words of a document.

    Windowed pairs are made and counted inside the row (one row a document). Without a window the number of pairs grows with the square of a document's words,
    so `features` (column term) must say which words take part. docs may have the words (ws) instead of the text. only: the names of the pairs
    wanted, if not all; some others come too (those of the same bucket).
    """
    if window is None:
        if features is None:
            raise ValueError("all pairs need a list of words")
        words = docs.select("doc_id", F.explode(F.array_distinct(tokens(c(text)))).alias("term")).join(features.select("term").distinct(), "term")
        a, b = words.withColumnRenamed("term", "a"), words.withColumnRenamed("term", "b")
        return a.join(b, "doc_id").where("a < b").select("doc_id", F.concat(F.lit("p:"), "a", F.lit("_"), "b").alias("feature"), F.lit(1.0).alias("w"))
    key = docs.schema["doc_id"].dataType.simpleString()
    words = c("ws") if "ws" in docs.columns else tokens(c(text)).alias("ws")
    bits = None
    if only is not None:
        # words are letters alone, so that a name has one _
        ends = np.array([f.removeprefix("p:").split("_") for f in only], dtype=object).reshape(-1, 2)
        bits = np.zeros(1 << 22, dtype=bool)
        bits[_buckets(_hashes(ends[:, 0]), _hashes(ends[:, 1]), len(bits))] = True
        bits = docs.sparkSession.sparkContext.broadcast(np.packbits(bits))
    return docs.select("doc_id", words).mapInArrow(_pair_kernel(window, bits), f"doc_id {key}, feature string, w double")


def _hashes(words) -> np.ndarray:
    import pandas as pd

    return pd.util.hash_array(np.asarray(words, dtype=object), categorize=False)


def _buckets(x: np.ndarray, y: np.ndarray, buckets: int) -> np.ndarray:
    """Buckets of pairs of words from the words' hashes, the lesser word's first."""
    mixed = (x * np.uint64(0x9E3779B97F4A7C15) ^ y) * np.uint64(0xBF58476D1CE4E5B9)
    return ((mixed >> np.uint64(20)) % np.uint64(buckets)).astype(np.int64)


def _slices(batch, most: int):
    """(from, size) of parts of a batch with about `most` words each, none without a word."""
    import pyarrow.compute as pc

    size = pc.fill_null(pc.list_value_length(batch.column("ws")), 0).to_numpy(zero_copy_only=False)
    part = np.cumsum(size) // most
    cuts = [0, *(np.flatnonzero(np.diff(part)) + 1), len(size)]
    return [(i, j - i) for i, j in zip(cuts, cuts[1:], strict=False) if size[i:j].sum()]


def _near(lists, window: int):
    """(row, lesser, greater) of all pairs of different words at less than `window` places from each other, as numbers of the sorted words, and these."""
    import pyarrow.compute as pc

    size = pc.fill_null(pc.list_value_length(lists), 0).to_numpy(zero_copy_only=False)
    coded = lists.flatten().dictionary_encode()
    order = pc.sort_indices(coded.dictionary)
    place = np.empty(len(order), dtype=np.int64)
    place[order.to_numpy()] = np.arange(len(order))
    code, row = place[coded.indices.to_numpy(zero_copy_only=False)], np.repeat(np.arange(len(size)), size)
    parts = []
    for off in range(1, window):
        x, y = code[:-off], code[off:]
        some = (row[:-off] == row[off:]) & (x != y)
        parts.append((row[:-off][some], np.minimum(x, y)[some], np.maximum(x, y)[some]))
    return *(np.concatenate(p) for p in zip(*parts, strict=True)), coded.dictionary.take(order)


def _pair_names(names, x, y):
    import pyarrow.compute as pc

    return pc.binary_join_element_wise("p:", pc.binary_join_element_wise(names.take(x), names.take(y), "_"), "")


def _pair_kernel(window: int, bits=None, most: int = 500_000):
    """Pairs counted document by document, about `most` words at a time; bits: the buckets wanted."""

    def run(batches):
        import pyarrow as pa

        wanted = None if bits is None else np.unpackbits(bits.value).astype(bool)
        for b in batches:
            for i, n in _slices(b, most):
                row, x, y, names = _near(b.column("ws").slice(i, n), window)
                m = len(names)
                if wanted is not None:
                    h = _hashes(names.to_numpy(zero_copy_only=False))
                    some = wanted[_buckets(h[x], h[y], len(wanted))]
                    row, x, y = row[some], x[some], y[some]
                key, n_ = np.unique((row * m + x) * m + y, return_counts=True)
                yield pa.RecordBatch.from_arrays([b.column("doc_id").slice(i, n).take(pa.array(key // (m * m))), _pair_names(names, pa.array(key // m % m), pa.array(key % m)), pa.array(n_.astype(float))], names=["doc_id", "feature", "w"])

    return run


def _groups(batch, i: int, n: int, known: dict) -> np.ndarray:
    """The number of each row's (parent, topic), in the order in which they are met."""
    pairs = zip(batch.column("parent").slice(i, n).to_pylist(), batch.column("topic").slice(i, n).to_pylist(), strict=True)
    return np.array([known.setdefault(p, len(known)) for p in pairs], dtype=np.int64)


def _bucket_kernel(window: int, buckets: int, most: int = 500_000, hold: int = 4_000_000):
    """parent, topic, bucket, s: how many pairs of a task's documents fall into a bucket; sums are put together once there are `hold` of them."""

    def run(batches):
        import pyarrow as pa

        known, keys, sums, waiting = {}, [], [], 0

        def together():
            key, at = np.unique(np.concatenate(keys), return_inverse=True)
            return key, np.bincount(at, np.concatenate(sums), len(key))

        def out(key, s):
            groups = list(known)
            parents, topics = (pa.array([g[j] for g in groups], pa.string()) for j in (0, 1))
            for i in range(0, len(key), 1_000_000):
                g, part = pa.array(key[i : i + 1_000_000] // buckets), key[i : i + 1_000_000] % buckets
                yield pa.RecordBatch.from_arrays([parents.take(g), topics.take(g), pa.array(part.astype(np.int32)), pa.array(s[i : i + 1_000_000])], names=["parent", "topic", "bucket", "s"])

        for b in batches:
            for i, n in _slices(b, most):
                row, x, y, names = _near(b.column("ws").slice(i, n), window)
                h = _hashes(names.to_numpy(zero_copy_only=False))
                key, n_ = np.unique(_groups(b, i, n, known)[row] * buckets + _buckets(h[x], h[y], buckets), return_counts=True)
                keys.append(key)
                sums.append(n_.astype(float))
                waiting += len(key)
                if waiting > hold:
                    key, s = together()
                    if len(key) > hold // 2:
                        yield from out(key, s)
                        keys, sums, waiting = [], [], 0
                    else:
                        keys, sums, waiting = [key], [s], len(key)
        if keys:
            yield from out(*together())

    return run


def _cell_kernel(window: int, buckets: int, held, most: int = 500_000):
    """parent, topic, term, docs, tf of the pairs in the buckets asked for (bits by parent), summed over about `most` words."""

    def run(batches):
        import pyarrow as pa

        none = np.zeros(buckets, dtype=bool)
        bits = {p: np.unpackbits(b)[:buckets].astype(bool) for p, b in held.value.items()}
        for b in batches:
            for i, n in _slices(b, most):
                known: dict = {}
                row, x, y, names = _near(b.column("ws").slice(i, n), window)
                group, h, m = _groups(b, i, n, known), _hashes(names.to_numpy(zero_copy_only=False)), len(names)
                bucket, own, some = _buckets(h[x], h[y], buckets), group[row], np.zeros(len(row), dtype=bool)
                for (parent, _), g in known.items():
                    mine = own == g
                    some[mine] = bits.get(parent, none)[bucket[mine]]
                one, tf = np.unique((row[some] * m + x[some]) * m + y[some], return_counts=True)  # a document's pairs
                cell, at = np.unique(group[one // (m * m)] * (m * m) + one % (m * m), return_inverse=True)
                groups, g = list(known), pa.array(cell // (m * m))
                parents, topics = (pa.array([k[j] for k in groups], pa.string()).take(g) for j in (0, 1))
                docs = pa.array(np.bincount(at, minlength=len(cell)).astype(np.int64))
                yield pa.RecordBatch.from_arrays([parents, topics, _pair_names(names, pa.array(cell // m % m), pa.array(cell % m)), docs, pa.array(np.bincount(at, tf, len(cell)).astype(float))], names=["parent", "topic", "term", "docs", "tf"])

    return run


def space_neighbours(vectors: DataFrame, links: DataFrame, top: int = 50) -> DataFrame:
    """The most significant terms of each document's predecessors and successors, summed over them."""
    w = W.partitionBy("doc_id").orderBy(F.round("w", 9).desc(), "feature")
    best = vectors.withColumn("r", F.row_number().over(w)).where(c("r") <= top).select(c("doc_id").alias("other"), "feature", "w")
    both = links.select(c("src").alias("doc_id"), c("dst").alias("other")).unionByName(links.select(c("dst").alias("doc_id"), c("src").alias("other"))).distinct()
    return both.join(best, "other").groupBy("doc_id", F.concat(F.lit("n:"), "feature").alias("feature")).agg(F.sum("w").alias("w"))


def space_anchors(links: DataFrame, target: str = "dst", anchor: str = "anchor") -> DataFrame:
    """Anchor words of the links that point to a document."""
    return links.select(c(target).alias("doc_id"), F.explode(anchor_terms(c(anchor))).alias("t")).groupBy("doc_id", F.concat(F.lit("a:"), "t").alias("feature")).agg(F.count(F.lit(1)).cast("double").alias("w"))


# What the shape space counts.
SHAPES = (("upper", r"\p{Lu}"), ("digit", r"\d"), ("mark", r"[!?]"), ("symbol", r"[#$%&*|]"), ("line", r"\n"))


def space_shapes(docs: DataFrame, text: str = "text") -> DataFrame:
    """Counts of symbols, capitals, digits and lines per hundred characters, beside the words."""
    source = F.coalesce(c(text), F.lit(""))
    size = F.greatest(F.length(source), F.lit(1))
    rows = [F.struct(F.lit(f"s:{n}").alias("feature"), (F.length(F.regexp_replace(source, f"[^{p.strip('[]')}]+", "")) * 100.0 / size).alias("w")) for n, p in SHAPES]
    return docs.select("doc_id", F.explode(F.array(*rows)).alias("x")).select("doc_id", "x.feature", "x.w").where("w > 0")


def combine(*spaces: DataFrame) -> DataFrame:
    out = spaces[0]
    for s in spaces[1:]:
        out = out.unionByName(s)
    return out
