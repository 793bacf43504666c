"""Duplicate checks before and after a fetch, and near copies of documents."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions import urls
from ..functions.text import tokens
from ..session import cut

c = F.col
SALT = 32
#: Level -> key: the URL itself, the resource on its host, the size on its host.
LEVELS = {1: ("url_key",), 2: ("host", "resource"), 3: ("host", "n_bytes")}


def fingerprinted(pages: DataFrame, identity: str = "hash") -> DataFrame:
    """page_id, url_key, host, resource, n_bytes; www, m and blog of a name are one address."""
    host = F.regexp_replace(urls.host(c("url")), r"^(www|m|blog)\.", "")
    return pages.select(
        "page_id", urls.url_key(c("url"), identity).alias("url_key"), host.alias("host"),
        F.regexp_replace(urls.path(c("url")), r"(\.html|/)$", "").alias("resource"), F.length("html").cast("long").alias("n_bytes"),
    )


def deduplicate(candidates: DataFrame, visited: DataFrame | None, level: int = 3) -> DataFrame:
    """Candidates that no visited page equals at any level up to `level`; of equal candidates the lowest page_id stays.

    The cheapest test comes first, so later joins see less.
    """
    left = candidates
    for n in range(1, level + 1):
        keys = list(LEVELS[n])
        if visited is not None:
            left = left.join(visited.select(*keys).distinct(), keys, "left_anti")
        left = left.withColumn("r", F.row_number().over(W.partitionBy(*keys).orderBy("page_id"))).where("r = 1").drop("r")
    return left


# What a type may weigh at most.
MIME_RULES = [("text/html", True, 6_000), ("text/plain", True, 20_000), ("video/mpeg", False, 0)]


def type_ok(pages: DataFrame, rules: DataFrame, declared: str = "declared", actual: str = "n_bytes") -> DataFrame:
    """Pages of an allowed type whose declared and real size keep the type's ceiling. pages (…, mime, declared, n_bytes)."""
    size = F.greatest(F.coalesce(c(declared), F.lit(0)), c(actual))
    return pages.join(F.broadcast(rules), "mime").where(c("allowed") & (size <= c("max_bytes"))).drop("allowed", "max_bytes")


def _shingle_sets(docs: DataFrame, words: int, text: str) -> DataFrame:
    """doc_id, s: the sorted set of hashes of word shingles of every document that has words."""
    base = docs.select("doc_id", tokens(c(text)).alias("ws"))
    shingles = F.transform(F.sequence(F.lit(1), F.greatest(F.size("ws") - words + 1, F.lit(1))), lambda i: F.xxhash64(F.array_join(F.slice(c("ws"), i, words), " ")))
    return base.where(F.size("ws") > 0).select("doc_id", F.array_sort(F.array_distinct(shingles)).alias("s"))


def copy_classes(docs: DataFrame, words: int = 5, text: str = "text") -> DataFrame:
    """doc_id, class_id: documents of one set of shingles are one class, named by its least doc_id.

    A class is known by 128 bits of hash of its set; the members of a large class meet its name under SALT keys.
    """
    keyed = _shingle_sets(docs, words, text).select("doc_id", F.xxhash64("s").alias("k1"), F.md5(F.array_join("s", ",")).alias("k2"))
    named = keyed.groupBy("k1", "k2").agg(F.min("doc_id").alias("class_id")).withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALT - 1))))
    return keyed.withColumn("salt", F.pmod(F.xxhash64("doc_id"), F.lit(SALT)).cast("int")).join(named, ["k1", "k2", "salt"]).select("doc_id", "class_id")


def _by_rarest(classes: DataFrame, similarity: float) -> DataFrame:
    """a < b: all pairs that can be this similar.

    With shingles in one order, two sets of n and m that share at least similarity * n shingles share one of the first
    n - ceil(similarity * n) + 1 and m - ceil(similarity * m) + 1. Rarest first keeps the join small.
    """
    each = classes.select("doc_id", F.explode("s").alias("h"))
    each = cut(each)
    ranked = each.join(each.groupBy("h").agg(F.count(F.lit(1)).alias("n")).where("n > 1"), "h", "left")
    # shingles of one document come first and pair nothing
    sets = ranked.groupBy("doc_id").agg(F.count(F.lit(1)).alias("size"), F.count_if(c("n").isNull()).alias("alone"), F.array_sort(F.collect_list(F.when(c("n").isNotNull(), F.struct("n", "h")))).alias("shared"))
    first = (c("size") - F.ceil(c("size") * similarity - 1e-6) + 1 - c("alone")).cast("int")
    listed = cut(sets.where(first > 0).select("doc_id", "size", F.explode(F.slice("shared", F.lit(1), first)).alias("x")).select("doc_id", "size", c("x.h").alias("h")))
    a, b = (listed.select(c("doc_id").alias(x), c("size").alias(f"size_{x}"), "h") for x in ("a", "b"))
    alike = F.least("size_a", "size_b") >= F.greatest("size_a", "size_b") * similarity - 1e-6
    return a.join(b, "h").where((c("a") < c("b")) & alike).select("a", "b")


def minhash_copies(docs: DataFrame, words: int = 5, similarity: float = 0.8, bands: int = 16, rows: int = 4, text: str = "text") -> DataFrame:
    """a, b, similarity: documents whose sets of word shingles are this similar, found by MinHash bands and by their rarest
    shingles, which miss none, and verified.

    Exact copies are one class before bands are made, so a large group of copies costs one row; copy_classes has its
    members. Minima of a 64-bit hash
    under different multipliers stand for permutations.
    """
    classes = cut(_shingle_sets(docs, words, text).groupBy("s").agg(F.min("doc_id").alias("doc_id")))
    n = bands * rows
    odd = [(2 * i + 1) * 0x9E3779B97F4A7C15 % (1 << 64) for i in range(n)]
    signed = [x - (1 << 64) if x >= 1 << 63 else x for x in odd]

    def least(m: int):
        return F.array_min(F.transform("s", lambda h: F.xxhash64(h.bitwiseXOR(F.lit(m)))))

    signed_bands = F.array(*[F.struct(F.lit(i).alias("band"), F.xxhash64(*[least(m) for m in signed[i * rows : (i + 1) * rows]]).alias("key")) for i in range(bands)])
    keyed = cut(classes.select("doc_id", F.explode(signed_bands).alias("x")).select("doc_id", "x.band", "x.key"))
    # only keys of several documents are joined
    keyed = keyed.join(keyed.groupBy("band", "key").count().where("count > 1").select("band", "key"), ["band", "key"])
    a, b = keyed.withColumnRenamed("doc_id", "a"), keyed.withColumnRenamed("doc_id", "b")
    pairs = a.join(b, ["band", "key"]).where("a < b").select("a", "b").unionByName(_by_rarest(classes, similarity)).distinct()
    sa, sb = classes.select(c("doc_id").alias("a"), c("s").alias("sa")), classes.select(c("doc_id").alias("b"), c("s").alias("sb"))
    both = pairs.join(sa, "a").join(sb, "b")
    shared = F.size(F.array_intersect("sa", "sb"))
    return both.select("a", "b", (shared / (F.size("sa") + F.size("sb") - shared)).alias("similarity")).where(c("similarity") >= similarity)
