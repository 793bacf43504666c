"""Page keys and the link graphs that the given tables hold.

A word of a title, a line of a text or a directory links what shares it. Words in more than `limit` titles link nothing, which is
part of the title graph's definition. A line in more than `most` documents links them all to the least of them and back, so it
connects what its pairs would connect in two links a document. `line_classes` holds every shared line as a class of its documents.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import htmlparse, urls
from ..functions.text import tokens
from ..session import cut

TITLE_LIMIT = 25
LINE_MOST = 50
LINE_CHARS = 20
LINE_SALT = 32


def page_keys(pages: DataFrame) -> DataFrame:
    """page_id, host, lang, doc_id, path, h1; the path names a document and its language."""
    path = urls.path(F.col("url"))
    return pages.select(
        "page_id", urls.host(F.col("url")).alias("host"), F.regexp_extract(path, r"^/([a-z]+)/([0-9]+)", 1).alias("lang"),
        F.regexp_extract(path, r"^/([a-z]+)/([0-9]{1,18})", 2).try_cast("long").alias("doc_id"), path.alias("path"), htmlparse.title(F.col("html")).alias("h1"),
    )


def raw_links(pages: DataFrame) -> DataFrame:
    return htmlparse.extract_links(pages).select("page_id", "href", "anchor")


def nav_links(pages: DataFrame) -> DataFrame:
    """page_id and its virtual target host + href."""
    keys = page_keys(pages).select("page_id", "host")
    return raw_links(pages).join(keys, "page_id").select("page_id", F.concat("host", "href").alias("target"))


def title_links(pages: DataFrame, limit: int = TITLE_LIMIT) -> DataFrame:
    words = page_keys(pages).select(F.col("page_id").alias("dst"), F.explode(F.array_distinct(tokens(F.col("h1")))).alias("word"))
    rare = words.groupBy("word").count().where(F.col("count") <= limit).select("word")
    links = raw_links(pages).select(F.col("page_id").alias("src"), F.lower("anchor").alias("word")).distinct()
    return links.join(words.join(rare, "word"), "word").where("src <> dst").select("src", "dst").distinct()


def copy_links(docs: DataFrame, least_chars: int = LINE_CHARS, most: int = LINE_MOST) -> DataFrame:
    """src, dst: documents that share a line, each with each other, or with the least of them where over `most` share it.

    Null texts share nothing, and repeated rows of a document are one.
    """
    lines = docs.select("doc_id", F.explode(F.split("text", "\n")).alias("line")).select("doc_id", F.trim("line").alias("line")).where(F.length("line") >= least_chars)
    lines = lines.select("doc_id", F.xxhash64("line").alias("h1"), F.crc32(F.encode("line", "utf-8")).alias("h2")).distinct()
    shared = lines.groupBy("h1", "h2").agg(F.count(F.lit(1)).alias("n"), F.min("doc_id").alias("least")).where("n > 1")
    kept = lines.join(shared.where(F.col("n") <= most).select("h1", "h2"), ["h1", "h2"])
    a, b = kept.withColumnRenamed("doc_id", "src"), kept.withColumnRenamed("doc_id", "dst")
    pairs = a.join(b, ["h1", "h2"]).select("src", "dst")
    # the documents of a common line meet its least one under LINE_SALT keys
    common = shared.where(F.col("n") > most).select("h1", "h2", "least", F.explode(F.sequence(F.lit(0), F.lit(LINE_SALT - 1))).alias("salt"))
    dealt = lines.withColumn("salt", F.pmod(F.xxhash64("doc_id"), F.lit(LINE_SALT)).cast("int"))
    ways = F.array(F.struct(F.col("doc_id").alias("src"), F.col("least").alias("dst")), F.struct(F.col("least").alias("src"), F.col("doc_id").alias("dst")))
    star = dealt.join(common, ["h1", "h2", "salt"]).select(F.explode(ways).alias("x")).select("x.src", "x.dst")
    return pairs.unionByName(star).where("src <> dst").distinct()


def line_classes(docs: DataFrame, least_chars: int = LINE_CHARS) -> DataFrame:
    """line (its MD5), doc_id, least_doc, n_docs: the members of every line that documents share, however many they are.

    Two documents share a line exactly if they are members of one class; (doc_id, least_doc) are star links that connect
    a class in as many rows as it has members.
    """
    lines = docs.select("doc_id", F.explode(F.split("text", "\n")).alias("line")).select("doc_id", F.trim("line").alias("line")).where(F.length("line") >= least_chars)
    lines = lines.select(F.md5(F.encode("line", "utf-8")).alias("line"), "doc_id").distinct()
    shared = lines.groupBy("line").agg(F.min("doc_id").alias("least_doc"), F.count(F.lit(1)).alias("n_docs")).where("n_docs > 1")
    # the members of a common line meet its class under LINE_SALT keys
    salted = shared.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(LINE_SALT - 1))))
    dealt = lines.withColumn("salt", F.pmod(F.xxhash64("doc_id"), F.lit(LINE_SALT)).cast("int"))
    return dealt.join(salted, ["line", "salt"]).select("line", "doc_id", "least_doc", "n_docs")


def line_components(docs: DataFrame, least_chars: int = LINE_CHARS) -> DataFrame:
    """doc_id, class_id, n_links of every document: the least document that shared lines lead to, itself included, and how often it
    shares a line with another document. No pair is built, however many documents have a line."""
    from ..llm.graph import components

    members = cut(line_classes(docs, least_chars))
    classes = components(members.select("doc_id", "least_doc"), "doc_id", "least_doc").select(F.col("node").alias("doc_id"), F.col("component").alias("class_id"))
    links = members.groupBy("doc_id").agg(F.sum(F.col("n_docs") - 1).alias("n_links"))
    every = docs.select("doc_id").distinct().join(classes, "doc_id", "left").join(links, "doc_id", "left")
    return every.select("doc_id", F.coalesce("class_id", "doc_id").alias("class_id"), F.coalesce("n_links", F.lit(0).cast("long")).alias("n_links"))


def lifted(links: DataFrame, keys: DataFrame) -> DataFrame:
    """Document links as page links."""
    a = keys.select(F.col("doc_id").alias("src"), F.col("page_id").alias("a"))
    b = keys.select(F.col("doc_id").alias("dst"), F.col("page_id").alias("b"))
    return links.join(a, "src").join(b, "dst").select(F.col("a").alias("src"), F.col("b").alias("dst")).where("src <> dst").distinct()


def dir_links(pages: DataFrame) -> DataFrame:
    """Pages of the same host under the directory that a link names: an equality join on (host, directory)."""
    keys = page_keys(pages)
    under = keys.select(F.col("page_id").alias("dst"), "host", F.explode(urls.prefixes(F.col("path"))).alias("folder"))
    named = raw_links(pages).join(keys.select("page_id", "host"), "page_id").select(F.col("page_id").alias("src"), "host", F.concat(F.regexp_replace(F.lower("href"), "/+$", ""), F.lit("/")).alias("folder")).distinct()
    return named.join(under, ["host", "folder"]).where("src <> dst").select("src", "dst").distinct()


def web(pages: DataFrame, docs: DataFrame, limit: int = TITLE_LIMIT, with_dirs: bool = True) -> DataFrame:
    """The crawl graph: title, copy and directory links between pages."""
    out = title_links(pages, limit).unionByName(lifted(copy_links(docs), page_keys(pages)))
    return (out.unionByName(dir_links(pages)) if with_dirs else out).distinct()


def trade_links(t) -> DataFrame:
    """topic (part type), src (customer), dst (part): who ordered what."""
    lines = t("lineitem").select(F.col("l_orderkey").alias("o_orderkey"), F.col("l_partkey").alias("dst"))
    orders = t("orders").select("o_orderkey", F.col("o_custkey").alias("src"))
    parts = t("part").select(F.col("p_partkey").alias("dst"), F.col("p_type").alias("topic"))
    return lines.join(orders, "o_orderkey").join(parts, "dst").select("topic", "src", "dst").distinct()
