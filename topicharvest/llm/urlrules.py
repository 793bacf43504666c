"""URL filters: fixed host rules first, association rules for what they don't cover.

URLs become sets of tokens. FP-growth mines labelled URLs for token sets that go with either label. Every rule holds in MIN_COUNT
rows at least, whatever the number of labelled URLs. A rule that allows needs the confidence MIN_CONFIDENCE, and more than the
share that its label has among all URLs. A rule that blocks has to stand out: LIFT times the share of bad URLs among all, and
so far above it that labels dealt at random would give any such rule with a chance of at most ALPHA (a bound, over all token sets).
A rule goes if a part of it says the same with at least its confidence. A rule is found by its rarest token (inverted index)
and then compared whole; of the rules that fit a URL the most confident decides, of equals the one with more rows, then the one that blocks.

Labels: at most MAX_LABELLED rows, those of the smallest hash, train the rules (a documented bound).

Defined results: a null url or one without :// has an empty host and path, no rule and no tokens, and is allowed; repeated
rows stay repeated; without labels, or with one label alone, nothing is mined; null labels and null urls train nothing; other
columns are not read.
"""

from __future__ import annotations

import math

from pyspark.ml.fpm import FPGrowth
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import ascii_lower, cut

# Host, path, verdict.
RULES = (("net", "/", "block"), ("example.net", "/en/", "allow"), ("example.com", "/de/", "block"), ("org", "/fr/", "allow"))
MAX_LABELLED = 50_000
MIN_SUPPORT = 0.0  # a further bound as a share of rows, for callers
MIN_CONFIDENCE = 0.6
LIFT = 1.5
SALT = 16
HOT_ROWS, HOT_URLS = 1_000, 10_000
ALPHA = 0.01  # chance of any rule where labels are dealt at random
MIN_COUNT = 5  # rows that a rule must hold in, whatever the share
BROADCAST_RULES = 10_000
_RULES = "rule_tokens array<string>, index_token string, verdict string, n long, confidence double, lift double"
_BAD, _GOOD = "label=bad", "label=good"


def host_of(url):
    u = F.coalesce(url, F.lit(""))
    return ascii_lower(F.regexp_extract(u, r"(?s)^.*?://([^/?#]*)", 1))


def path_of(url):
    return F.regexp_extract(F.coalesce(url, F.lit("")), r"(?s)^.*?://[^/?#]*([^?#]*)", 1)


def rule_of(host, path, rules=RULES):
    """The longest rule that fits, as struct(rule, verdict), or null."""
    out = None
    for h, p, verdict in sorted(rules, key=lambda r: -len(r[0] + r[1])):
        fits = ((host == h) | host.endswith("." + h)) & path.startswith(p)
        value = F.struct(F.lit(h + p).alias("rule"), F.lit(verdict).alias("verdict"))
        out = F.when(fits, value) if out is None else out.when(fits, value)
    return out


def tokens_of(url):
    """Scheme, host and its parent domains, path segments, extension, query parameters and fragment, each marked by kind."""
    u = F.coalesce(url, F.lit(""))
    host, path = host_of(url), path_of(url)
    labels = F.split(host, r"\.")
    parents = F.transform(F.sequence(F.lit(1), F.greatest(F.size(labels), F.lit(1))), lambda i: F.concat(F.lit("host="), F.array_join(F.slice(labels, i, F.size(labels)), ".")))
    segments = F.transform(F.filter(F.split(path, "/"), lambda s: s != ""), lambda s: F.concat(F.lit("path="), s))
    query = F.transform(F.filter(F.split(F.regexp_extract(u, r"\?([^#]*)", 1), "&"), lambda s: s != ""), lambda s: F.concat(F.lit("query="), s))
    single = F.array(
        F.concat(F.lit("scheme="), ascii_lower(F.regexp_extract(u, r"^([A-Za-z][A-Za-z0-9+.-]*)://", 1))),
        F.concat(F.lit("ext="), F.regexp_extract(path, r"\.([A-Za-z0-9]+)$", 1)),
        F.concat(F.lit("fragment="), F.regexp_extract(u, r"#(.*)$", 1)),
    )
    whole = F.array_distinct(F.concat(parents, segments, query, single))
    return F.when(u.contains("://"), F.filter(whole, lambda t: ~t.endswith("="))).otherwise(F.array().cast("array<string>"))


def transactions(labelled: DataFrame, url: str = "url", bad: str = "bad", max_labelled: int = MAX_LABELLED) -> DataFrame:
    """items: the tokens and the label of each labelled URL."""
    kept = labelled.where(F.col(bad).isNotNull() & F.col(url).isNotNull()).select(url, F.col(bad).cast("boolean").alias("bad"))
    sample = kept.orderBy(F.xxhash64(url), url, "bad").limit(max_labelled)
    return sample.select(F.concat(tokens_of(F.col(url)), F.array(F.when(F.col("bad"), _BAD).otherwise(_GOOD))).alias("items"))


def mine(labelled: DataFrame, url: str = "url", bad: str = "bad", min_support: float = MIN_SUPPORT, min_confidence: float = MIN_CONFIDENCE, min_count: int = MIN_COUNT, max_labelled: int = MAX_LABELLED, lift: float = LIFT, alpha: float = ALPHA) -> DataFrame:
    """rule_tokens, index_token (the rarest), verdict, n (rows that hold the tokens), confidence, lift of the rules kept."""
    spark = labelled.sparkSession
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    sample = cut(transactions(labelled, url, bad, max_labelled).repartition(parts))
    rows, n_bad = sample.agg(F.count(F.lit(1)), F.count_if(F.array_contains("items", _BAD))).first()
    if not 0 < n_bad < rows:
        # nothing to be told apart: with one label alone, every rule has the base rate
        return spark.createDataFrame([], _RULES)
    base = n_bad / rows
    model = FPGrowth(itemsCol="items", minSupport=min(1.0, max(min_support, min_count / rows)), minConfidence=0.0, numPartitions=parts).fit(sample)
    sets = cut(model.freqItemsets.withColumns({"with_bad": F.array_contains("items", _BAD), "with_good": F.array_contains("items", _GOOD)}))
    held = sets.where("not with_bad and not with_good").select(F.array_sort("items").alias("rule_tokens"), F.col("freq").alias("n"))
    said = sets.where("size(items) > 1 and (with_bad or with_good)").select(F.array_sort(F.array_except("items", F.array(F.lit(_BAD), F.lit(_GOOD)))).alias("rule_tokens"), F.when(F.col("with_bad"), "block").otherwise("allow").alias("verdict"), F.col("freq").alias("both"))
    q = F.col("confidence")
    rules = said.join(held, "rule_tokens").withColumn("confidence", F.col("both") / F.col("n")).withColumn("lift", q / F.when(F.col("verdict") == "block", base).otherwise(1 - base))
    # Chernoff's bound on the chance that so many of a rule's rows are bad
    good = F.when(q < 1, (1 - q) * F.log((1 - q) / (1 - base))).otherwise(0.0)
    chance = math.log(max(1, held.count()) / alpha)
    stands_out = (F.col("lift") >= lift) & (F.col("n") * (q * F.log(q / base) + good) >= chance)
    rules = cut(rules.where(F.when(F.col("verdict") == "block", stands_out).otherwise((q >= min_confidence) & (F.col("lift") > 1))))
    single = held.where(F.size("rule_tokens") == 1).select(F.col("rule_tokens")[0].alias("index_token"), F.col("n").alias("freq"))
    rarest = rules.select("rule_tokens", F.explode("rule_tokens").alias("index_token")).join(single, "index_token").groupBy("rule_tokens").agg(F.min_by("index_token", F.struct("freq", "index_token")).alias("index_token"))
    rules = cut(rules.join(rarest, "rule_tokens").select("rule_tokens", "index_token", "verdict", "n", "confidence", "lift"))
    # a smaller rule inside a larger one is found by its index token, which is one of the larger one's tokens
    inner = rules.select(F.col("rule_tokens").alias("smaller"), F.col("index_token").alias("inner_token"), F.col("verdict").alias("says"), F.col("confidence").alias("at_least"))
    larger = rules.select("rule_tokens", "verdict", "confidence", F.explode("rule_tokens").alias("inner_token"))
    within = (F.col("says") == F.col("verdict")) & (F.col("at_least") >= F.col("confidence")) & (F.size("smaller") < F.size("rule_tokens")) & (F.size(F.array_except("smaller", "rule_tokens")) == 0)
    redundant = larger.join(inner, "inner_token").where(within).select("rule_tokens", "verdict").distinct()
    return cut(rules.join(redundant, ["rule_tokens", "verdict"], "left_anti").select(*(x.split(" ")[0] for x in _RULES.split(", "))))


def judge(pages: DataFrame, rules: DataFrame, key: str = "page_id", url: str = "url", fixed=RULES) -> DataFrame:
    """key, host, path, rule, verdict, mined (the verdict of the strongest mined rule that fits, or null), n_mined (how many fit)."""
    host, path = host_of(F.col(url)), path_of(F.col(url))
    base = pages.select(F.col(key).alias("k"), F.col(url).alias("u"), host.alias("host"), path.alias("path")).withColumn("fixed", rule_of(F.col("host"), F.col("path"), fixed))
    n = rules.count()
    if n == 0:
        out = base.withColumns({"n_mined": F.lit(0).cast("long"), "mined": F.lit(None).cast("string")})
    else:
        small = F.broadcast(rules) if n <= BROADCAST_RULES else rules
        counted = pages.groupBy(F.col(url).alias("m_url")).agg(F.count(F.lit(1)).alias("times"))
        # at most HOT_URLS urls have more than that share of all rows; they meet their verdict under SALT keys, one for the rows of a partition
        hot = F.broadcast(counted.where(F.col("times") > max(HOT_ROWS, pages.count() / HOT_URLS)).select(F.col("m_url").alias("h_url")))
        urls = counted.select("m_url", tokens_of(F.col("m_url")).alias("tokens"))
        hits = urls.select("m_url", "tokens", F.explode("tokens").alias("index_token")).join(small, "index_token").where(F.size(F.array_except("rule_tokens", "tokens")) == 0)
        hits = hits.groupBy("m_url").agg(F.count(F.lit(1)).alias("n"), F.max_by("verdict", F.struct(F.round("confidence", 9).alias("q"), F.col("n").alias("rows"), "verdict")).alias("mined"))
        salts = F.when(F.col("h_url").isNull(), F.array(F.lit(0))).otherwise(F.sequence(F.lit(0), F.lit(SALT - 1)))
        hits = hits.join(hot, hits.m_url == F.col("h_url"), "left").select("m_url", "n", "mined", F.explode(salts).alias("salt"))
        base = base.join(hot, base.u == F.col("h_url"), "left").withColumn("at", F.when(F.col("h_url").isNull(), 0).otherwise(F.pmod(F.spark_partition_id(), F.lit(SALT)))).drop("h_url")
        out = base.join(hits, (base.u == hits.m_url) & (F.col("at") == F.col("salt")), "left").withColumn("n_mined", F.coalesce("n", F.lit(0).cast("long")))
    return out.select(F.col("k").alias(key), "host", "path", F.col("fixed.rule").alias("rule"), F.coalesce(F.col("fixed.verdict"), F.col("mined"), F.lit("allow")).alias("verdict"), "mined", "n_mined")


def labelled_pages(pages: DataFrame, labels: DataFrame) -> DataFrame:
    """The page's document number stands in its path; a document of low quality makes a bad url. A url without a number has no label."""
    p = pages.select("url", F.regexp_extract(path_of(F.col("url")), r"^/[a-z]+/(\d{1,18})", 1).try_cast("long").alias("doc"))
    low = labels.select(F.col("doc_id").alias("doc"), (F.col("quality") == 0).alias("bad"))
    return p.join(low, "doc").select("url", "bad")
