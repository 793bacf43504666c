"""Frontier, focus, guards, duplicates, hosts and whole crawls, as queries."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import functions as F

from ..functions import urls
from ..operators import crawl, dedup, focus, frontier, hosts
from ..session import cut
from ..sources import graphs
from . import sqlbase as b
from .analysis import rounded
from .linkage import ASSIGNED_SQL, SEED2_SQL, assigned, seed_pages, web
from .registry import query
from .relational import NEAR_SQL

c = F.col

# A frontier made of the web graph: every link is a queued URL of its source's class at its source's confidence.
FRONT_SQL = f"{ASSIGNED_SQL}, frontier AS (SELECT topic, node, host, priority, depth, tunnel, src FROM (SELECT a.topic, w.dst AS node, k.host, a.confidence * pow(0.5, w.src % 3) AS priority, CAST(w.src % 6 AS INTEGER) AS depth, CAST(w.src % 3 AS INTEGER) AS tunnel, w.src FROM web w JOIN assigned a ON a.doc_id = w.src JOIN keys k ON k.page_id = w.dst)), queued AS (SELECT topic, node, min(host) AS host, max(priority) AS priority, arg_min(depth, (tunnel, depth, src)) AS depth, min(tunnel) AS tunnel, arg_min(src, (tunnel, depth, src)) AS src FROM frontier GROUP BY topic, node)"


def front(t):
    a = assigned(t).select(c("doc_id").alias("src"), "topic", "confidence")
    k = graphs.page_keys(t("pages")).select(c("page_id").alias("node"), "host")
    f = web(t).join(a, "src").select("topic", c("dst").alias("node"), "src", "confidence").join(k, "node")
    tunnel = (c("src") % 3).cast("int")
    return f.select("topic", "node", "host", frontier.priority(c("confidence"), tunnel).alias("priority"), (c("src") % 6).cast("int").alias("depth"), tunnel.alias("tunnel"), "src")


def queued(t):
    return cut(frontier.enqueue(None, front(t)))


@query("enqueue", f"WITH {FRONT_SQL} SELECT topic, node, host, round(priority, 6) AS priority, depth, tunnel, src FROM queued")
def _(t):
    return rounded(queued(t), "priority")


@query("priority_decay", "SELECT page_id, page_id % 6 AS tunnel, round((50 + page_id * 37 % 50) / 100.0::DOUBLE * pow(0.5, page_id % 6), 6) AS priority FROM pages")
def _(t):
    """Every page, with a confidence and a tunnel made from its number."""
    confidence = (50 + c("page_id") * 37 % 50) / 100.0
    return t("pages").select("page_id", (c("page_id") % 6).alias("tunnel"), F.round(frontier.priority(confidence, c("page_id") % 6), 6).alias("priority"))


@query("cap_queues", f"WITH {FRONT_SQL} SELECT topic, node FROM (SELECT *, row_number() OVER (PARTITION BY topic ORDER BY round(priority, 9) DESC, depth, node) AS r FROM queued) WHERE r <= 15")
def _(t):
    return frontier.cap_queues(queued(t), 15).select("topic", "node")


def _batch(order, where="", n=12):
    return f"WITH {FRONT_SQL} SELECT topic, node, rank FROM (SELECT *, row_number() OVER (PARTITION BY topic ORDER BY {order}) AS rank FROM queued {where}) WHERE rank <= {n}"


_DOMAIN = "array_to_string(string_split(host, '.')[-3:], '.')"


@query("batch_depth_first", _batch("depth DESC, round(priority, 9) DESC, node", f"WHERE depth <= 4 AND {_DOMAIN} IN (SELECT DISTINCT {_DOMAIN} FROM keys WHERE page_id < 20)"))
def _(t):
    domains = graphs.page_keys(t("pages")).where("page_id < 20").select(urls.domain(c("host")).alias("domain"))
    return frontier.next_batch(queued(t), "depth_first", 12, domains, 4).select("topic", "node", "rank")


@query("batch_prioritised", f"WITH {FRONT_SQL}, h AS (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY topic, host ORDER BY round(priority, 9) DESC, depth, node) AS rh FROM queued) WHERE rh <= 2), d AS (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY topic, {_DOMAIN} ORDER BY round(priority, 9) DESC, depth, node) AS rd FROM h) WHERE rd <= 5) SELECT topic, node, rank FROM (SELECT *, row_number() OVER (PARTITION BY topic ORDER BY round(priority, 9) DESC, depth, node) AS rank FROM d) WHERE rank <= 12")
def _(t):
    return frontier.next_batch(queued(t), "prioritised_breadth", 12, per_host=2, per_domain=5).select("topic", "node", "rank")


@query("baseline_fifo", _batch("depth, node"))
def _(t):
    return frontier.next_batch(queued(t), "fifo", 12).select("topic", "node", "rank")


@query("prefetch_dns", f"WITH {FRONT_SQL} SELECT DISTINCT topic, host FROM (SELECT *, row_number() OVER (PARTITION BY topic ORDER BY round(priority, 9) DESC, depth, node) AS r FROM queued WHERE topic NOT IN ('de', 'en')) WHERE r <= 10")
def _(t):
    """The outgoing queues of two topics are full, those of the others empty."""
    out = queued(t).where(c("topic").isin("de", "en"))
    return frontier.prefetch(queued(t), out, 3, 10)


@query("push_hubs", f"WITH {FRONT_SQL} SELECT topic, node, round(CASE WHEN node % 10 = 0 THEN max(priority) OVER (PARTITION BY topic) + node / 1000.0 ELSE priority END, 6) AS priority FROM queued")
def _(t):
    q = queued(t)
    hubs = q.where("node % 10 = 0").select("topic", "node", (c("node") / 1000.0).alias("hub"))
    return rounded(frontier.push_hubs(q, hubs).select("topic", "node", "priority"), "priority")


@query("lock_domains", f"WITH {b.KEYS} SELECT page_id, host FROM keys WHERE host <> 'example.org' AND host NOT LIKE '%.example.org'")
def _(t):
    return frontier.lock_domains(graphs.page_keys(t("pages")).select("page_id", "host"), ["example.org"])


# ---- focus

_CLASSES = "classes AS (SELECT doc_id AS node, topic FROM assigned)"


def classes(t):
    return assigned(t).select(c("doc_id").alias("node"), "topic")


@query("sharp_focus", f"WITH {ASSIGNED_SQL}, {_CLASSES} SELECT src, dst, q.topic FROM web JOIN classes p ON p.node = src JOIN classes q ON q.node = dst WHERE p.topic = q.topic AND q.topic NOT LIKE '%OTHERS'")
def _(t):
    return focus.sharp_focus(web(t), classes(t))


@query("soft_focus", f"WITH {ASSIGNED_SQL}, {_CLASSES} SELECT src, dst, q.topic FROM web JOIN classes q ON q.node = dst WHERE q.topic NOT LIKE '%OTHERS'")
def _(t):
    return focus.soft_focus(web(t), classes(t))


def german(t):
    """The language in the URL as the classifier: German pages are on topic."""
    k = graphs.page_keys(t("pages"))
    return k.select(c("page_id").alias("node"), F.when(c("lang") == "de", "de").otherwise("ROOT/OTHERS").alias("topic"), F.when(c("lang") == "de", 1.0).otherwise(0.0).alias("confidence"))


def reach_sql(tunnel: int, rest: str = "SELECT node, min(tunnel) AS tunnel, min(tunnel) = 0 AS accepted FROM r GROUP BY node") -> str:
    return f"WITH RECURSIVE {b.WEB}, {SEED2_SQL}, r(node, tunnel) AS (SELECT node, 0 FROM seeds UNION SELECT dst, CASE WHEN k.lang = 'de' THEN 0 ELSE tunnel + 1 END FROM r JOIN web ON src = node JOIN keys k ON k.page_id = dst WHERE tunnel <= {tunnel}) {rest}"


for _n in (0, 1, 2):
    @query(f"reach_tunnel_{_n}", reach_sql(_n))
    def _(t, n=_n):
        w = cut(web(t))
        return focus.reach(w, german(t), seed_pages(t, w), "soft", n).select("node", "tunnel", "accepted")


@query("reach_sharp", f"WITH RECURSIVE {ASSIGNED_SQL}, {_CLASSES}, {SEED2_SQL}, r(node, topic, tunnel) AS (SELECT s.node, c.topic, 0 FROM seeds s JOIN classes c USING (node) UNION SELECT dst, CASE WHEN c.topic = r.topic AND c.topic NOT LIKE '%OTHERS' THEN c.topic ELSE r.topic END, CASE WHEN c.topic = r.topic AND c.topic NOT LIKE '%OTHERS' THEN 0 ELSE tunnel + 1 END FROM r JOIN web ON src = r.node JOIN classes c ON c.node = dst WHERE tunnel <= 1) SELECT node, min(tunnel) AS tunnel, min(tunnel) = 0 AS accepted FROM r GROUP BY node")
def _(t):
    w = cut(web(t))
    return focus.reach(w, classes(t), seed_pages(t, w), "sharp", 1).select("node", "tunnel", "accepted")


# ---- guards and duplicates


@query("deduplicate", rf"""WITH f AS (SELECT page_id, url, regexp_replace(lower(regexp_extract(url, '^[a-z]+://([^/?#]*)', 1)), '^(www|m|blog)\.', '') AS host, regexp_replace(regexp_extract(url, '^[a-z]+://[^/?#]*([^?#]*)', 1), '(\.html|/)$', '') AS resource, length(html) AS n_bytes FROM pages),
  c1 AS (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY url ORDER BY page_id) AS r1 FROM f WHERE page_id >= 20 AND url NOT IN (SELECT url FROM f WHERE page_id < 20)) WHERE r1 = 1),
  c2 AS (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY host, resource ORDER BY page_id) AS r2 FROM c1 WHERE (host, resource) NOT IN (SELECT (host, resource) FROM f WHERE page_id < 20)) WHERE r2 = 1),
  c3 AS (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY host, n_bytes ORDER BY page_id) AS r3 FROM c2 WHERE (host, n_bytes) NOT IN (SELECT (host, n_bytes) FROM f WHERE page_id < 20)) WHERE r3 = 1) SELECT page_id FROM c3""")
def _(t):
    """The first 20 pages are the visited ones."""
    f = cut(dedup.fingerprinted(t("pages")))
    return dedup.deduplicate(f.where("page_id >= 20"), f.where("page_id < 20")).select("page_id")


@query("baseline_exact_urls", "SELECT min(page_id) AS page_id FROM pages GROUP BY url")
def _(t):
    return dedup.deduplicate(dedup.fingerprinted(t("pages"), "exact"), None, 1).select("page_id")


@query("type_ok", "SELECT page_id FROM (SELECT page_id, CASE page_id % 3 WHEN 0 THEN 'text/html' WHEN 1 THEN 'text/plain' ELSE 'video/mpeg' END AS mime, greatest(page_id % 9000, length(html)) AS size FROM pages) WHERE (mime = 'text/html' AND size <= 6000) OR (mime = 'text/plain' AND size <= 20000)")
def _(t):
    rules = t.spark.createDataFrame(dedup.MIME_RULES, "mime string, allowed boolean, max_bytes long")
    p = t("pages").select("page_id", F.element_at(F.array(F.lit("text/html"), F.lit("text/plain"), F.lit("video/mpeg")), (c("page_id") % 3 + 1).cast("int")).alias("mime"), (c("page_id") % 9000).alias("declared"), F.length("html").alias("n_bytes"))
    return dedup.type_ok(p, rules).select("page_id")


@query("near_copies_minhash", NEAR_SQL)
def _(t):
    return dedup.minhash_copies(t("documents"))


# ---- hosts and look-ups

LOG_SQL = "log AS (SELECT event_id, epoch_us(ts) AS us, user_id AS host, event_type <> 'error' AS ok FROM events)"
_RUNS = f"{LOG_SQL}, runs AS (SELECT *, count(*) FILTER (ok) OVER (PARTITION BY host ORDER BY us, event_id ROWS UNBOUNDED PRECEDING) AS g FROM log), per AS (SELECT host, g, count(*) FILTER (NOT ok) AS failed, count(*) AS n FROM runs GROUP BY ALL)"
HOSTS_SQL = f"{_RUNS}, states AS (SELECT host, CASE WHEN max(failed) >= 3 THEN 'bad' WHEN arg_max(failed, g) > 0 THEN 'slow' ELSE 'ok' END AS state, arg_max(failed, g) AS failures, max(failed) AS worst, CAST(sum(n) AS BIGINT) AS attempts FROM per GROUP BY host)"


@query("host_states", f"WITH {HOSTS_SQL} SELECT * FROM states")
def _(t):
    return hosts.host_states(hosts.fetch_log(t("events")))


@query("excluded_attempts", f"WITH {_RUNS}, k AS (SELECT *, count(*) FILTER (NOT ok) OVER (PARTITION BY host, g ORDER BY us, event_id ROWS UNBOUNDED PRECEDING) AS in_a_row FROM runs), z AS (SELECT host, count(*) FILTER (in_a_row >= 3) OVER (PARTITION BY host ORDER BY us, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS bad_before FROM k) SELECT host, count(*) FILTER (bad_before > 0) AS wasted FROM z GROUP BY host")
def _(t):
    return hosts.excluded_attempts(hosts.fetch_log(t("events")))


TTL = 6 * hosts.TTL_US
CACHE_SQL = f"{LOG_SQL}, aged AS (SELECT *, us - lag(us) OVER (PARTITION BY host ORDER BY us, event_id) AS age, row_number() OVER (ORDER BY us, event_id) AS n FROM log), numbered AS (SELECT *, lag(n) OVER (PARTITION BY host ORDER BY n) AS prev FROM aged)"


@query("dns_cache", f"WITH {CACHE_SQL} SELECT event_id, host, CASE WHEN age IS NULL THEN 'miss' WHEN age > {TTL} THEN 'expired' ELSE 'hit' END AS outcome FROM aged")
def _(t):
    return hosts.dns_cache(hosts.fetch_log(t("events")), TTL)


SHARDS, ENTRIES = 4, 10
_LRU = f"""{LOG_SQL}, dealt AS (SELECT *, ('0x' || substr(md5(CAST(host AS VARCHAR)), 1, 8))::BIGINT % {SHARDS} AS shard FROM log),
aged AS (SELECT *, us - lag(us) OVER (PARTITION BY host ORDER BY us, event_id) AS age, row_number() OVER (PARTITION BY shard ORDER BY us, event_id) AS n FROM dealt),
numbered AS (SELECT *, lag(n) OVER (PARTITION BY host ORDER BY n) AS prev FROM aged),
dist AS (SELECT a.event_id, count(*) AS others FROM numbered a JOIN numbered b ON b.shard = a.shard AND b.n < a.n AND b.n > a.prev AND coalesce(b.prev, 0) <= a.prev GROUP BY a.event_id)"""


@query("dns_cache_lru", f"WITH {_LRU} SELECT a.event_id, a.host, CASE WHEN age IS NULL OR coalesce(others, 0) >= {ENTRIES} THEN 'miss' WHEN age > {TTL} THEN 'expired' ELSE 'hit' END AS outcome FROM numbered a LEFT JOIN dist USING (event_id)")
def _(t):
    """Each shard of the crawler keeps the hosts that it used last; a shard is a task."""
    return hosts.dns_cache(hosts.fetch_log(t("events")), TTL, ENTRIES, SHARDS)


@query("baseline_no_dns_cache", f"WITH {LOG_SQL} SELECT event_id, host, 'miss' AS outcome FROM log")
def _(t):
    return hosts.dns_cache(hosts.fetch_log(t("events")), capacity=0)


# ---- whole crawls


def run_crawl(t, config, state=None, lang="de", kinds=None):
    w = cut(web(t))
    pages = cut(graphs.page_keys(t("pages")).select(c("page_id").alias("node"), "host"))
    if state is None:
        state = crawl.seed_state(seed_pages(t, w, lang).withColumn("topic", F.lit(lang)), pages)
    return crawl.crawl(state, pages, w, crawl.by_table(cut(german(t)) if kinds is None else kinds), config)


#: Crawls to exhaustion: no link leaves the queues unvisited, and batches grow with them, so rounds follow the graph's depth.
WHOLE = {"share": 1.0, "queues": frontier.FrontierConfig.whole()}


def crawled(t, **options):
    return run_crawl(t, crawl.CrawlConfig(**{"batch": 300, **WHOLE, **options}))


_VISITED = "SELECT node, min(tunnel) AS state, min(tunnel) = 0 AS accepted FROM r GROUP BY node"


@query("crawl_soft", reach_sql(2, _VISITED))
def _(t):
    """Run to exhaustion with priorities and re-opening: the same pages as the order-free fixpoint."""
    return crawled(t).visited.select("node", "state", "accepted")


@query("crawl_paused", reach_sql(2, _VISITED))
def _(t):
    """Paused after a tenth of the pages, saved, loaded and resumed to the end."""
    from ..session import shared_folder

    first = crawled(t, batch=10, max_pages=max(1, t("pages").count() // 10))
    at = shared_folder(t.spark, "crawl-state")
    first.save(at)
    again = crawl.CrawlState.load(t.spark, at, first.round)
    return run_crawl(t, crawl.CrawlConfig(batch=300, **WHOLE), again).visited.select("node", "state", "accepted")


def _rule_sql(rule: str, accept: str) -> str:
    return f"""SELECT '{rule}' AS rule, node, min(tunnel) AS state, min(tunnel) = 0 AS accepted FROM (
  WITH RECURSIVE r(node, topic, tunnel) AS (SELECT node, 'de', 0 FROM seeds UNION SELECT dst, CASE WHEN {accept} THEN k.lang ELSE r.topic END, CASE WHEN {accept} THEN 0 ELSE tunnel + 1 END FROM r JOIN web ON src = r.node JOIN keys k ON k.page_id = dst WHERE tunnel <= 0)
  SELECT * FROM r) GROUP BY node"""


@query("baseline_sharp_no_tunnel", f"WITH {b.WEB}, {SEED2_SQL}, rows AS ({_rule_sql('sharp', 'k.lang = r.topic')} UNION ALL {_rule_sql('soft', 'TRUE')}) SELECT * FROM rows")
def _(t):
    """Four languages are the topics: from German seeds without tunnels, sharp focus stays in German and runs dry early, soft focus goes on."""
    kinds = cut(graphs.page_keys(t("pages")).select(c("page_id").alias("node"), c("lang").alias("topic"), F.lit(1.0).alias("confidence")))
    out = None
    for rule in ("sharp", "soft"):
        one = run_crawl(t, crawl.CrawlConfig(focus=rule, tunnel_max=0, batch=1_000, **WHOLE), kinds=kinds).visited.select(F.lit(rule).alias("rule"), "node", "state", "accepted")
        out = one if out is None else out.unionByName(one)
    return out


@query("crawl_feedback", reach_sql(2, _VISITED))
def _(t):
    """After the first round a user confirms German pages among the queued ones; they go to the front, and in the end the same pages are visited."""
    liked = cut(german(t).where("topic = 'de'").select("node"))

    def confirm(state):
        q = state.frontier.join(liked.withColumn("liked", F.lit(1.0)), "node", "left")
        return replace(state, frontier=cut(q.withColumn("priority", c("priority") + F.coalesce("liked", F.lit(0.0))).select(*state.frontier.columns)))

    return crawled(t, feedback_after=1, feedback=confirm).visited.select("node", "state", "accepted")


@query("crawl_first_visit")
def _(t):
    """Priorities decide over which way a page is first met: a batch is a quarter of the queues, as in the portal's harvest."""
    return crawled(t, reopen=False, share=0.25).visited.select("node", "state", "accepted")


@query("crawl_learning")
def _(t):
    w = web(t)
    seeds = seed_pages(t, w).join(graphs.page_keys(t("pages")).select(c("page_id").alias("node"), "host"), "node")
    domains = cut(seeds.select(urls.domain(c("host")).alias("domain")))
    return run_crawl(t, crawl.CrawlConfig.learning(domains, batch=50)).log.select("round", "node", "depth", "tunnel", "accepted")


@query("bulk_store", "SELECT lang, count(*) AS n FROM documents GROUP BY lang")
def _(t):
    """Appended in batches, files of a bounded number of rows."""
    from ..session import shared_folder
    from ..sources.store import bulk_store

    at = shared_folder(t.spark, "store")
    docs = t("documents").select("doc_id", "lang", "source")
    for part in range(2):
        bulk_store(docs.where(F.pmod(F.xxhash64("doc_id"), F.lit(2)) == part), at, 5_000, ["lang"])
    return t.spark.read.parquet(at).groupBy("lang").agg(F.count(F.lit(1)).alias("n"))


@query("baseline_small_writes")
def _(t):
    """Files written by bulk loading and by many small writes."""
    from ..session import shared_folder
    from ..sources.store import files_written

    docs = t("documents").select("doc_id", "lang")
    return files_written(docs, shared_folder(t.spark, "writes"))


@query("baseline_nested_schema", f"WITH {b.POSTINGS} SELECT doc_id, term FROM postings WHERE tf >= 20")
def _(t):
    """Terms nested under their document and taken apart by a generator; no Cartesian product."""
    from .analysis import postings

    nested = postings(t).groupBy("doc_id").agg(F.collect_list(F.struct("term", "tf")).alias("terms"))
    return nested.select("doc_id", F.explode("terms").alias("x")).where("x.tf >= 20").select("doc_id", "x.term")
