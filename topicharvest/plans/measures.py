"""Measures of accuracy and cost, as queries."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..operators import baselines, dedup, evaluate, frontier, hosts
from ..session import cut
from ..sources import graphs
from . import sqlbase as b
from .analysis import _Q, rounded
from .classification import _VOTED, RULES, TREE_SQL, decided, meta_sql, term_votes
from .classification import assigned as tree_assigned
from .crawling import CACHE_SQL, FRONT_SQL, HOSTS_SQL, TTL, crawled, queued, reach_sql
from .linkage import AUTHORITY_SQL, PROMOTE_SQL, assigned, seeds
from .registry import query
from .retrieval import cosine_scores

c = F.col

_DE = "relevant AS (SELECT doc_id FROM documents WHERE lang = 'en')"


def truth(t):
    return t("documents").where("lang = 'en'").select("doc_id")


@query("measure_precision_at", f"WITH {b.TFIDF}, {_Q}, {_DE}, h AS (SELECT doc_id FROM cos WHERE item_id = 0 ORDER BY round(score, 6) DESC, doc_id LIMIT 10) SELECT count(*) AS found, count(*) / 10.0::DOUBLE AS precision FROM h WHERE doc_id IN (SELECT doc_id FROM relevant)")
def _(t):
    from ..operators.search import rank_by

    s = cut(cosine_scores(t))
    return evaluate.precision_at(rank_by(s, s, n=10), truth(t))


@query("measure_recall", f"WITH {b.TFIDF}, {_Q}, {_DE} SELECT count(*) FILTER (doc_id IN (SELECT doc_id FROM cos WHERE item_id = 0)) AS found, count(*) AS relevant, count(*) FILTER (doc_id IN (SELECT doc_id FROM cos WHERE item_id = 0)) / count(*) AS recall FROM relevant")
def _(t):
    return evaluate.recall(cosine_scores(t), truth(t))


def results(t):
    k = graphs.page_keys(t("pages"))
    return assigned(t).where("topic = 'de'").select(c("doc_id").alias("node"), "confidence").join(k.select(c("page_id").alias("node"), "host", "path"), "node")


RESULTS_SQL = f"{b.KEYS}, {AUTHORITY_SQL}, results AS (SELECT page_id AS node, host, path, (50 + page_id * 37 % 50) / 100.0::DOUBLE AS confidence, row_number() OVER (ORDER BY round((50 + page_id * 37 % 50) / 100.0::DOUBLE, 9) DESC, page_id) AS r FROM keys WHERE lang = 'de' AND page_id % 7 <> 0)"


@query("measure_found_by_prefix", f"WITH {RESULTS_SQL} SELECT a.prefix, a.host, a.lang, n_pub, rank, count(r.node) AS hits FROM authority a LEFT JOIN results r ON r.host = a.host AND starts_with(r.host || r.path, a.prefix) GROUP BY ALL")
def _(t):
    return evaluate.found_by_prefix(results(t), baselines.authority_list(graphs.page_keys(t("pages"))))


CUTS = [5, 15, 1000]
CUT_SQL = f"WITH {RESULTS_SQL}, met AS (SELECT a.prefix, rank, min(r) AS first FROM authority a JOIN results r ON r.host = a.host AND starts_with(r.host || r.path, a.prefix) GROUP BY ALL), cuts AS (SELECT * FROM (VALUES (0, 5), (1, 15), (2, 1000)) v(cut, n_results)) SELECT cut, n_results, count(*) FILTER (first <= n_results AND rank <= 20) AS found_top, count(*) FILTER (first <= n_results) AS found_all FROM met CROSS JOIN cuts GROUP BY ALL"


@query("measure_cut_table", CUT_SQL)
def _(t):
    return evaluate.cut_table(results(t), baselines.authority_list(graphs.page_keys(t("pages"))), CUTS, 20)


SUMMARY_SQL = reach_sql(2, ", v AS (SELECT node, min(tunnel) AS tunnel FROM r GROUP BY node) SELECT count(*) AS visited, count(*) AS stored, CAST((SELECT count(*) FROM web WHERE src IN (SELECT node FROM v)) AS BIGINT) AS links, count(*) FILTER (tunnel = 0) AS positive, count(DISTINCT host) AS hosts, (SELECT max(depth) FROM (SELECT node, min(depth) AS depth FROM d GROUP BY node)) AS max_depth FROM v JOIN keys ON page_id = node")
# depths come from ways of at most 40 links
_STEP = "CASE WHEN k.lang = 'de' THEN 0 ELSE tunnel + 1 END"
SUMMARY_SQL = SUMMARY_SQL.replace(" , v AS (", f", d(node, tunnel, depth) AS (SELECT node, 0, 0 FROM seeds UNION SELECT dst, {_STEP}, depth + 1 FROM d JOIN web ON src = node JOIN keys k ON k.page_id = dst WHERE tunnel <= 2 AND depth < 40), v AS (")


@query("measure_crawl_summary", SUMMARY_SQL)
def _(t):
    """The six counters of a crawl level by level over known classes."""
    return evaluate.crawl_summary(crawled(t, order="fifo").log)


@query("measure_harvest_ratio")
def _(t):
    return rounded(evaluate.harvest_ratio(crawled(t, batch=60, share=0.25).log), "ratio")


@query("measure_estimator_gap")
def _(t):
    """Estimates of the toxicity classifiers against their precision on the fold that training left out."""
    from ..operators import estimate, svm
    from .classification import toxic_examples

    v, trn, _, x = toxic_examples(t)
    trained = svm.train_dual(x)
    est = estimate.xi_alpha(trained.duals, trained.meta)
    held = t("documents").join(t("labels"), "doc_id").where("doc_id % 5 = 0")
    topics = trn.select("topic", "parent").distinct()
    said = held.select("doc_id", c("lang").alias("parent"), F.concat("lang", F.when(c("toxic") == 1, "/toxic").otherwise("/civil")).alias("is")).join(F.broadcast(topics), "parent")
    truth_ = said.select("doc_id", "topic", F.when(c("is") == c("topic"), 1).otherwise(-1).alias("y"))
    res = evaluate.decisions(svm.decide(v, trained, held.select("doc_id")), truth_, ["topic", "space"])
    return rounded(evaluate.estimator_gap(est, res), "estimate", "precision", "gap")


_HELD = "held AS (SELECT doc_id, tp.topic, CASE WHEN tp.topic = lang || CASE toxic WHEN 1 THEN '/toxic' ELSE '/civil' END THEN 1 ELSE -1 END AS y FROM documents JOIN labels USING (doc_id) JOIN topics tp ON tp.parent = lang WHERE doc_id % 5 = 0 AND toxic IS NOT NULL)"
_SAID = " UNION ALL ".join([f"SELECT '{n}' AS rule, doc_id, topic, res FROM ({meta_sql(n)})" for n in RULES] + ["SELECT space, doc_id, topic, res FROM votes"])


@query("measure_meta_report", f"WITH {_VOTED}, {_HELD}, said AS ({_SAID}) SELECT rule, count(*) AS n, count(*) FILTER (res = 1) AS yes, round(coalesce(count(*) FILTER (res = 1 AND y = 1) / nullif(count(*) FILTER (res = 1), 0), 0), 6) AS precision, round(coalesce(count(*) FILTER (res = 1 AND y = 1) / nullif(count(*) FILTER (y = 1), 0), 0), 6) AS recall, round(count(*) FILTER (res = 0) / count(*), 6) AS abstained FROM said JOIN held USING (doc_id, topic) GROUP BY rule")
def _(t):
    """Each classifier and each way of combining them on the toxicity of the fold that training left out."""
    votes, est = term_votes(t)
    held = t("documents").join(t("labels"), "doc_id").where((c("doc_id") % 5 == 0) & c("toxic").isNotNull())
    is_ = F.concat("lang", F.when(c("toxic") == 1, "/toxic").otherwise("/civil"))
    topics = votes.select("topic").distinct().where(c("topic").contains("/")).withColumn("parent", F.substring_index("topic", "/", 1))
    said = cut(held.select("doc_id", c("lang").alias("parent"), is_.alias("is")).join(F.broadcast(topics), "parent").select("doc_id", "topic", F.when(c("is") == c("topic"), 1).otherwise(-1).alias("y")))
    out = votes.select(c("space").alias("rule"), "doc_id", "topic", "res")
    for name in RULES:
        out = out.unionByName(decided(name, votes, est).select(F.lit(name).alias("rule"), "doc_id", "topic", "res"))
    return rounded(evaluate.decisions(out, said, ["rule"]), "precision", "recall", "abstained")


def two_epochs(t):
    from ..operators import archetypes
    from .linkage import _authorities, _confidence

    s = cut(seeds(t))
    return s.unionByName(archetypes.promote(s, cut(_confidence(t)), _authorities(t), 10, 8))


@query("measure_archetype_log", f"WITH {PROMOTE_SQL} SELECT 1 AS epoch, topic, count(a.doc_id) AS added, 0::BIGINT AS removed FROM (SELECT topic FROM training UNION SELECT topic FROM added) LEFT JOIN added a USING (topic) GROUP BY topic")
def _(t):
    return evaluate.archetype_log(two_epochs(t))


@query("measure_training_drift", f"WITH {PROMOTE_SQL}, eps AS (SELECT 0 AS epoch, topic, doc_id FROM training UNION ALL SELECT 1, topic, doc_id FROM training UNION ALL SELECT 1, topic, doc_id FROM added), s AS (SELECT epoch, topic, count(*) AS n, avg(confidence) AS m, avg(CAST(lang = topic AS DOUBLE)) AS purity FROM eps JOIN conf USING (topic, doc_id) JOIN keys ON page_id = eps.doc_id GROUP BY epoch, topic) SELECT epoch, topic, n, round(m, 6) AS mean_conf, round(purity, 6) AS purity, round(m - lag(m) OVER (PARTITION BY topic ORDER BY epoch), 6) + 0 AS change FROM s")
def _(t):
    from .linkage import _confidence

    k = graphs.page_keys(t("pages")).select(c("page_id").alias("doc_id"), c("lang").alias("truth"))
    return rounded(evaluate.training_drift(two_epochs(t), _confidence(t), k), "mean_conf", "purity", "change")


@query("measure_throughput", "SELECT CAST(floor(epoch_us(ts) / 3600000000) AS BIGINT) AS slot, count(*) AS n FROM events GROUP BY 1")
def _(t):
    return evaluate.throughput(hosts.fetch_log(t("events")))


@query("measure_human_cost", "SELECT user_id AS who, count(*) FILTER (event_type IN ('view', 'click')) AS links_inspected, round(count(*) / 1700.0 + count(*) FILTER (event_type IN ('view', 'click')) * 6 / 60.0, 6)::DOUBLE AS minutes FROM events GROUP BY user_id")
def _(t):
    """A user's events are a session: views and clicks are links inspected, and all are crawled at 1,700 a minute."""
    return evaluate.human_costs(t("events").select(c("user_id").alias("who"), c("event_type").isin("view", "click").alias("inspected")), 1_700)


@query("measure_fingerprints", r"""WITH f AS (SELECT url, regexp_replace(lower(regexp_extract(url, '^[a-z]+://([^/?#]*)', 1)), '^(www|m|blog)\.', '') AS host, regexp_replace(regexp_extract(url, '^[a-z]+://[^/?#]*([^?#]*)', 1), '(\.html|/)$', '') AS resource, length(html) AS n FROM pages),
  u AS (SELECT 1 AS level, count(*) AS rows, count(DISTINCT url) AS kept FROM f UNION ALL SELECT 2, count(*), count(DISTINCT (host, resource)) FROM f UNION ALL SELECT 3, count(*), count(DISTINCT (host, n)) FROM f) SELECT level, rows, kept, rows - kept AS lost FROM u""")
def _(t):
    return evaluate.fingerprint_report(cut(dedup.fingerprinted(t("pages"))))


@query("measure_frontier", f"WITH {FRONT_SQL} SELECT topic, count(*) AS queued, greatest(count(*) - 100, 0) AS dropped FROM queued GROUP BY topic")
def _(t):
    return evaluate.frontier_report(queued(t), 100)


@query("measure_hosts", f"WITH {HOSTS_SQL}, {CACHE_SQL.removeprefix('log AS (SELECT event_id, epoch_us(ts) AS us, user_id AS host, event_type <> ' + chr(39) + 'error' + chr(39) + ' AS ok FROM events), ')}, o AS (SELECT avg(CASE WHEN age <= {TTL} THEN 1.0 ELSE 0.0 END) AS hit_rate FROM aged) SELECT count(*) FILTER (state = 'ok') AS ok, count(*) FILTER (state = 'slow') AS slow, count(*) FILTER (state = 'bad') AS bad, round(any_value(hit_rate), 6) AS hit_rate FROM states CROSS JOIN o")
def _(t):
    log = hosts.fetch_log(t("events"))
    return rounded(evaluate.host_report(hosts.host_states(log), hosts.dns_cache(log, TTL)), "hit_rate")


@query("measure_tree_accuracy", f"WITH {TREE_SQL} SELECT lang, count(*) AS n, count(*) FILTER (split_part(topic, '/', 1) = lang) AS good FROM assigned JOIN documents USING (doc_id) GROUP BY lang")
def _(t):
    a = tree_assigned(t).join(t("documents").select("doc_id", "lang"), "doc_id")
    return a.groupBy("lang").agg(F.count(F.lit(1)).alias("n"), F.count_if(F.split("topic", "/")[0] == c("lang")).alias("good"))


@query("measure_plan_cost")
def _(t):
    return evaluate.plan_cost(frontier.cap_queues(queued(t), 50))
