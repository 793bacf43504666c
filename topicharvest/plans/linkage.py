"""Link analysis, promotion, and the plain link baselines, as queries.

Pages are assigned to the language in their URL with a confidence made from their id, so that results can be checked exactly.
"""

from __future__ import annotations

from pyspark.sql import functions as F

from ..operators import archetypes, baselines, links
from ..session import cut
from ..sources import graphs
from . import sqlbase as b
from .analysis import rounded
from .registry import query

c = F.col
ITERS = 5

ASSIGNED_SQL = f"{b.WEB}, assigned AS (SELECT page_id AS doc_id, CASE WHEN page_id % 7 = 0 THEN 'ROOT/OTHERS' ELSE lang END AS topic, (50 + page_id * 37 % 50) / 100.0::DOUBLE AS confidence FROM keys)"
BASE_SQL = f"{ASSIGNED_SQL}, base AS (SELECT topic, doc_id AS node, confidence FROM assigned WHERE topic NOT LIKE '%OTHERS')"
EXPAND_SQL = f"{BASE_SQL}, pred AS (SELECT src, dst FROM (SELECT *, row_number() OVER (PARTITION BY dst ORDER BY src) AS r FROM web) WHERE r <= 50), nodes AS (SELECT topic, node FROM base UNION SELECT topic, dst FROM base JOIN web ON src = node UNION SELECT topic, src FROM base JOIN pred ON dst = node), induced AS (SELECT n.topic, src, dst FROM nodes n JOIN web ON src = n.node JOIN nodes m ON m.topic = n.topic AND m.node = dst)"


def assigned(t):
    k = graphs.page_keys(t("pages"))
    return k.select(c("page_id").alias("doc_id"), F.when(c("page_id") % 7 == 0, "ROOT/OTHERS").otherwise(c("lang")).alias("topic"), ((50 + c("page_id") * 37 % 50) / 100.0).alias("confidence"))


def web(t):
    return graphs.web(t("pages"), t("documents"))


@query("base_set", f"WITH {BASE_SQL} SELECT topic, node, round(confidence, 6) AS confidence FROM base")
def _(t):
    return rounded(links.base_set(assigned(t)), "confidence")


@query("expand_base", f"WITH {EXPAND_SQL} SELECT topic, node FROM nodes")
def _(t):
    return links.expand(links.base_set(assigned(t)), web(t))


@query("induced_graph", f"WITH {EXPAND_SQL} SELECT topic, src, dst FROM induced")
def _(t):
    w = cut(web(t))
    return links.induced(links.expand(links.base_set(assigned(t)), w), w)


def hits_sql(edges: str, iters: int = ITERS) -> str:
    """Common table expressions a<i>, h<i> from edges (topic, src, dst, wa, wh)."""
    out = f"e AS MATERIALIZED ({edges}), h0 AS (SELECT DISTINCT topic, src AS node, 1.0::DOUBLE AS x FROM e)"
    for i in range(1, iters + 1):
        out += f""", ra{i} AS (SELECT e.topic, dst AS node, sum(wa * x) AS x FROM e JOIN h{i - 1} h ON h.topic = e.topic AND h.node = src GROUP BY ALL), a{i} AS MATERIALIZED (SELECT topic, node, CASE WHEN z > 0 THEN x / z ELSE 0 END AS x FROM ra{i} JOIN (SELECT topic, sqrt(sum(x * x)) AS z FROM ra{i} GROUP BY topic) USING (topic)),
rh{i} AS (SELECT e.topic, src AS node, sum(wh * x) AS x FROM e JOIN a{i} a ON a.topic = e.topic AND a.node = dst GROUP BY ALL), h{i} AS MATERIALIZED (SELECT topic, node, CASE WHEN z > 0 THEN x / z ELSE 0 END AS x FROM rh{i} JOIN (SELECT topic, sqrt(sum(x * x)) AS z FROM rh{i} GROUP BY topic) USING (topic))"""
    return out + f", hits AS (SELECT coalesce(a.topic, h.topic) AS topic, coalesce(a.node, h.node) AS node, coalesce(a.x, 0) AS authority, coalesce(h.x, 0) AS hub FROM a{iters} a FULL JOIN h{iters} h ON a.topic = h.topic AND a.node = h.node)"


_EDGES = {
    "plain": "SELECT topic, src, dst, 1.0::DOUBLE AS wa, 1.0::DOUBLE AS wh FROM induced",
    "host_damped": "SELECT topic, src, dst, 1.0 / count(*) OVER (PARTITION BY topic, a.host, dst) AS wa, 1.0 / count(*) OVER (PARTITION BY topic, src, b.host) AS wh FROM induced JOIN keys a ON a.page_id = src JOIN keys b ON b.page_id = dst",
    "relevance": "SELECT i.topic, src, dst, coalesce(p.confidence, 0) AS wa, coalesce(q.confidence, 0) AS wh FROM induced i LEFT JOIN base p ON p.topic = i.topic AND p.node = src LEFT JOIN base q ON q.topic = i.topic AND q.node = dst",
}
_SCORES = "SELECT topic, node, round(authority, 6) AS authority, round(hub, 6) AS hub FROM hits"


def scores(t, variant="plain"):
    w, a = cut(web(t)), cut(assigned(t))
    base = links.base_set(a)
    edges = links.induced(links.expand(base, w), w)
    hosts = graphs.page_keys(t("pages")).select(c("page_id").alias("node"), "host")
    return links.hubs_authorities(links.weighted(edges, variant, hosts, base), ITERS)


for _variant in _EDGES:
    query(f"hub_authority_{_variant}", f"WITH {EXPAND_SQL}, {hits_sql(_EDGES[_variant])} {_SCORES}")(lambda t, v=_variant: rounded(scores(t, v), "authority", "hub"))


def _top(by):
    return f"WITH {EXPAND_SQL}, {hits_sql(_EDGES['plain'])} SELECT topic, node, round({by}, 6) AS {by}, rank FROM (SELECT *, row_number() OVER (PARTITION BY topic ORDER BY round({by}, 9) DESC, node) AS rank FROM hits WHERE round({by}, 9) > 0) WHERE rank <= 20"


@query("top_authorities", _top("authority"))
def _(t):
    return rounded(links.top_authorities(scores(t)), "authority")


@query("top_hubs", _top("hub"))
def _(t):
    return rounded(links.top_hubs(scores(t)), "hub")


# Redirects: of pages that name one document, each page forwards to the next lower page.
_REDIRECTS = "red AS (SELECT page_id AS from_url, max(lower_page) AS to_url FROM (SELECT k.page_id, l.page_id AS lower_page FROM keys k JOIN keys l ON l.doc_id = k.doc_id AND l.lang = k.lang AND l.page_id < k.page_id) GROUP BY page_id), chain AS (WITH RECURSIVE r(origin, here, n) AS (SELECT dst, dst, 0 FROM (SELECT DISTINCT dst FROM web) UNION ALL SELECT origin, to_url, n + 1 FROM r JOIN red ON from_url = here WHERE n < 26) SELECT origin, here FROM r WHERE n <= 25 AND here NOT IN (SELECT from_url FROM red))"


def redirects(t):
    k = graphs.page_keys(t("pages")).select("page_id", "doc_id", "lang")
    low = k.select(c("page_id").alias("low"), "doc_id", "lang")
    return k.join(low, ["doc_id", "lang"]).where("low < page_id").groupBy(c("page_id").alias("from_url")).agg(F.max("low").alias("to_url"))


@query("resolve_redirects", f"WITH {b.WEB}, {_REDIRECTS} SELECT src, here AS dst FROM web JOIN chain ON origin = dst")
def _(t):
    return links.resolve_redirects(web(t), redirects(t))


# ---- promotion

SEEDS_SQL = "training AS (SELECT 0 AS epoch, topic, doc_id, 'seed' AS origin FROM (SELECT *, row_number() OVER (PARTITION BY topic ORDER BY doc_id) AS r FROM assigned WHERE topic NOT LIKE '%OTHERS') WHERE r <= 5)"


def seeds(t):
    from pyspark.sql import Window as W

    w = W.partitionBy("topic").orderBy("doc_id")
    return assigned(t).where(~c("topic").endswith("OTHERS")).withColumn("r", F.row_number().over(w)).where("r <= 5").select(F.lit(0).alias("epoch"), "topic", "doc_id", F.lit("seed").alias("origin"))


PROMOTE_SQL = f"""{EXPAND_SQL}, {hits_sql(_EDGES['plain'])}, {SEEDS_SQL}, conf AS (SELECT topic, doc_id, confidence FROM assigned WHERE topic NOT LIKE '%OTHERS'),
mu AS (SELECT topic, avg(confidence) AS mu FROM training JOIN conf USING (topic, doc_id) GROUP BY topic),
auth AS (SELECT topic, node AS doc_id FROM (SELECT *, row_number() OVER (PARTITION BY topic ORDER BY round(authority, 9) DESC, node) AS r FROM hits WHERE round(authority, 9) > 0) WHERE r <= 10),
best AS (SELECT topic, doc_id FROM (SELECT *, row_number() OVER (PARTITION BY topic ORDER BY round(confidence, 9) DESC, doc_id) AS r FROM conf) WHERE r <= 8),
cand AS (SELECT topic, doc_id, min(origin) AS origin FROM (SELECT *, 'auth' AS origin FROM auth UNION ALL SELECT *, 'conf' FROM best) GROUP BY ALL),
fresh AS (SELECT * FROM cand JOIN conf USING (topic, doc_id) JOIN mu USING (topic) WHERE round(confidence, 9) > round(mu, 9) AND doc_id NOT IN (SELECT doc_id FROM training)),
added AS (SELECT topic, doc_id, origin FROM (SELECT *, row_number() OVER (PARTITION BY topic ORDER BY round(confidence, 9) DESC, doc_id) AS r FROM fresh) WHERE r <= 8)"""


def _authorities(t):
    return links.top_authorities(scores(t), 10)


def _confidence(t):
    return assigned(t).where(~c("topic").endswith("OTHERS")).select("topic", "doc_id", "confidence")


@query("promote_gated", f"WITH {PROMOTE_SQL} SELECT 1 AS epoch, topic, doc_id, origin FROM (SELECT topic, doc_id, origin FROM training UNION ALL SELECT * FROM added)")
def _(t):
    return archetypes.promote(cut(seeds(t)), cut(_confidence(t)), _authorities(t), 10, 8)


@query("promote_drop_seeds", f"WITH {PROMOTE_SQL} SELECT 1 AS epoch, topic, doc_id, origin FROM (SELECT topic, doc_id, origin FROM training JOIN conf USING (topic, doc_id) JOIN mu USING (topic) WHERE round(confidence, 9) >= round(mu, 9) UNION ALL SELECT * FROM added)")
def _(t):
    return archetypes.promote(cut(seeds(t)), cut(_confidence(t)), _authorities(t), 10, 8, drop_seeds=True)


@query("baseline_promote_ungated", f"WITH {ASSIGNED_SQL}, {SEEDS_SQL} SELECT 1 AS epoch, topic, doc_id, 'seed' AS origin FROM training UNION ALL SELECT 1, topic, doc_id, 'conf' FROM assigned WHERE topic NOT LIKE '%OTHERS' AND doc_id NOT IN (SELECT doc_id FROM training)")
def _(t):
    return archetypes.promote(cut(seeds(t)), cut(_confidence(t)), _authorities(t), gate=False)


@query("apply_feedback", f"WITH {ASSIGNED_SQL}, {SEEDS_SQL}, fb AS (SELECT a.doc_id, a.topic, l.quality AS verdict FROM assigned a JOIN labels l ON l.doc_id = a.doc_id WHERE topic NOT LIKE '%OTHERS'), kept AS (SELECT * FROM training WHERE (topic, doc_id) NOT IN (SELECT (topic, doc_id) FROM fb WHERE verdict = 0)) SELECT * FROM kept UNION ALL SELECT 0, topic, doc_id, 'feedback' FROM fb WHERE verdict = 1 AND (topic, doc_id) NOT IN (SELECT (topic, doc_id) FROM kept)")
def _(t):
    a = assigned(t).where(~c("topic").endswith("OTHERS"))
    fb = a.join(t("labels"), "doc_id").select("doc_id", "topic", c("quality").alias("verdict"))
    return archetypes.apply_feedback(cut(seeds(t)), fb)


@query("retrain_due", f"WITH {ASSIGNED_SQL} SELECT topic, count(*) FILTER (round(confidence, 9) > 0.7) AS confident, count(*) FILTER (round(confidence, 9) > 0.7) >= 10 AS due FROM assigned GROUP BY topic")
def _(t):
    return archetypes.retrain_due(assigned(t), 10, 0.7)


# ---- plain link baselines

SEED2_SQL = "seeds AS (SELECT page_id AS node FROM keys WHERE lang = 'de' AND page_id IN (SELECT src FROM web) ORDER BY page_id LIMIT 2)"


def seed_pages(t, w, lang="de", n=2):
    """The n lowest pages of a language that have links."""
    k = graphs.page_keys(t("pages")).where(c("lang") == lang).select(c("page_id").alias("node"))
    return k.join(w.select(c("src").alias("node")).distinct(), "node", "left_semi").orderBy("node").limit(n)


@query("baseline_unfocused_crawl", f"WITH RECURSIVE {b.WEB}, {SEED2_SQL}, r(node, depth) AS (SELECT node, 0 FROM seeds UNION SELECT dst, depth + 1 FROM r JOIN web ON src = node WHERE depth < 5) SELECT node, min(depth) AS depth FROM r GROUP BY node")
def _(t):
    w = cut(web(t))
    return baselines.crawl_unfocused(w, seed_pages(t, w), 5)


@query("baseline_vicinity", f"WITH {b.WEB}, {SEED2_SQL}, two AS (SELECT src AS a, dst AS b FROM web UNION SELECT dst, src FROM web), one AS (SELECT node FROM seeds UNION SELECT b FROM seeds JOIN two ON a = node) SELECT node FROM one UNION SELECT b FROM one JOIN two ON a = node")
def _(t):
    w = cut(web(t))
    return baselines.vicinity(w, seed_pages(t, w), 2)


AUTHORITY_SQL = "authority AS (SELECT host, lang, host || '/' || lang || '/' AS prefix, count(*) AS n_pub, row_number() OVER (ORDER BY count(*) DESC, host || '/' || lang || '/') AS rank FROM keys GROUP BY host, lang)"


@query("baseline_authority_list", f"WITH {b.KEYS}, {AUTHORITY_SQL} SELECT * FROM authority")
def _(t):
    return baselines.authority_list(graphs.page_keys(t("pages")))


@query("baseline_indegree", f"WITH {b.WEB} SELECT dst AS node, CAST(count(*) AS DOUBLE) AS score FROM web GROUP BY dst")
def _(t):
    return baselines.global_authority(web(t))


def _walk(iters):
    out = "outs AS (SELECT src, count(*) AS deg FROM web GROUP BY src), nn AS (SELECT src AS node FROM web UNION SELECT dst FROM web), s0 AS (SELECT node, 1.0 / (SELECT count(*) FROM nn) AS score FROM nn)"
    for i in range(1, iters + 1):
        out += f", x{i} AS MATERIALIZED (SELECT nn.node, coalesce(sum(score / deg), 0) AS x FROM nn LEFT JOIN (SELECT dst, score, deg FROM web JOIN outs USING (src) JOIN s{i - 1} ON node = src) g ON g.dst = nn.node GROUP BY nn.node), s{i} AS MATERIALIZED (SELECT node, 0.15 / (SELECT count(*) FROM nn) + 0.85 * (x + (1 - (SELECT sum(x) FROM x{i})) / (SELECT count(*) FROM nn)) AS score FROM x{i})"
    return out


@query("baseline_random_walk", f"WITH {b.WEB}, {_walk(5)} SELECT node, round(score, 6) AS score FROM s5")
def _(t):
    return rounded(baselines.global_authority(web(t), "walk", 5), "score")
