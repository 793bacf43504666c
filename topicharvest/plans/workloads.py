"""The experiments, re-expressed on the given tables."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions import urls
from ..functions.htmlparse import html_text
from ..functions.text import tokens
from ..operators import archetypes, baselines, cluster, crawl, estimate, evaluate, features, focus, learn, links, meta, search, svm, tree, weights
from ..operators.ranking import global_rank
from ..session import BROADCAST_KEYS, cut, kept, shared_folder, small
from ..sources import graphs
from . import sqlbase as b
from .analysis import _Q, _parts, postings, query_vectors, rounded, training_lang, training_toxic
from .classification import LEVEL1, SCORES_SQL, corpus, prepared, rated, spaces, toxic_terms, train_sql
from .crawling import WHOLE, german
from .linkage import SEED2_SQL, hits_sql, redirects, seed_pages, web
from .registry import query

c = F.col


# ---- the portal: two seeds, negatives from elsewhere, learning without the gate, then harvest


@dataclass
class Portal:
    learned: learn.Learned
    paused: crawl.CrawlState  # after a tenth of the pages
    state: crawl.CrawlState
    keys: DataFrame
    start: DataFrame  # training of epoch 0


def portal_store(t, seeds, graph=None):
    """(the pages with what a fetch of them tells, the links with redirects resolved, the analysed pages) as a store.

    A page's fetch fails if the event of its number is an error and the number divides by 4; the seeds were fetched before.
    """
    failed = t("events").where("event_type = 'error' and event_id % 4 = 0").select(c("event_id").alias("page_id"), F.lit(True).alias("failed"))
    kept = seeds.select(c("node").alias("page_id"), F.lit(True).alias("seed"))
    pages = t("pages").join(failed, "page_id", "left").join(F.broadcast(kept), "page_id", "left")
    w = cut(links.resolve_redirects(cut(web(t)) if graph is None else graph, redirects(t)).where("src <> dst").distinct())
    texts = t("pages").select(c("page_id").alias("doc_id"), "html")
    ok = c("failed").isNull() | c("seed").isNotNull()
    return crawl.Store(cut(crawl.checked_pages(pages, ok)), w, weights.term_freq(html_text(texts)), 32), w


def portal(t, lang: str = "de", others: int = 400, batch: int = 300, learning: int = 200) -> Portal:
    """Learning on the seeds' domains admits every positive document, those of the catch-all class included; the harvest begins with
    the best hubs, is paused after a tenth of the pages, saved, loaded and run to the end."""
    graph = cut(web(t))
    seeds = cut(seed_pages(t, graph, lang))
    store, w = portal_store(t, seeds, graph)
    hosts_ = store.pages.select("node", "host")
    keys = cut(graphs.page_keys(t("pages")))
    negative = keys.where(c("lang") != lang).select(c("page_id").alias("doc_id")).orderBy("doc_id").limit(others)
    training = seeds.select(F.lit(0).alias("epoch"), F.lit(lang).alias("topic"), c("node").alias("doc_id"), F.lit("seed").alias("origin"))
    training = cut(training.unionByName(negative.select(F.lit(0).alias("epoch"), F.lit("OTHERS").alias("topic"), "doc_id", F.lit("others").alias("origin"))))
    topics = t.spark.createDataFrame([(lang, "ROOT"), ("OTHERS", "ROOT")], "topic string, parent string")
    named = cut(seeds.select("node", F.lit(lang).alias("topic")))
    domains = cut(seeds.join(hosts_, "node").select(urls.domain(c("host")).alias("domain")).distinct())
    first = crawl.CrawlConfig.learning(domains, batch=batch, per_host=2, per_domain=5, slots=32)
    learned = learn.learn(crawl.seed_state(named, hosts_), store, w, store.postings, training, topics, learn.LearnConfig(gate=False, epochs=1, retrain_after=learning), first, others="OTHERS")
    state = learn.harvest_state(learned, named, hosts_)
    config = crawl.CrawlConfig.polite(batch=batch, share=0.25)
    paused = learn.harvest(learned, state, store, w, replace(config, max_pages=max(1, t("pages").count() // 10)))
    at = shared_folder(t.spark, "portal-state")
    paused.save(at)
    return Portal(learned, paused, learn.harvest(learned, crawl.CrawlState.load(t.spark, at, paused.round), store, w, config), keys, training)


def harvested(state):
    return state.log.where("phase = 'harvesting'")


@query("workload_portal")
def _(t):
    """node, topic, confidence, depth, accepted, outcome, on_topic after the harvest."""
    p = portal(t)
    depth = harvested(p.state).groupBy("node").agg(F.min("depth").alias("depth"))
    k = p.keys.select(c("page_id").alias("node"), (c("lang") == "de").alias("on_topic"))
    return rounded(p.state.visited.join(depth, "node").join(k, "node").select("node", "topic", "confidence", "depth", "accepted", "outcome", "on_topic"), "confidence")


@query("workload_two_budgets")
def _(t):
    """The six counters of the portal's harvest at the pause after a tenth of the pages and at its end."""
    p = portal(t)
    each = [evaluate.crawl_summary(harvested(s)).select(F.lit(n).alias("budget"), "*") for n, s in (("tenth", p.paused), ("exhausted", p.state))]
    return each[0].unionByName(each[1])


@query("workload_portal_training")
def _(t):
    """Training documents of the portal before and after learning."""
    return portal(t).learned.history


@query("workload_session_cuts", "WITH z AS (SELECT min(ts) AS t0 FROM events) SELECT part, count(*) AS visited, count(DISTINCT user_id) AS hosts, count(*) FILTER (event_type <> 'error') AS stored FROM (SELECT e.*, unnest(CASE WHEN ts <= t0 + INTERVAL 90 HOUR THEN ['short', 'long'] ELSE ['long'] END) AS part FROM events e, z) GROUP BY part")
def _(t):
    """The log cut at an eighth of its time and at its end: counters grow as the session does."""
    e = t("events").withColumn("us", F.unix_micros(c("ts").cast("timestamp")))
    start = F.broadcast(e.agg(F.min("us").alias("t0")))
    part = F.when(c("us") <= c("t0") + 90 * 3_600_000_000, F.array(F.lit("short"), F.lit("long"))).otherwise(F.array(F.lit("long")))
    return e.crossJoin(start).select("*", F.explode(part).alias("part")).groupBy("part").agg(F.count(F.lit(1)).alias("visited"), F.count_distinct("user_id").alias("hosts"), F.count_if(c("event_type") != "error").alias("stored"))


def authorities_found(p: Portal) -> DataFrame:
    """budget, cut, n_results, found_top, found_all: directories of the yardstick within the portal's best 10, 50 and all results."""
    yardstick = cut(baselines.authority_list(p.keys))
    out = None
    for name, state in (("tenth", p.paused), ("exhausted", p.state)):
        found = state.visited.where("accepted").join(p.keys.select(c("page_id").alias("node"), "host", "path"), "node")
        one = evaluate.cut_table(found.select("node", "confidence", "host", "path"), yardstick, [10, 50, 1_000_000_000], 20).withColumn("budget", F.lit(name))
        out = one if out is None else out.unionByName(one)
    return out


@query("workload_authorities_found")
def _(t):
    return authorities_found(portal(t))


_TRADE_CUTS = "WITH r AS (SELECT o_custkey AS node, count(*) AS n FROM orders GROUP BY 1), a AS (SELECT *, row_number() OVER (ORDER BY n DESC, node) AS rank FROM r), z AS (SELECT c_custkey AS node, row_number() OVER (ORDER BY c_acctbal DESC, c_custkey) AS r, count(*) OVER () AS total FROM customer), k AS (SELECT * FROM (VALUES (0, 0.05), (1, 0.25), (2, 1.0)) v(cut, share)) SELECT cut, count(*) FILTER (r <= share * total AND rank <= total * 0.1) AS found_top, count(*) FILTER (r <= share * total) AS found_all FROM a JOIN z USING (node) CROSS JOIN k GROUP BY cut"


@query("workload_authorities_trade", _TRADE_CUTS)
def _(t):
    """Customers by orders are the yardstick, by balance the crawl's confidence; cuts at 5, 25 and 100 per cent."""
    a = t("orders").groupBy(c("o_custkey").alias("node")).agg(F.count(F.lit(1)).alias("n"))
    a = global_rank(a, [c("n").desc(), c("node")])
    z = t("customer").select(c("c_custkey").alias("node"), "c_acctbal")
    n = z.count()
    z = global_rank(z, [c("c_acctbal").desc(), c("node")], "r")
    cuts = F.explode(F.array(*[F.struct(F.lit(i).alias("cut"), F.lit(s * n).alias("upto")) for i, s in enumerate((0.05, 0.25, 1.0))]))
    both = a.join(z, "node").select("*", cuts.alias("k"))
    return both.groupBy(c("k.cut").alias("cut")).agg(F.count_if((c("r") <= c("k.upto")) & (c("rank") <= 0.1 * n)).alias("found_top"), F.count_if(c("r") <= c("k.upto")).alias("found_all"))


# ---- the expert query: a classifier from seven inspected hits drives a crawl, and its positives are searched

SEEN, SHOWN, PER_MINUTE = 20, 10, 1_700  # links inspected for training, results inspected, URLs a minute of the reference's crawl
_EXPERT = f"""WITH RECURSIVE {b.TFIDF}, {b.UNIT.removeprefix(b.TFIDF + ', ')}, {_Q}, {b.COPY},
top AS (SELECT doc_id FROM cos WHERE item_id = 0 ORDER BY round(score, 6) DESC, doc_id LIMIT 7),
neg AS (SELECT doc_id FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM cos WHERE item_id = 0) ORDER BY doc_id LIMIT 50),
training AS (SELECT 'ROOT' AS parent, 'expert' AS topic, doc_id FROM top UNION ALL SELECT 'ROOT', 'OTHERS', doc_id FROM neg),
{train_sql()}, {SCORES_SQL}, {LEVEL1}, cls AS MATERIALIZED (SELECT doc_id, topic = 'expert' AS yes, confidence FROM l1),
r(node, tunnel, depth) AS (SELECT doc_id, CASE WHEN yes THEN 0 ELSE 1 END, 0 FROM top JOIN cls USING (doc_id)
  UNION SELECT dst, CASE WHEN yes THEN 0 ELSE tunnel + 1 END, depth + 1 FROM r JOIN copy ON src = node JOIN cls ON cls.doc_id = dst WHERE tunnel <= 2 AND depth < 7),
near AS (SELECT node, min(depth) AS depth, min(tunnel) = 0 AS accepted FROM r GROUP BY node),
best AS (SELECT doc_id, round(score, 6) AS score FROM cos WHERE item_id = 1 AND doc_id IN (SELECT node FROM near WHERE accepted) ORDER BY round(score, 6) DESC, doc_id LIMIT {SHOWN})"""


def expert(t):
    """(the crawl's end, the first depth of each document, the vectors, the idf): seven hits of a passage against fifty documents that
    share no word with it; links are followed level by level, seven deep, through tunnels of two."""
    v, idf_ = _parts(t)
    unit = cut(weights.unit(v))
    v = cut(v)
    q = query_vectors(t, idf_).where("item_id = 0").select("feature", "w")
    top = cut(baselines.keyword_top(v, q, 7).select("doc_id"))
    met = v.join(F.broadcast(q.select("feature")), "feature", "left_semi").select("doc_id").distinct()
    others = t("documents").select("doc_id").join(met, "doc_id", "left_anti").orderBy("doc_id").limit(50)
    one = lambda df, topic: df.select(F.lit("ROOT").alias("parent"), F.lit(topic).alias("topic"), "doc_id")
    trn = cut(one(top, "expert").unionByName(one(others, "OTHERS")))
    chosen = features.select_features(features.mutual_information(postings(t), trn))
    trained = svm.train_subgradient(svm.examples(unit, trn, chosen), 0.05, 5)
    nodes = t("documents").select(c("doc_id").alias("node"), c("source").alias("host"))
    seeds = crawl.seed_state(top.select(c("doc_id").alias("node"), F.lit("expert").alias("topic")), nodes)
    judge = crawl.by_model(unit, trained, trn.select("topic", "parent").distinct())
    state = crawl.crawl(seeds, nodes, cut(graphs.copy_links(t("documents"))), judge, crawl.CrawlConfig(order="fifo", max_depth=7, **WHOLE))
    return state, state.log.groupBy("node").agg(F.min("depth").alias("depth")), v, idf_


@query("workload_expert_crawl", f"{_EXPERT} SELECT node, depth, accepted FROM near")
def _(t):
    state, depth, _, _ = expert(t)
    return state.visited.select("node", "accepted").join(depth, "node").select("node", "depth", "accepted")


def expert_hits(t, state, v, idf_):
    inside = v.join(state.visited.where("accepted").select(c("node").alias("doc_id")), "doc_id", "left_semi")
    s = cut(weights.cosine(query_vectors(t, idf_).where("item_id = 1"), inside, "item_id", "doc_id").select("doc_id", "score"))
    return search.rank_by(s, s, n=SHOWN).select("doc_id", "score")


@query("workload_expert_filter", f"{_EXPERT} SELECT * FROM best")
def _(t):
    """A second passage searched within what the crawl took for the topic, best ten by cosine."""
    state, _, v, idf_ = expert(t)
    return expert_hits(t, state, v, idf_)


@query("workload_human_effort", f"{_EXPERT}, n AS (SELECT (SELECT count(*) FROM best) AS shown, (SELECT count(*) FROM near) AS visited) SELECT {SEEN} + shown AS links_inspected, round(visited / {PER_MINUTE}.0 + ({SEEN} + shown) * 6 / 60.0, 6)::DOUBLE AS minutes FROM n")
def _(t):
    """What a person looks at for the expert query, with the crawl's pages at the rate that the reference reports."""
    state, _, v, idf_ = expert(t)
    return evaluate.human_cost(t.spark, SEEN, expert_hits(t, state, v, idf_).count(), state.visited.count() / PER_MINUTE)


@query("workload_target_rank", f"WITH {b.TFIDF}, {_Q}, ranked AS (SELECT item_id, doc_id, row_number() OVER (PARTITION BY item_id ORDER BY round(score, 6) DESC, doc_id) AS rank FROM cos), hit AS (SELECT item_id, doc_id FROM benchmark b JOIN documents d ON contains(d.text, b.text)) SELECT item_id, doc_id, rank FROM ranked JOIN hit USING (item_id, doc_id)")
def _(t):
    """Where the documents that really hold a passage stand in the plain ranking."""
    v, idf_ = _parts(t)
    s = weights.cosine(query_vectors(t, idf_), v, "item_id", "doc_id")
    ranked = s.withColumn("rank", F.row_number().over(W.partitionBy("item_id").orderBy(F.round("score", 6).desc(), "doc_id")).cast("long"))
    # a passage's inner words stand in the document as they are; documents with the rarest of them are compared
    passages = t("benchmark").select("item_id", c("text").alias("passage"), F.filter(tokens(c("text")), lambda w: w != "").alias("ws"))
    inner = passages.select("item_id", F.explode(F.slice("ws", 2, F.greatest(F.size("ws") - 2, F.lit(0)))).alias("term")).distinct()
    p = postings(t)
    rarest = inner.join(weights.doc_freq(p), "term").groupBy("item_id").agg(F.min_by("term", F.struct("df", "term")).alias("term"))
    candidates = p.select("doc_id", "term").join(rarest, "term").select("item_id", "doc_id")
    # passages of two words or less have no inner word
    short = small(passages.join(inner, "item_id", "left_anti").where(c("passage").isNotNull()).select("item_id", c("passage").alias("few")))
    candidates = candidates.unionByName(t("documents").join(short, F.contains(c("text"), c("few"))).select("item_id", "doc_id"))
    holds = candidates.distinct().join(passages.select("item_id", "passage"), "item_id").join(t("documents").select("doc_id", "text"), "doc_id").where(F.contains(c("text"), c("passage")))
    return ranked.join(holds.select("item_id", "doc_id"), ["item_id", "doc_id"]).select("item_id", "doc_id", "rank")


# ---- ablations


@query("workload_feature_example", f"WITH {b.POSTINGS}, {b.TRAIN_TOXIC}, {b.MI} SELECT topic, string_agg(term, ' ' ORDER BY rank) AS terms FROM (SELECT topic, term, row_number() OVER (PARTITION BY parent, topic ORDER BY round(mi, 12) DESC, term) AS rank FROM (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY parent, topic ORDER BY tf DESC, term) AS r FROM mis) WHERE r <= 5000)) WHERE rank <= 9 GROUP BY topic")
def _(t):
    """The nine best terms of each toxicity class among its siblings."""
    top = features.select_features(features.mutual_information(postings(t), training_toxic(t)), 9)
    return top.groupBy("topic").agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("rank", "term"))), lambda x: x["term"]), " ").alias("terms"))


def _held_out(t, label):
    held = t("documents").join(t("labels"), "doc_id").where((c("doc_id") % 5 == 0) & c(label).isNotNull())
    return held.select("doc_id", c("lang").alias("parent"), F.concat("lang", F.when(c("toxic") == 1, "/toxic").otherwise("/civil")).alias("is"))


@query("workload_meta_vs_single")
def _(t):
    """rule, n, yes, precision, recall, abstained on the held-out fold: each space alone and the three combinations.

    For all topics together (part "all") and for the rare, toxic ones alone (part "toxic").
    """
    vs, xs, trn = spaces(t, rated(t))
    trained = svm.train_dual(kept(features.combine(*xs.values())), balance=True)
    est = cut(estimate.xi_alpha(trained.duals, trained.meta))
    held = cut(_held_out(t, "toxic"))
    votes = None
    for space, v in vs.items():
        own = svm.Trained(trained.model.where(c("space") == space), trained.meta.where(c("space") == space))
        some = svm.decide(v.join(small(held.select("doc_id"), BROADCAST_KEYS), "doc_id", "left_semi"), own, held.select("doc_id"))
        votes = some if votes is None else votes.unionByName(some)
    votes = kept(votes)
    truth = held.join(F.broadcast(trn.select("topic", "parent").distinct()), "parent").select("doc_id", "topic", F.when(c("is") == c("topic"), 1).otherwise(-1).alias("y"))
    out = votes.select("doc_id", "topic", "res", c("space").alias("rule"))
    for name, rule in (("unanimous", meta.meta_unanimous(votes, len(vs))), ("majority", meta.meta_majority(votes)), ("weighted", meta.meta_weighted(votes, est))):
        out = out.unionByName(rule.select("doc_id", "topic", "res", F.lit(name).alias("rule")))
    out = out.withColumn("part", F.explode(F.when(c("topic").endswith("/toxic"), F.array(F.lit("all"), F.lit("toxic"))).otherwise(F.array(F.lit("all")))))
    return rounded(evaluate.decisions(cut(out), truth, ["part", "rule"]), "precision", "recall", "abstained")


def drift_tables(t):
    """(postings, unit vectors, copy graph, first training) of the rounds with and without the gate."""
    p, v, trn, _ = corpus(t, training_lang(t, 5))
    return p, v, cut(graphs.copy_links(t("documents"))), trn


def drift(t, gate: bool, rounds: int = 5, tables=None) -> DataFrame:
    """epoch, topic, doc_id, origin over rounds of promotion: candidates are the best authorities of the copy graph and the most confident."""
    p, v, web_, trn = drift_tables(t) if tables is None else tables
    training = cut(trn.select(F.lit(0).alias("epoch"), "topic", "doc_id", F.lit("seed").alias("origin")))
    history = training
    for _ in range(rounds):
        labelled = training.select(F.lit("ROOT").alias("parent"), "topic", "doc_id")
        chosen = cut(features.select_features(features.mutual_information(p, small(labelled, BROADCAST_KEYS))))
        trained = svm.train_subgradient(svm.examples(v, labelled, chosen), 0.05, 4)
        every = kept(svm.decide(v, trained, t("documents")))
        said = cut(every.where("res = 1").select("topic", "doc_id", "confidence"))
        if gate:
            base = said.select("topic", c("doc_id").alias("node"), "confidence")
            edges = links.induced(links.expand(base, web_), web_)
            best = links.top_authorities(links.hubs_authorities(links.weighted(edges, "relevance", None, base), 3))
            # training documents count towards the mean with whatever confidence they have
            own = every.join(training.select("topic", "doc_id"), ["topic", "doc_id"]).select("topic", "doc_id", "confidence")
            said = cut(said.unionByName(own).groupBy("topic", "doc_id").agg(F.max("confidence").alias("confidence")))
        else:
            best = t.spark.createDataFrame([], "topic string, node long, rank long")
        new = cut(archetypes.promote(training, said, best, gate=gate))
        same = new.count() == training.count() and new.join(training, ["topic", "doc_id"], "left_anti").isEmpty()
        training, history = new, history.unionByName(new)
        if same:
            break
    return cut(history)


@query("workload_archetype_gate")
def _(t):
    """gate, epoch, n, purity: how training changes over five rounds with and without the gate, or until nothing changes."""
    truth = t("documents").select("doc_id", c("lang").alias("truth"))
    rows, tables = None, drift_tables(t)
    for gate in (True, False):
        one = drift(t, gate, tables=tables).join(truth, "doc_id").groupBy("epoch").agg(F.count(F.lit(1)).alias("n"), F.avg((c("truth") == c("topic")).cast("double")).alias("purity")).withColumn("gate", F.lit(gate))
        rows = one if rows is None else rows.unionByName(one)
    return rounded(rows, "purity")


def _catch_all_sql() -> str:
    pools = {
        "siblings": f"SELECT DISTINCT doc_id FROM (WITH {b.TRAIN_LANG} SELECT * FROM training) WHERE topic <> 'de' ORDER BY doc_id LIMIT 50",
        "arbitrary": "SELECT doc_id FROM documents WHERE lang <> 'de' ORDER BY md5('others ' || CAST(doc_id AS VARCHAR)), doc_id LIMIT 50",
        "common": "SELECT doc_id FROM uvec JOIN (SELECT feature, count(*) AS df FROM uvec GROUP BY feature) USING (feature) WHERE doc_id IN (SELECT doc_id FROM documents WHERE lang <> 'de') GROUP BY doc_id ORDER BY round(avg(df), 6) DESC, doc_id LIMIT 50",
    }
    one = "SELECT '{n}' AS strategy, * FROM (WITH training AS (SELECT 'ROOT' AS parent, 'de' AS topic, doc_id FROM documents WHERE lang = 'de' ORDER BY doc_id LIMIT {k}), others AS ({pool}), training2 AS (SELECT * FROM training UNION ALL SELECT 'ROOT', 'OTHERS', doc_id FROM others), {train}, {scores} SELECT round(coalesce(count(*) FILTER (round(f, 9) > 0 AND lang = 'de') / nullif(count(*) FILTER (round(f, 9) > 0), 0), 0), 6) AS precision, round(count(*) FILTER (round(f, 9) > 0 AND lang = 'de') / count(*) FILTER (lang = 'de'), 6) AS recall FROM scores JOIN documents USING (doc_id) WHERE topic = 'de')"
    train = train_sql().replace("JOIN training ", "JOIN training2 ").replace("FROM training", "FROM training2")
    return f"WITH {b.UNIT} " + " UNION ALL ".join(one.format(n=n, k=b.N_TRAIN, pool=p, train=train, scores=SCORES_SQL) for n, p in pools.items())


@query("workload_catch_all", _catch_all_sql())
def _(t):
    """strategy, precision, recall of a German classifier against three populations of the catch-all class."""
    v, trn, _ = prepared(t, training_lang(t))
    p = cut(postings(t))
    positive = trn.where("topic = 'de'")
    out = None
    truth = t("documents").select("doc_id", F.when(c("lang") == "de", 1).otherwise(-1).alias("y"), F.lit("de").alias("topic"))
    for strategy in ("siblings", "arbitrary", "common"):
        pool = t("documents").where("lang <> 'de'")
        other = tree.others_sample(pool, strategy, 50, v, trn.where("topic <> 'de'")).select(F.lit("ROOT").alias("parent"), F.lit("OTHERS").alias("topic"), "doc_id")
        both = cut(positive.unionByName(other))
        chosen = features.select_features(features.mutual_information(p, both))
        x = svm.examples(v, both, chosen).where("topic = 'de'")
        res = svm.decide(v, svm.train_subgradient(x, 0.05, 5), t("documents"))
        one = evaluate.decisions(res, truth, ["topic"]).select(F.lit(strategy).alias("strategy"), "precision", "recall")
        out = one if out is None else out.unionByName(one)
    return rounded(out, "precision", "recall")


def _reach_rows(rule: str, accept: str, web: str = "web") -> str:
    """Rows (rule, tunnel_max, visited, german) of a focus rule over a graph: `accept` says when a page of class c reached from topic is taken."""
    return f"""SELECT '{rule}' AS rule, most AS tunnel_max, count(DISTINCT node) AS visited, count(DISTINCT node) FILTER (lang = 'de') AS german FROM (
  WITH RECURSIVE r(node, topic, tunnel, most) AS (SELECT node, 'de', 0, m FROM seeds, (VALUES (0), (1), (2)) v(m)
    UNION SELECT dst, CASE WHEN {accept} THEN c.topic ELSE r.topic END, CASE WHEN {accept} THEN 0 ELSE tunnel + 1 END, most FROM r JOIN {web} ON src = r.node JOIN classes c ON c.node = dst WHERE tunnel <= most)
  SELECT * FROM r) JOIN keys ON page_id = node GROUP BY most"""


_REAL = "c.topic <> 'ROOT/OTHERS'"
_ABLATION = f"WITH {b.WEB}, {SEED2_SQL}, plain AS (SELECT * FROM title UNION SELECT * FROM lifted), classes AS (SELECT page_id AS node, CASE WHEN lang IN ('de', 'fr') THEN lang ELSE 'ROOT/OTHERS' END AS topic FROM keys), rows AS ({' UNION ALL '.join([_reach_rows('soft', _REAL), _reach_rows('sharp', _REAL + ' AND c.topic = r.topic'), _reach_rows('none', 'TRUE'), _reach_rows('soft, no directories', _REAL, 'plain')])}) SELECT * FROM rows"


@query("workload_tunnels", _ABLATION)
def _(t):
    """Pages visited and German pages found by focus rule, tunnel length and graph; the topics are German and French."""
    with_dirs, out = cut(web(t)), None
    without = cut(graphs.web(t("pages"), t("documents"), with_dirs=False))
    k = graphs.page_keys(t("pages")).select(c("page_id").alias("node"), "lang")
    kinds = cut(k.select("node", F.when(c("lang").isin("de", "fr"), c("lang")).otherwise("ROOT/OTHERS").alias("topic"), "lang"))
    seeds = cut(seed_pages(t, with_dirs))
    for rule, w in (("soft", with_dirs), ("sharp", with_dirs), ("none", with_dirs), ("soft, no directories", without)):
        for n in (0, 1, 2) if rule != "none" else (2,):
            one = focus.reach(w, kinds.select("node", "topic"), seeds, rule.split(",")[0], n).join(kinds, "node").agg(F.count(F.lit(1)).alias("visited"), F.count_if(c("lang") == "de").alias("german"))
            # without focus no page is rejected, so tunnels play no part
            one = one.withColumns({"rule": F.lit(rule), "tunnel_max": F.explode(F.array(F.lit(0), F.lit(1), F.lit(2))) if rule == "none" else F.lit(n)})
            out = one if out is None else out.unionByName(one)
    return out.select("rule", "tunnel_max", "visited", "german")


@query("workload_feature_counts")
def _(t):
    """k, estimated precision and held-out precision of the toxicity classifiers."""
    _, v, trn, chosen = toxic_terms(t, rated(t))
    trained = svm.train_dual(svm.by_count(svm.examples(v, trn, chosen), chosen, (250, 500, 1000, 2000)))
    est = estimate.xi_alpha(trained.duals, trained.meta).groupBy(c("space").alias("k")).agg(F.avg("prec").alias("estimated"))
    held = cut(_held_out(t, "toxic"))
    truth = held.join(F.broadcast(trn.select("topic", "parent").distinct()), "parent").select("doc_id", "topic", F.when(c("is") == c("topic"), 1).otherwise(-1).alias("y"))
    votes = svm.decide(v.join(small(held.select("doc_id"), BROADCAST_KEYS), "doc_id", "left_semi"), trained, held.select("doc_id")).withColumnRenamed("space", "k")
    return rounded(est.join(evaluate.decisions(votes, truth, ["k"]).select("k", "precision"), "k"), "estimated", "precision")


@query("workload_sub_classes")
def _(t):
    """k, impurity, chosen for the English documents over their languages' best terms."""
    v, _, chosen = prepared(t, training_lang(t))
    names = [r[0] for r in chosen.where("topic = 'en'").orderBy("rank").limit(40).select("term").collect()]
    en = t("documents").where("lang = 'en'").select("doc_id")
    packed = v.join(en, "doc_id", "left_semi").where(c("feature").isin(names)).groupBy("doc_id").agg(F.map_from_entries(F.collect_list(F.struct("feature", "w"))).alias("m"))
    points = cut(en.join(packed, "doc_id", "left").select(c("doc_id").alias("id"), F.array(*[F.coalesce(F.try_element_at("m", F.lit(n)), F.lit(0.0)) for n in names]).alias("v")))
    terms = v.join(en, "doc_id", "left_semi").where(c("feature").isin(names)).select(c("doc_id").alias("id"), c("feature").alias("label"), c("w").alias("weight"))
    return cluster.choose_k(points, cut(terms), (2, 3, 4), 3)


_TRADE_EDGES = "SELECT topic, src, dst, 1.0::DOUBLE AS wa, 1.0::DOUBLE AS wh FROM trade"


@query("workload_trade_hits", f"WITH {b.TRADE}, {hits_sql(_TRADE_EDGES, 3)}, half AS (SELECT topic, node, round(authority, 6) AS authority FROM a3x) SELECT topic, count(*) AS n, round(max(authority), 6) AS most FROM half GROUP BY topic".replace("a3x", "(SELECT topic, node, x AS authority FROM a3)"))
def _(t):
    """Hub and authority scores of customers and parts in all part types at once; the largest authority of each type."""
    e = graphs.trade_links(t)
    # customers and parts are numbered apart: negative ids are customers
    e = e.select("topic", (-c("src") - 1).alias("src"), "dst")
    s = links.hubs_authorities(links.weighted(e), 3).where("node >= 0")
    return s.groupBy("topic").agg(F.count(F.lit(1)).alias("n"), F.round(F.max("authority"), 6).alias("most"))


@query("workload_portal_directory", "SELECT p_type AS topic, p_brand AS brand, count(*) AS n FROM part GROUP BY ROLLUP (p_type, p_brand)")
def _(t):
    return t("part").rollup(c("p_type").alias("topic"), c("p_brand").alias("brand")).agg(F.count(F.lit(1)).alias("n"))


def _ranks(name: str, queries: str) -> str:
    return f"{name}c AS (SELECT q.conv_id AS q, d.conv_id AS d, sum(q.w * d.w) AS s FROM {queries} q JOIN dv d USING (term) GROUP BY ALL), {name} AS (SELECT *, row_number() OVER (PARTITION BY q ORDER BY round(s, 9) DESC, d) AS r FROM {name}c)"


_SIDES = ", ".join(f"{n}t AS (SELECT conv_id, term, count(*) AS tf FROM (SELECT conv_id, unnest({b.words('text')}) AS term FROM conversations WHERE role = '{role}') GROUP BY ALL)" for n, role in (("us", "user"), ("as", "assistant")))
_DIALOGUE = f"""WITH {_SIDES}, di AS (SELECT term, ln(CAST((SELECT count(DISTINCT conv_id) FROM ast) AS DOUBLE) / count(*)) AS idf FROM ast GROUP BY term),
draw AS (SELECT conv_id, term, tf * idf AS w FROM ast JOIN di USING (term) WHERE tf * idf <> 0), dv AS (SELECT conv_id, term, w / sqrt(sum(w * w) OVER (PARTITION BY conv_id)) AS w FROM draw),
qv AS (SELECT conv_id, term, tf * idf AS w FROM ust JOIN di USING (term) WHERE conv_id % 100 = 0 AND tf * idf <> 0), {_ranks('first', 'qv')},
q2 AS (SELECT conv_id, term, sum(w) AS w FROM (SELECT conv_id, term, w / sqrt(sum(w * w) OVER (PARTITION BY conv_id)) AS w FROM qv UNION ALL SELECT q, term, 0.5 * w FROM first JOIN dv ON dv.conv_id = d WHERE r = 1) GROUP BY ALL), {_ranks('second', 'q2')}
SELECT f.q AS conv_id, f.d AS best, s.d AS best_after, (SELECT any_value(r) FROM first x WHERE x.q = f.q AND x.d = f.q) AS own, (SELECT any_value(r) FROM second x WHERE x.q = f.q AND x.d = f.q) AS own_after FROM first f JOIN second s ON s.q = f.q WHERE f.r = 1 AND s.r = 1"""


@query("workload_dialogue", _DIALOGUE)
def _(t):
    """User turns of every hundredth conversation search the assistants' turns of all; the best hit is fed back and the search repeated.

    conv_id, best, best_after (first hits), own, own_after (ranks of the conversation's own answer).
    """
    side = lambda role: cut(weights.term_freq(t("conversations").where(c("role") == role), key="conv_id"))
    u, a = side("user"), side("assistant")
    idf_ = cut(weights.idf(weights.doc_freq(a), a.select("conv_id").distinct().count()))
    d = cut(weights.tfidf(a, idf_, "conv_id", norm=True)).withColumnsRenamed({"conv_id": "d", "w": "wd"})
    q = cut(weights.tfidf(u.where("conv_id % 100 = 0"), idf_, "conv_id"))

    def ranks(queries):
        s = queries.join(d, "feature").groupBy("conv_id", "d").agg(F.sum(c("w") * c("wd")).alias("s"))
        return cut(s.withColumn("r", F.row_number().over(W.partitionBy("conv_id").orderBy(F.round("s", 9).desc(), "d")).cast("long")).where((c("r") == 1) | (c("d") == c("conv_id"))))

    first = ranks(q)
    fed = first.where("r = 1").join(d, "d").select("conv_id", "feature", (0.5 * c("wd")).alias("w"))
    second = ranks(weights.unit(q, "conv_id").unionByName(fed).groupBy("conv_id", "feature").agg(F.sum("w").alias("w")))
    best = lambda df, n, own: df.groupBy("conv_id").agg(F.min(F.when(c("r") == 1, c("d"))).alias(n), F.min(F.when(c("d") == c("conv_id"), c("r"))).alias(own))
    return best(first, "best", "own").join(best(second, "best_after", "own_after"), "conv_id")


_FEEDBACK = f"""WITH {b.UNIT}, {b.TRAIN_LANG.replace('training AS', 'train1 AS')},
fb AS (SELECT doc_id, lang AS topic, quality AS verdict FROM labels JOIN documents USING (doc_id) WHERE lang IN ('de', 'en') AND doc_id % 10 = 0),
kept AS (SELECT * FROM train1 WHERE (topic, doc_id) NOT IN (SELECT (topic, doc_id) FROM fb WHERE verdict = 0)),
training AS (SELECT * FROM kept UNION ALL SELECT 'ROOT', topic, doc_id FROM fb WHERE verdict = 1 AND (topic, doc_id) NOT IN (SELECT (topic, doc_id) FROM kept)),
{train_sql()}, {SCORES_SQL}
SELECT doc_id, topic, round(confidence, 6) + 0 AS confidence, CASE WHEN round(f, 9) > 0 THEN 1 ELSE -1 END AS res FROM scores JOIN documents USING (doc_id) WHERE lang IN ('de', 'en')"""


@query("workload_feedback_round", _FEEDBACK)
def _(t):
    """One round of relevance feedback on the German and English hits: verdicts from the quality labels, features and hyperplanes anew,
    and the hits judged again."""
    v, trn, _ = prepared(t, training_lang(t))
    p = cut(postings(t))
    training = cut(trn.select(F.lit(0).alias("epoch"), "topic", "doc_id", F.lit("seed").alias("origin")))
    hits = t("documents").where("lang in ('de', 'en')")
    fb = t("labels").join(hits.select("doc_id", c("lang").alias("topic")), "doc_id").where("doc_id % 10 = 0").select("doc_id", "topic", c("quality").alias("verdict"))

    def retrain(new):
        labelled = cut(new.select(F.lit("ROOT").alias("parent"), "topic", "doc_id"))
        return svm.train_subgradient(svm.examples(v, labelled, features.select_features(features.mutual_information(p, labelled))), 0.05, 5)

    def judge(model, docs):
        return svm.decide(v.join(docs, "doc_id", "left_semi"), model, docs)

    return rounded(search.refine(hits, training, fb, retrain, judge).select("doc_id", "topic", "confidence", "res"), "confidence")
