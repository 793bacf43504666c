"""The methods against worked examples, plain versions and identities."""

import math
import random

import numpy as np
import pytest

from topicharvest.functions import text, urls
from topicharvest.functions.htmlparse import extract_links, html_text
from topicharvest.operators import archetypes, baselines, cluster, crawl, dedup, estimate, features, focus, frontier, hosts, links, meta, search, svm, tree, weights
from topicharvest.sources import formats, graphs
from topicharvest.sources.store import bucketed, compact, files_written

# Published pairs of the stemmer's vocabulary.
PAIRS = {
    "caresses": "caress", "ponies": "poni", "ties": "ti", "cats": "cat", "feed": "feed", "agreed": "agre", "plastered": "plaster", "bled": "bled", "motoring": "motor", "sing": "sing",
    "conflated": "conflat", "troubled": "troubl", "sized": "size", "hopping": "hop", "tanned": "tan", "falling": "fall", "hissing": "hiss", "fizzed": "fizz", "failing": "fail", "filing": "file",
    "happy": "happi", "sky": "sky", "relational": "relat", "conditional": "condit", "rational": "ration", "valenci": "valenc", "digitizer": "digit", "conformabli": "conform", "radicalli": "radic",
    "differentli": "differ", "vileli": "vile", "analogousli": "analog", "vietnamization": "vietnam", "predication": "predic", "operator": "oper", "feudalism": "feudal", "decisiveness": "decis",
    "hopefulness": "hope", "callousness": "callous", "formaliti": "formal", "sensitiviti": "sensit", "sensibiliti": "sensibl", "triplicate": "triplic", "formative": "form", "formalize": "formal",
    "electriciti": "electr", "electrical": "electr", "hopeful": "hope", "goodness": "good", "revival": "reviv", "allowance": "allow", "inference": "infer", "airliner": "airlin", "gyroscopic": "gyroscop",
    "adjustable": "adjust", "defensible": "defens", "irritant": "irrit", "replacement": "replac", "adjustment": "adjust", "dependent": "depend", "adoption": "adopt", "communism": "commun",
    "activate": "activ", "angulariti": "angular", "homologous": "homolog", "effective": "effect", "bowdlerize": "bowdler", "probate": "probat", "rate": "rate", "cease": "ceas", "controll": "control", "roll": "roll",
}


def test_stems(spark):
    got = {r.term: r.stem for r in text.stems(spark.createDataFrame([(w,) for w in PAIRS], "term string")).collect()}
    assert got == PAIRS


def test_html_and_frames(spark):
    page = '<html><script>var a="<b>";</script><!-- <p>no</p> --><h1>T &amp; U</h1><a href="/x">more</a><frame src="/left"><iframe src="/in"></iframe></html>'
    df = spark.createDataFrame([(1, page), (2, None), (3, "")], "page_id long, html string")
    assert [r.text for r in html_text(df).orderBy("page_id").collect()] == ["T & U more", "", ""]
    assert sorted((r.href, r.kind) for r in extract_links(df, frames=True).collect()) == [("/in", "frame"), ("/left", "frame"), ("/x", "a")]


def test_mi_depends_on_the_level(spark):
    docs = {1: "theorem field proof", 2: "theorem group field", 3: "theorem chance", 4: "theorem random", 5: "wheat field", 6: "corn field"}
    df = spark.createDataFrame(list(docs.items()), "doc_id long, text string")
    tree_ = [("ROOT", "math", d) for d in (1, 2, 3, 4)] + [("ROOT", "farm", d) for d in (5, 6)] + [("math", "algebra", 1), ("math", "algebra", 2), ("math", "chance", 3), ("math", "chance", 4)]
    mi = features.mutual_information(weights.term_freq(df), spark.createDataFrame(tree_, "parent string, topic string, doc_id long"))
    got = {(r.topic, r.term): r.mi for r in mi.collect()}
    assert got["math", "theorem"] == pytest.approx(4 / 6 * math.log(6 / 4))
    assert got["algebra", "theorem"] == pytest.approx(0)  # every sibling has it
    assert got["algebra", "field"] > 0 > got["math", "field"]


def test_feature_limits_and_pairs(spark):
    df = spark.createDataFrame([(1, "a b c a"), (2, None), (3, "")], "doc_id long, text string")
    pairs = {r.feature: r.w for r in features.space_pairs(df, 3).collect()}
    assert pairs == {"p:a_b": 2.0, "p:a_c": 2.0, "p:b_c": 1.0}
    with pytest.raises(ValueError):
        features.space_pairs(df, None)


def points(n=40, seed=0, gap=1.0):
    rng = np.random.default_rng(seed)
    y = np.where(np.arange(n) % 2 == 0, 1, -1)
    return rng.normal(size=(n, 2)) + gap * y[:, None], y


def example_rows(spark, x, y):
    rows = [("T", "t", i, int(y[i]), f, float(v)) for i in range(len(y)) for f, v in (("t:a", x[i, 0]), ("t:b", x[i, 1]), (svm.BIAS, 1.0))]
    return spark.createDataFrame(rows, "topic string, space string, doc_id long, y int, feature string, w double")


def objective(w, x, y, cost=1.0):
    return 0.5 * w @ w + cost * np.maximum(0, 1 - y * (x @ w)).sum()


def test_dual_solver_reaches_the_optimum():
    x, y = points()
    z = np.hstack([x, np.ones((len(x), 1))])
    w, alpha, _ = svm.solve_dual([(np.arange(3), r) for r in z], y, 3, tol=1e-8, max_epochs=5000)
    best = objective(w, z, y)
    rng = np.random.default_rng(1)
    assert all(objective(w + rng.normal(size=3) * s, z, y) >= best - 1e-6 for s in (1e-3, 1e-2, 0.1, 1) for _ in range(50))
    # the gap between both forms closes
    assert best - (alpha.sum() - 0.5 * w @ w) < 1e-3
    assert np.allclose(w, (alpha * y) @ z)


def test_solvers_and_scorers_agree(spark):
    x, y = points(gap=1.5)
    ex = example_rows(spark, x, y)
    dual, primal = svm.train_dual(ex), svm.train_primal(ex)
    v = ex.where(ex.feature != svm.BIAS).select("doc_id", "feature", "w")
    docs = spark.createDataFrame([(i,) for i in range(len(y))] + [(99,)], "doc_id long")
    rows = [sorted((r.doc_id, round(r.f, 6), r.res) for r in svm.decide(v, dual, docs, s).collect()) for s in ("join", "packed", "arrow")]
    assert rows[0] == rows[1] == rows[2]
    same = [r.res for r in svm.decide(v, primal, docs).orderBy("doc_id").collect()][:-1]
    assert np.mean([a == b[2] for a, b in zip(same, rows[0], strict=False)]) > 0.95
    conf = {r.doc_id: r.confidence for r in svm.score_training(ex, dual).collect()}
    said = {r.doc_id: r.confidence for r in svm.decide(v, dual, docs).collect()}
    assert all(abs(conf[i] - said[i]) < 1e-9 for i in conf)


def test_estimates_are_careful(spark):
    for seed in range(3):
        x, y = points(24, seed, 0.8)
        ex = example_rows(spark, x, y)
        t = svm.train_dual(ex, max_epochs=2000)
        est, exact = estimate.xi_alpha(t.duals, t.meta).first(), estimate.leave_one_out(ex, max_epochs=500).first()
        assert est.err >= exact.err - 1e-9 and 0 <= est.prec <= 1


def test_tree_descent_and_catch_all(spark):
    model = spark.createDataFrame([("a", "t", "x", 1.0), ("b", "t", "y", 1.0), ("a/1", "t", "z", 1.0), ("a/2", "t", "u", 1.0)], "topic string, space string, feature string, w double")
    m = spark.createDataFrame([(t, "t", -0.5, 1.0) for t in ("a", "b", "a/1", "a/2")], "topic string, space string, b double, norm_w double")
    topics = spark.createDataFrame([("a", "ROOT"), ("b", "ROOT"), ("a/1", "a"), ("a/2", "a")], "topic string, parent string")
    v = spark.createDataFrame([(1, "x", 2.0), (1, "z", 1.0), (2, "x", 1.0), (3, "y", 1.0), (3, "x", 1.0), (5, "q", 9.0)], "doc_id long, feature string, w double")
    docs = spark.createDataFrame([(i,) for i in (1, 2, 3, 4, 5)], "doc_id long")
    got = {r.doc_id: (r.topic, round(r.confidence, 6), r.level) for r in tree.classify_tree(v, svm.Trained(model, m), topics, docs).collect()}
    assert got == {1: ("a/1", 0.5, 2), 2: ("a/OTHERS", -0.5, 2), 3: ("a/OTHERS", -0.5, 2), 4: ("ROOT/OTHERS", -0.5, 1), 5: ("ROOT/OTHERS", -0.5, 1)}


def test_combined_decisions(spark):
    for h in (1, 2, 3, 4):
        rows = [(d, "T", str(s), 1 if d >> s & 1 else -1, 0.0) for d in range(2**h) for s in range(h)]
        votes = spark.createDataFrame(rows, "doc_id long, topic string, space string, res int, confidence double")
        u = {r.doc_id: r.res for r in meta.meta_unanimous(votes, h).collect()}
        m = {r.doc_id: r.res for r in meta.meta_majority(votes).collect()}
        for d in range(2**h):
            yes = bin(d).count("1")
            assert u[d] == (1 if yes == h else -1 if yes == 0 else 0)
            assert m[d] == (yes * 2 > h) - (yes * 2 < h)
            assert u[d] == 0 or u[d] == m[d]


def test_hub_scores_are_eigenvectors(spark):
    rng = np.random.default_rng(2)
    a = (rng.random((8, 8)) < 0.4).astype(float)
    np.fill_diagonal(a, 0)
    edges = spark.createDataFrame([("T", int(i), int(j)) for i, j in zip(*np.nonzero(a), strict=True)], "topic string, src long, dst long")
    got = {r.node: (r.authority, r.hub) for r in links.hubs_authorities(links.weighted(edges), 40).collect()}
    for col, matrix in ((0, a.T @ a), (1, a @ a.T)):
        main = np.abs(np.linalg.eigh(matrix)[1][:, -1])
        mine = np.array([got.get(i, (0, 0))[col] for i in range(8)])
        assert main @ mine / np.linalg.norm(mine) > 0.999


def test_host_damping(spark):
    edges = spark.createDataFrame([("T", 1, 9), ("T", 2, 9), ("T", 3, 9)], "topic string, src long, dst long")
    names = spark.createDataFrame([(1, "h"), (2, "h"), (3, "k"), (9, "z")], "node long, host string")
    assert sorted(r.wa for r in links.weighted(edges, "host_damped", names).collect()) == [0.5, 0.5, 1.0]


def test_redirect_chains(spark):
    hops = [(f"u{i}", f"u{i + 1}") for i in range(60)] + [("l1", "l2"), ("l2", "l1")]
    red = spark.createDataFrame(hops, "from_url string, to_url string")
    df = spark.createDataFrame([("a", "u35"), ("b", "u34"), ("c", "l1"), ("d", "z")], "src string, dst string")
    got = {r.src: r.dst for r in links.resolve_redirects(df, red).collect()}
    assert got == {"a": "u60", "d": "z"}  # 25 hops, none; 26 hops and loops are dropped


def test_promotion_bounds(spark):
    training = spark.createDataFrame([(0, "T", 1, "seed"), (0, "T", 2, "seed"), (0, "T", 3, "conf")], "epoch int, topic string, doc_id long, origin string")
    conf = spark.createDataFrame([("T", i, c) for i, c in ((1, 0.9), (2, 0.3), (3, 0.1), (4, 0.95), (5, 0.6), (6, 0.5), (7, 0.2))], "topic string, doc_id long, confidence double")
    auth = spark.createDataFrame([("T", 5, 1), ("T", 7, 2)], "topic string, node long, rank long")
    got = {(r.doc_id, r.origin) for r in archetypes.promote(training, conf, auth, 2, 3).collect()}
    # mean 0.4333: 4 and 5 come in (at most two), 7 is too low, 3 is no seed and goes, the seed 2 stays
    assert got == {(1, "seed"), (2, "seed"), (4, "conf"), (5, "auth")}
    dropped = {r.doc_id for r in archetypes.promote(training, conf, auth, 2, 3, drop_seeds=True).collect()}
    assert dropped == {1, 4, 5}
    everything = {r.doc_id for r in archetypes.promote(training, conf, auth, gate=False).collect()}
    assert everything == set(range(1, 8))


def bridge(spark):
    """On topic: 1, 2, 5, 8. 3 and 4 are an off-topic bridge of two to 5; 8 lies behind 7, which is near over 6 and nearer over 2."""
    e = [(1, 2), (2, 3), (3, 4), (4, 5), (1, 6), (6, 7), (2, 7), (7, 8)]
    kinds = spark.createDataFrame([(i, "T" if i in (1, 2, 5, 8) else "ROOT/OTHERS", 1.0 if i in (1, 2, 5, 8) else -1.0) for i in range(1, 9)], "node long, topic string, confidence double")
    return spark.createDataFrame(e, "src long, dst long"), kinds


@pytest.mark.parametrize(("tunnel", "want"), [(0, {1, 2, 3, 6, 7}), (1, {1, 2, 3, 4, 6, 7, 8}), (2, {1, 2, 3, 4, 5, 6, 7, 8})])
def test_tunnels(spark, tunnel, want):
    e, kinds = bridge(spark)
    seeds = spark.createDataFrame([(1,)], "node long")
    assert {r.node for r in focus.reach(e, kinds, seeds, "soft", tunnel).collect()} == want
    assert {r.node for r in focus.reach(e, kinds, seeds, "sharp", tunnel).collect()} == want  # one topic


def test_crawl_equals_fixpoint_and_keeps_its_bounds(spark):
    e, kinds = bridge(spark)
    pages = spark.createDataFrame([(i, f"h{i % 2}.example.org") for i in range(1, 9)], "node long, host string")
    start = lambda: crawl.seed_state(spark.createDataFrame([(1, "T")], "node long, topic string"), pages)
    state = crawl.crawl(start(), pages, e, crawl.by_table(kinds), crawl.CrawlConfig(batch=2, tunnel_max=2))
    assert {r.node: r.state for r in state.visited.collect()} == {1: 0, 2: 0, 3: 1, 4: 2, 5: 0, 6: 1, 7: 1, 8: 0}
    some = crawl.crawl(start(), pages, e, crawl.by_table(kinds), crawl.CrawlConfig(batch=2, max_pages=3))
    assert some.visited.count() == 3
    assert crawl.crawl(some, pages, e, crawl.by_table(kinds), crawl.CrawlConfig(batch=5)).visited.count() == 8
    locked = crawl.crawl(start(), pages, e, crawl.by_table(kinds), crawl.CrawlConfig(batch=5, locked=("h0.example.org",)))
    assert all(r.node % 2 for r in locked.visited.collect())
    called = []
    crawl.crawl(start(), pages, e, crawl.by_table(kinds), crawl.CrawlConfig(batch=5, feedback_after=2, feedback=lambda s: called.append(s.round) or s))
    assert called == [2]


def test_crawl_to_exhaustion_drops_no_link_and_goes_level_by_level(spark):
    """More links than a queue of the frontier holds are all visited, in as many rounds as the graph is deep; broadcasts have a bound."""
    from pyspark.sql import functions as F

    from topicharvest.plans.crawling import WHOLE

    n = 25_500
    pages = spark.range(n).select(F.col("id").alias("node"), F.lit("a.example.org").alias("host"))
    links = spark.range(1, n).select(F.lit(0).cast("long").alias("src"), F.col("id").alias("dst")).unionByName(spark.createDataFrame([(n - 1, 1)], "src long, dst long"))
    kinds = pages.select("node", F.lit("T").alias("topic"), F.lit(1.0).alias("confidence"))
    start = crawl.seed_state(spark.createDataFrame([(0, "T")], "node long, topic string"), pages)
    kept = crawl.BROADCAST_ROWS
    crawl.BROADCAST_ROWS = 1_000
    try:
        state = crawl.crawl(start, pages, links, crawl.by_table(kinds), crawl.CrawlConfig(batch=10, **WHOLE))
        assert state.visited.count() == n and state.round <= 3
    finally:
        crawl.BROADCAST_ROWS = kept


def test_dual_in_blocks_finds_the_optimum_of_one_task(spark, monkeypatch):
    """Beyond the bound of one task the dual problem is solved in blocks, with the same objective."""
    rng, rows = random.Random(4), []
    for d in range(120):
        y = 1 if d % 3 else -1
        rows += [("T", d, y, f"f{j}", rng.gauss(0.6 * y if j < 2 else 0.0, 1.0), "t") for j in range(5)] + [("T", d, y, svm.BIAS, 1.0, "t")]
    x = spark.createDataFrame(rows, "topic string, doc_id long, y int, feature string, w double, space string")
    one = svm.train_dual(x)
    monkeypatch.setattr(svm, "DUAL_EXAMPLES", 50)
    monkeypatch.setattr(svm, "BLOCK", 40)
    many = svm.train_dual(x)
    a, b = one.meta.first(), many.meta.first()
    assert (a.n, round(a.r2, 9)) == (b.n, round(b.r2, 9)) and many.duals.count() == 120

    def objective(t):
        m = t.meta.first()
        return 0.5 * (m.norm_w**2 + m.b**2) + sum(r.xi for r in t.duals.collect())

    assert abs(objective(one) - objective(many)) <= 1e-3 * objective(one)
    assert all(0 <= r.alpha <= 1 for r in many.duals.collect())


def test_documents_of_a_common_line_are_one_class(spark):
    rows = [(i, "a line that very many share") for i in range(60)] + [(60, "a line that very many share\nand one of its own pair only"), (61, "and one of its own pair only"), (62, None), (63, "short")]
    got = {r.doc_id: (r.class_id, r.n_links) for r in graphs.line_components(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == {**{i: (0, 60) for i in range(60)}, 60: (0, 61), 61: (0, 1), 62: (62, 0), 63: (63, 0)}


def test_crawl_has_no_silent_round_limit(spark):
    e, kinds = bridge(spark)
    pages = spark.createDataFrame([(i, "h.example.org") for i in range(1, 9)], "node long, host string")
    start = crawl.seed_state(spark.createDataFrame([(1, "T")], "node long, topic string"), pages)
    start.round = 200  # as after a long first crawl
    assert crawl.crawl(start, pages, e, crawl.by_table(kinds), crawl.CrawlConfig(batch=2)).visited.count() == 8
    assert crawl.crawl(start, pages, e, crawl.by_table(kinds), crawl.CrawlConfig(batch=2, max_rounds=20)).visited.count() == 8
    with pytest.raises(RuntimeError):
        crawl.crawl(start, pages, e, crawl.by_table(kinds), crawl.CrawlConfig(batch=2, max_rounds=2))


def test_a_line_of_many_documents_is_kept(spark):
    from topicharvest.sources import graphs

    docs = spark.createDataFrame([(i, f"a licence line that everybody has\nown text of the document {i}") for i in range(1, 71)], "doc_id long, text string")
    rows = graphs.line_classes(docs).collect()
    assert sorted(r.doc_id for r in rows) == list(range(1, 71)) and {(r.least_doc, r.n_docs) for r in rows} == {(1, 70)}


def test_near_copies_are_exact_and_copies_are_kept(spark):
    rng = np.random.default_rng(11)
    texts = []
    for _ in range(40):
        ws = [f"{'abcdefghij'[int(x) % 10]}{'klmnopqrst'[int(x) // 10 % 10]}{'uvwxyzabcd'[int(x) // 100]}" for x in rng.integers(0, 1000, 40)]
        texts.append(ws)
        for _ in range(4):
            other = list(ws)
            other[int(rng.choice([0, 1, 2, 3, 39, 38]))] = "changed"
            texts.append(other)
    docs = spark.createDataFrame([(i, " ".join(x)) for i, x in enumerate(texts)] + [(900 + i, " ".join(texts[0])) for i in range(30)], "doc_id long, text string")
    sets = {i: {tuple(x[j : j + 5]) for j in range(len(x) - 4)} for i, x in enumerate(texts)}
    least = {}
    for i in sets:
        least.setdefault(frozenset(sets[i]), i)
    firsts = sorted(least.values())
    want = {(a, b) for a in firsts for b in firsts if a < b and len(sets[a] & sets[b]) >= 0.8 * len(sets[a] | sets[b])}
    assert want and {(r.a, r.b) for r in dedup.minhash_copies(docs).collect()} == want
    # one band of 40 rows finds almost nothing by itself
    assert {(r.a, r.b) for r in dedup.minhash_copies(docs, bands=1, rows=40).collect()} == want
    members = {r.doc_id: r.class_id for r in dedup.copy_classes(docs).collect()}
    assert len(members) == docs.count() and all(members[900 + i] == 0 for i in range(30))


def test_frontier_invariants(spark):
    rng = random.Random(5)
    rows = [("T" if rng.random() < 0.7 else "U", rng.randrange(60), f"h{rng.randrange(4)}.d{rng.randrange(2)}.example.org", rng.random(), rng.randrange(5), 0, 1) for _ in range(300)]
    df = spark.createDataFrame(rows, "topic string, node long, host string, priority double, depth int, tunnel int, src long")
    q = frontier.enqueue(None, df)
    assert q.count() == len({(r[0], r[1]) for r in rows})
    capped = frontier.cap_queues(q, 10, salts=3).collect()
    for topic in "TU":
        mine = sorted((r.priority for r in capped if r.topic == topic), reverse=True)
        assert mine == sorted((r.priority for r in q.collect() if r.topic == topic), reverse=True)[:10]
    batch = frontier.next_batch(q, "prioritised_breadth", 50, per_host=2, per_domain=3).collect()
    for topic in "TU":
        names = [r.host for r in batch if r.topic == topic]
        assert all(names.count(h) <= 2 for h in names)


def test_url_guards(spark):
    host = lambda n: "http://" + "a" * (n - 4) + ".org/x"
    long = lambda n: "http://a.org/" + "p" * (n - 13)
    cases = {host(255): True, host(256): False, long(1000): True, long(1001): False, long(1000) + "?q=" + "z" * 99: True, "": False, "nothing": False}
    df = spark.createDataFrame([(u,) for u in cases] + [(None,)], "url string")
    got = {r.url: r.ok for r in df.select("url", urls.url_ok(df.url).alias("ok")).collect()}
    assert got == cases | {None: False}


def test_host_states(spark):
    log = []
    for host, pattern in ((1, "ok"), (2, "xx"), (3, "xxx"), (4, "xxxx"), (5, "xxoxx"), (6, "xxxo")):
        log += [(host * 10 + i, i, host, ch == "o" or ch == "k") for i, ch in enumerate(pattern)]
    got = {r.host: r.state for r in hosts.host_states(spark.createDataFrame(log, "event_id long, us long, host long, ok boolean")).collect()}
    assert got == {1: "ok", 2: "slow", 3: "bad", 4: "bad", 5: "slow", 6: "bad"}


def test_name_cache(spark):
    log = spark.createDataFrame([(i, us, h) for i, (us, h) in enumerate([(0, 1), (10, 1), (21, 1), (22, 2), (23, 3), (24, 1), (25, 2)])], "event_id long, us long, host long")
    out = lambda **k: [r.outcome for r in hosts.dns_cache(log, 10, **k).orderBy("event_id").collect()]
    assert out() == ["miss", "hit", "expired", "miss", "miss", "hit", "hit"]
    assert out(capacity=2) == ["miss", "hit", "expired", "miss", "miss", "miss", "miss"]
    assert out(capacity=0) == ["miss"] * 7


def test_duplicates_and_copies(spark):
    pages = spark.createDataFrame([(1, "http://www.a.org/x.html", "aaa"), (2, "http://a.org/x", "bbbb"), (3, "http://a.org/y", "cc"), (4, "http://a.org/z", "dd"), (5, "http://a.org/z", "d")], "page_id long, url string, html string")
    f = dedup.fingerprinted(pages)
    assert [{r.page_id for r in dedup.deduplicate(f, None, n).collect()} for n in (1, 2, 3)] == [{1, 2, 3, 4}, {1, 3, 4}, {1, 3}]
    base = " ".join(f"w{chr(97 + i % 26)}{chr(97 + i // 26)}" for i in range(120))
    docs = spark.createDataFrame([(1, base), (2, base), (3, base + " tail"), (4, "other words altogether here now and then"), (5, None)], "doc_id long, text string")
    assert {(r.a, r.b) for r in dedup.minhash_copies(docs).collect()} == {(1, 3)}


def test_kmeans_inertia_and_choice(spark):
    rng = np.random.default_rng(0)
    x = np.concatenate([rng.normal(m, 0.3, (20, 2)) for m in (0, 5, 10)])
    order = rng.permutation(60)
    df = spark.createDataFrame([(i, x[j].tolist()) for i, j in enumerate(order)], "id long, v array<double>")
    inertia = []
    for n in (1, 3, 6):
        at = {r.id: r.cluster for r in cluster.kmeans(df, 3, n).collect()}
        inertia.append(sum(((x[[order[i] for i in at if at[i] == k]] - x[[order[i] for i in at if at[i] == k]].mean(0)) ** 2).sum() for k in set(at.values())))
    assert inertia[0] >= inertia[1] - 1e-9 >= inertia[2] - 2e-9


def test_nearest_equals_plain(spark):
    rng = np.random.default_rng(0)
    x = rng.normal(size=(70, 6))
    df = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id long, embedding array<double>")
    got = {}
    for r in search.nearest(df, df.where("vec_id % 10 = 0"), 3, block=3).collect():
        got.setdefault(r.q, []).append((r.vec_id, r.s))
    u = x / np.linalg.norm(x, axis=1, keepdims=True)
    for q, hits in got.items():
        s = np.round(u @ u[q], 6)
        s[q] = -9
        assert [h for h, _ in sorted(hits, key=lambda h: (-h[1], h[0]))] == sorted(range(70), key=lambda i: (-s[i], i))[:3]
    assert set(got) == set(range(0, 70, 10))


def test_feedback_loop_judges_only_the_hits(spark):
    training = spark.createDataFrame([(0, "T", 1, "seed"), (0, "T", 2, "seed")], "epoch int, topic string, doc_id long, origin string")
    fb = spark.createDataFrame([(2, "T", 0), (7, "T", 1)], "doc_id long, topic string, verdict int")
    seen = {}

    def retrain(new):
        seen["training"] = {(r.doc_id, r.origin) for r in new.collect()}
        return "model"

    hits = spark.createDataFrame([(4,), (5,)], "doc_id long")
    out = search.refine(hits, training, fb, retrain, lambda model, docs: docs)
    assert seen["training"] == {(1, "seed"), (7, "feedback")} and out.count() == 2
    cutdown = archetypes.trimmed(spark.createDataFrame([(1, "long text"), (2, "b")], "doc_id long, text string"), spark.createDataFrame([(1, "text"), (2, None)], "doc_id long, trimmed_text string"))
    assert [r.text for r in cutdown.orderBy("doc_id").collect()] == ["text", "b"]


def test_archives_and_broken_bodies():
    import gzip
    import io
    import zipfile

    z = io.BytesIO()
    with zipfile.ZipFile(z, "w") as f:
        f.writestr("in.txt.gz", gzip.compress(b"<x>"))
    out = list(formats.unpacked("a.zip", z.getvalue()))
    assert out == [("a.zip!in.txt", "<html><body><pre>&lt;x&gt;</pre></body></html>", "")]
    assert list(formats.unpacked("b.zip", b"junk"))[0][2].startswith("unreadable")
    assert list(formats.unpacked("b.gz", b"junk"))[0][2].startswith("unreadable")


def test_store(spark, tmp_path):
    df = spark.range(1000).withColumnRenamed("id", "doc_id")
    rows = {r.kind: r.files for r in files_written(df, str(tmp_path / "w"), 20).collect()}
    assert rows["small"] > rows["bulk"] == 1
    compact(spark, str(tmp_path / "w" / "small"), str(tmp_path / "c"), 10_000)
    assert spark.read.parquet(str(tmp_path / "c")).count() == 1000
    bucketed(df, "by_doc", "doc_id", 4)
    assert spark.table("by_doc").count() == 1000
    spark.sql("DROP TABLE by_doc")


def test_random_walk_sums_to_one(spark):
    e = spark.createDataFrame([(1, 2), (2, 3), (3, 1), (3, 4)], "src long, dst long")
    assert baselines.global_authority(e, "walk", 8).groupBy().sum("score").first()[0] == pytest.approx(1.0)


def test_null_pages_have_no_keys_or_links(spark):
    pages = spark.createDataFrame([(1, None, None), (2, "", ""), (3, "http://a.org/de/5", "<h1>x</h1>")], "page_id long, url string, html string")
    keys = {r.page_id: (r.host, r.doc_id) for r in graphs.page_keys(pages).collect()}
    assert keys == {1: ("", None), 2: ("", None), 3: ("a.org", 5)}
    assert graphs.raw_links(pages).count() == 0


def test_common_lines_link_through_their_least_document(spark):
    """A line that more documents share than `most` makes star links, which connect what its pairs would; rarer ones make pairs."""
    from topicharvest.sources import graphs

    common, rare = "a line that many documents share", "a line that two documents share"
    texts = [(i, common) for i in range(9)] + [(9, rare), (10, f"{rare}\n{common}"), (3, common), (11, None), (12, ""), (13, "short"), (14, "a line that nobody else has")]
    docs = spark.createDataFrame([(i, t, "x") for i, t in texts], "doc_id long, text string, line string").drop("line")
    got = {(r.src, r.dst) for r in graphs.copy_links(docs, most=3).collect()}
    star = {(0, i) for i in (*range(1, 9), 10)}
    assert got == star | {(b, a) for a, b in star} | {(9, 10), (10, 9)}
    whole = {(r.src, r.dst) for r in graphs.copy_links(docs, most=50).collect()}
    assert got < whole and len(whole) == 10 * 9 + 2
    assert graphs.copy_links(docs.where("false")).count() == 0


def test_descent_over_known_scores(spark):
    """Two levels from known scores: a yes goes down, a document without any stays at its node's catch-all class."""
    from topicharvest.operators import svm, tree

    topics = spark.createDataFrame([("a", "ROOT"), ("b", "ROOT"), ("a/x", "a"), ("a/y", "a")], "topic string, parent string")
    words = [(1, "u", 3.0), (1, "v", 4.0), (2, "u", 1.0), (3, "v", 2.0), (4, "z", 1.0)]
    raw = spark.createDataFrame(words, "doc_id long, feature string, w double")
    model = spark.createDataFrame([("a", "t", "u", 1.0), ("b", "t", "v", 1.0), ("a/x", "t", "v", 1.0), ("a/y", "t", "v", -1.0)], "topic string, space string, feature string, w double")
    meta = spark.createDataFrame([(x, "t", -0.1, 1.0) for x in ("a", "b", "a/x", "a/y")], "topic string, space string, b double, norm_w double")
    docs, trained = spark.createDataFrame([(i,) for i in range(1, 6)], "doc_id long"), svm.Trained(model, meta)
    got = tree.descend(svm.score_all(raw, trained, docs), topics)
    want = tree.classify_tree(weights.unit(raw), trained, topics, docs)
    rows = lambda df: {(r.doc_id, r.topic, round(r.confidence, 9), r.level) for r in df.collect()}
    assert rows(got) == rows(want) and {r[1] for r in rows(got)} == {"a/OTHERS", "b", "ROOT/OTHERS"}
