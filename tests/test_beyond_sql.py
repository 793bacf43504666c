"""Registered queries that SQL can't express, each against a plain version or an exact property."""

import os
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from tests.plain_crawl import PlainCrawl, domain
from topicharvest.operators import estimate, svm
from topicharvest.plans import classification, crawling, linkage, registry
from topicharvest.plans.registry import Tables
from topicharvest.sources import graphs

FOLDER = "/root/testdata/sf0.01"


def run(spark, name, folder=FOLDER):
    return registry.queries()[name](spark, folder)


@pytest.fixture(scope="module")
def web(spark):
    """(hosts, languages, links, seeds) of the middle table in plain Python."""
    t = Tables(spark, FOLDER)
    keys = graphs.page_keys(t("pages")).collect()
    w = linkage.web(t)
    seeds = [r.node for r in linkage.seed_pages(t, w).collect()]
    return {r.page_id: r.host for r in keys}, {r.page_id: r.lang for r in keys}, [tuple(r) for r in w.collect()], seeds


def plain(web, **options):
    hosts, langs, links, seeds = web
    pages = {n: {"host": h, "site": n, "url_key": n, "resource": n, "n_bytes": n, "url_ok": True, "fetched": True, "typed": True} for n, h in hosts.items()}
    crawl = PlainCrawl(pages, links)
    crawl.reset({("de", s): (1.0, 0, 0, hosts[s], -1) for s in seeds})
    crawl.run(lambda n: ("de", 1.0) if langs[n] == "de" else ("ROOT/OTHERS", 0.0), **{"focus": "soft", "order": "prioritised_breadth", "batch": 300, "phase": "harvesting", **options})
    return crawl


def test_crawl_first_visit(spark, web):
    want = plain(web, reopen=False)
    assert {r.node: (r.state, r.accepted) for r in run(spark, "crawl_first_visit").collect()} == {n: (x[0], x[3]) for n, x in want.visited.items()}


def test_crawl_learning(spark, web):
    hosts, _, _, seeds = web
    want = plain(web, focus="sharp", order="depth_first", batch=50, phase="learning", max_depth=4, domains={domain(hosts[s]) for s in seeds})
    got = sorted((r["round"], r.node, r.depth, r.tunnel, r.accepted) for r in run(spark, "crawl_learning").collect())
    assert got == sorted((x[0], x[2], x[5], x[6], x[4]) for x in want.log) and got


def test_measure_harvest_ratio(spark, web):
    want, visited, positive = plain(web, batch=60), 0, 0
    rows = {r["round"]: r for r in run(spark, "measure_harvest_ratio").collect()}
    for n in sorted({x[0] for x in want.log}):
        mine = [x for x in want.log if x[0] == n]
        visited, positive = visited + len(mine), positive + sum(x[4] for x in mine)
        assert (rows[n].visited, rows[n].positive) == (len(mine), sum(x[4] for x in mine)) and rows[n].ratio == pytest.approx(positive / visited, abs=1e-6)
    assert len(rows) == n + 1


# ---- solvers and estimates


@pytest.fixture(scope="module")
def toxic(spark, small):
    x = classification.toxic_examples(Tables(spark, small))[3]
    trained = svm.train_dual(x, max_epochs=2000)
    return x.toPandas(), trained


def test_svm_dual(spark, small, toxic):
    """Primal and dual objectives meet, which only the optimum does."""
    x, trained = toxic
    duals, w = trained.duals.toPandas(), {(r.topic, r.feature): r.w for r in trained.model.collect()}
    for r in trained.meta.collect():
        a = duals[duals.topic == r.topic]
        square = r.norm_w**2 + r.b**2
        primal, dual = square / 2 + a.xi.sum(), a.alpha.sum() - square / 2
        assert primal - dual < 1e-3 * max(1.0, primal) and a.alpha.between(0, 1 + 1e-9).all()
        own = x[(x.topic == r.topic) & (x.feature != svm.BIAS)]
        f = own.assign(s=[w.get((t, ft), 0.0) * v for t, ft, v in zip(own.topic, own.feature, own.w, strict=True)]).groupby("doc_id").s.sum()
        xi = {d: max(0.0, 1 - y * (f.get(d, 0.0) + r.b)) for d, y in zip(a.doc_id, a.y, strict=True)}
        assert all(abs(xi[d] - z) < 1e-6 for d, z in zip(a.doc_id, a.xi, strict=True))
    got = {r.topic: r for r in run(spark, "svm_dual", small).collect()}
    assert all(abs(got[r.topic].norm_w - r.norm_w) < 0.02 * max(1, r.norm_w) for r in trained.meta.collect())


def test_xi_alpha(spark, small):
    x = classification.toxic_examples(Tables(spark, small))[3]
    trained = svm.train_dual(x)
    meta, duals = {r.topic: r for r in trained.meta.collect()}, trained.duals.collect()
    for r in run(spark, "xi_alpha", small).collect():
        mine = [d for d in duals if d.topic == r.topic]
        risk = lambda y: sum(round(2 * d.alpha * meta[r.topic].r2 + d.xi, 9) >= 1 for d in mine if d.y == y)
        pos = sum(d.y == 1 for d in mine)
        assert (r.n_pos, r.n_neg, r.d_pos, r.d_neg) == (pos, len(mine) - pos, risk(1), risk(-1))
        good = pos - risk(1)
        assert r.prec == pytest.approx(good / (good + risk(-1)) if good + risk(-1) else 0.0, abs=1e-6)


def test_svm_primal(spark, small):
    """MLlib's solver comes near the dual solver's hyperplane on the same examples."""
    t = Tables(spark, small)
    v, trn, chosen = classification.prepared(t, classification.training_lang(t))
    dual = {r.topic: r for r in svm.train_dual(svm.examples(v, trn, chosen)).meta.collect()}
    for r in run(spark, "svm_primal", small).collect():
        assert abs(r.norm_w - dual[r.topic].norm_w) < 0.1 * dual[r.topic].norm_w and r.n == dual[r.topic].n


def test_leave_one_out_is_no_better_than_the_estimate_fears(spark, small):
    """The estimate counts every example that leave-one-out gets wrong."""
    t = Tables(spark, small)
    v, trn, chosen = classification.prepared(t, classification.training_lang(t, 8))
    x = svm.examples(v, trn, chosen)
    trained = svm.train_dual(x, max_epochs=1000)
    fears = {r.topic: r for r in estimate.xi_alpha(trained.duals, trained.meta).collect()}
    exact = estimate.leave_one_out(x, max_epochs=200).collect()
    assert exact and all(r.err <= fears[r.topic].err + 1e-9 and r.rec >= fears[r.topic].rec - 1e-9 for r in exact)


def test_best_space_and_tuned_count(spark, small):
    _, est = classification.voted(Tables(spark, small))
    best = {}
    for r in sorted(est.collect(), key=lambda r: (-round(r.prec, 9), r.space)):
        best.setdefault(r.topic, (r.space, round(r.prec, 9)))
    assert {r.topic: (r.space, r.prec) for r in run(spark, "best_space", small).collect()} == best
    tuned = run(spark, "tune_feature_count", small).collect()
    assert {r.topic for r in tuned} == set(best) and all(r.k in (50, 100, 200, 400) and 0 <= r.prec <= 1 for r in tuned)


def test_baseline_max_entropy(spark, small):
    truth = {r.doc_id: r.lang for r in Tables(spark, small)("documents").select("doc_id", "lang").collect()}
    said = {r.doc_id: r.topic for r in run(spark, "baseline_max_entropy", small).collect()}
    assert np.mean([truth[d] == topic for d, topic in said.items()]) > 0.8


# ---- approximate and physical operators


def test_approximate_aggregates(spark):
    t = Tables(spark, FOLDER)
    exact = {r.event_type: r.n for r in t("events").groupBy("event_type").agg(F.count_distinct("user_id").alias("n")).collect()}
    for r in run(spark, "op_distinct_approx").collect():
        assert abs(r.users - exact[r.event_type]) <= 0.06 * exact[r.event_type] and abs(r.sketched - exact[r.event_type]) <= 0.06 * exact[r.event_type]
    sizes = {}
    for r in t("documents").select("lang", "n_chars").collect():
        sizes.setdefault(r.lang, []).append(r.n_chars)
    for r in run(spark, "op_percentile_approx").collect():
        below = np.mean(np.array(sizes[r.lang]) <= r.median)
        assert abs(below - 0.5) < 0.02
    for name in ("op_topk_approx", "op_sample_stratified"):
        assert run(spark, name).count() > 0


def test_binary_scan_and_plan_checks(spark):
    r = run(spark, "op_binary_scan").first()
    assert r.length == os.path.getsize(f"{FOLDER}/nation.parquet") and r.file == "nation.parquet"
    assert all(r.holds for r in run(spark, "op_explain_checks").collect())
    cost = run(spark, "measure_plan_cost").first()
    assert cost.exchanges > 0 and cost.stages == cost.exchanges + 1 and cost.bytes_scanned > 0 and cost.rows > 0


def test_vector_lsh(spark):
    """Every query reaches a recall of 0.9 against brute force in numpy."""
    rows = Tables(spark, FOLDER)("embeddings").select("vec_id", "embedding").collect()
    got = {r.query: r for r in run(spark, "vector_lsh").collect()}
    assert got.keys() == {r.vec_id for r in rows if r.vec_id % 100 == 0}
    assert np.mean([r.recall for r in got.values()]) >= 0.9 and all(r.compared < len(rows) for r in got.values())
    from topicharvest.operators import cluster
    from topicharvest.plans.retrieval import dense

    points = dense(Tables(spark, FOLDER))
    found = {(r.query, r.id) for r in cluster.nearest_by_lsh(points, points.where("id % 100 = 0")).collect()}
    v, ids = np.array([r.embedding for r in rows], dtype=float), np.array([r.vec_id for r in rows])
    want = set()
    for q in got:
        d = ((v - v[ids == q][0]) ** 2).sum(1)
        want |= {(q, int(ids[i])) for i in np.argsort(d, kind="stable")[1:11]}
    assert len(found & want) >= 0.9 * len(want)


def test_vector_lsh_shuffles_no_pairs(spark):
    """What is shuffled is k points a query and task, whatever the number of pairs; blocks of queries and points without a vector change nothing."""
    from topicharvest.operators import cluster

    rng = np.random.default_rng(1)
    v = {i: [float(x) for x in rng.normal(size=4)] for i in range(400)}
    points = spark.createDataFrame([*v.items(), (1_000, None)], "id long, v array<double>").repartition(3)
    kept = cluster.QUERY_BLOCK
    cluster.QUERY_BLOCK = 2
    try:
        best = cluster._best_of(points.where("v is not null"), points.where("id % 100 = 0 and v is not null"), 3).collect()
        rows = cluster.lsh_recall(points, 3).collect()
    finally:
        cluster.QUERY_BLOCK = kept
    assert {r.query: r.compared for r in best} == dict.fromkeys((0, 100, 200, 300), 399)
    for r in best:
        want = sorted((float(np.sqrt(((np.array(v[r.query]) - v[i]) ** 2).sum())), i) for i in v if i != r.query)[:3]
        assert [x.id for x in r.best] == [i for _, i in want]
    assert {r.query for r in rows} == {0, 100, 200, 300} and all(0 < r.compared < 400 for r in rows)


def test_kmeans_mllib(spark):
    rows = run(spark, "kmeans_mllib").collect()
    assert sum(r.n for r in rows) == Tables(spark, FOLDER)("embeddings").count() and len(rows) == 4


def test_small_writes_and_sub_classes(spark, small):
    rows = run(spark, "baseline_small_writes", small).collect()
    assert rows
    k = run(spark, "workload_sub_classes", small).collect()
    assert [r.k for r in k if r.chosen] == [min(k, key=lambda r: (r.impurity, r.k)).k]


# ---- promotion over rounds


def test_archetype_gate_equals_plain(spark, small):
    """Rounds with and without the gate, recomputed from plain models, authorities included."""
    from tests.plain_crawl import PlainModel, plain_authorities
    from topicharvest.plans import workloads

    t = Tables(spark, small)
    postings = {}
    for r in classification.postings(t).collect():
        postings.setdefault(r.doc_id, {})[r.term] = r.tf
    links = [tuple(r) for r in graphs.copy_links(t("documents")).collect()]
    docs = [r.doc_id for r in t("documents").select("doc_id").collect()]
    start = [(r.topic, r.doc_id) for r in classification.training_lang(t, 5).collect()]
    for gate, rounds in ((True, 2), (False, 1)):
        training, seeds, want = list(start), set(start), {0: sorted(start)}
        for epoch in range(1, rounds + 1):
            model = PlainModel(postings, training, docs, steps=4)
            said = {d: model.decisions(d) for d in docs}
            yes = {(tp, d): conf[tp] for d, (f, conf) in said.items() for tp in f if round(f[tp], 9) > 0}
            own = {(tp, d): said[d][1][tp] for tp, d in training}
            new = []
            for topic in sorted({tp for tp, _ in start}):
                base = {d: x for (tp, d), x in yes.items() if tp == topic}
                mine = {d: x for (tp, d), x in {**yes, **own}.items() if tp == topic} if gate else base
                if gate:
                    mu = np.mean([x for (tp, _), x in own.items() if tp == topic])
                    best = sorted(mine, key=lambda d: (-round(mine[d], 9), d))[:20]
                    auth = [d for d in plain_authorities(base, links, 3) if d in mine]
                    cand = {d for d in {*best, *auth} if round(mine[d], 9) > round(mu, 9)}
                else:
                    cand = set(mine)
                new += [(topic, d, mine[d]) for d in cand if d not in {x for _, x in training}]
            one = {}
            for topic, d, x in sorted(new, key=lambda r: (-round(r[2], 9), r[0])):
                one.setdefault(d, (topic, x))
            added, kept = [], list(training)
            for topic in sorted({tp for tp, _ in start}):
                mine = sorted((-round(x, 9), d) for d, (tp, x) in one.items() if tp == topic)
                added += [(topic, d) for _, d in (mine[:20] if gate else mine)]
                if gate:
                    mu = np.mean([x for (tp, _), x in own.items() if tp == topic])
                    kept = [k for k in kept if k[0] != topic or k in seeds or round(own[k], 9) >= round(mu, 9)]
            before, training = sorted(training), kept + added
            want[epoch] = sorted(training)
            if sorted(training) == before:
                break
        got = {}
        for r in workloads.drift(t, gate, rounds).collect():
            got.setdefault(r.epoch, []).append((r.topic, r.doc_id))
        assert {e: sorted(x) for e, x in got.items()} == want
        assert Counter(len(x) for x in want.values())
