"""The registered portal against a plain crawler, and what its parts decide on hand-made pages."""

import pytest

from tests.plain_crawl import plain_portal
from topicharvest.plans import workloads
from topicharvest.plans.registry import Tables


@pytest.fixture(scope="module", params=["sf0.001"])
def both(spark, request):
    t = Tables(spark, f"/root/testdata/{request.param}")
    p = workloads.portal(t)
    seeds = sorted(r.doc_id for r in p.start.where("origin = 'seed'").collect())
    store, w = workloads.portal_store(t, spark.createDataFrame([(s,) for s in seeds], "node long"))
    pages = {r.node: r.asDict() for r in store.pages.collect()}
    postings = {}
    for r in store.all_postings.collect():
        postings.setdefault(r.doc_id, {})[r.term] = r.tf
    training = [(r.topic, r.doc_id) for r in p.start.collect()]
    plain = plain_portal(pages, [tuple(r) for r in w.collect()], postings, training, seeds, "de", tenth=max(1, len(pages) // 10))
    return t, p, plain


def test_authorities_found(both):
    """The cut table from plain results: a directory counts from the first result beneath it."""
    _, p, _ = both
    from topicharvest.operators import baselines

    yardstick = {r.prefix: r["rank"] for r in baselines.authority_list(p.keys).collect()}
    place = {r.page_id: r.host + r.path for r in p.keys.collect()}
    got = {(r.budget, r.cut): (r.found_top, r.found_all) for r in workloads.authorities_found(p).collect()}
    for name, state in (("tenth", p.paused), ("exhausted", p.state)):
        best = sorted(((-round(r.confidence, 9), r.node) for r in state.visited.where("accepted").collect()))
        for cut, n in enumerate((10, 50, 10**9)):
            met = {x for x in yardstick if any(place[d].startswith(x) for _, d in best[:n])}
            assert got.get((name, cut), (0, 0)) == (sum(yardstick[x] <= 20 for x in met), len(met))


def counters(log):
    return (len({x[2] for x in log}), sum(x[3] == "stored" for x in log), sum(x[7] for x in log), len({x[2] for x in log if x[4]}), max(x[5] for x in log if x[3] != "again"))


def test_portal_equals_a_plain_crawler(both):
    _, p, (plain, training, pause) = both
    log = sorted((r["round"], r.phase, r.node, r.outcome, r.accepted, r.depth, r.tunnel, r.n_links) for r in p.state.log.collect())
    assert log == sorted(plain.log)
    visited = {r.node: (r.state, r.topic, r.accepted, r.outcome, round(r.confidence, 6) + 0) for r in p.state.visited.collect()}
    assert visited == {n: (x[0], x[1], x[3], x[4], round(x[2], 6) + 0) for n, x in plain.visited.items()}
    assert sorted((r.topic, r.doc_id) for r in p.learned.history.where("epoch = 1").collect()) == sorted(training)
    assert {r.host: (r.failures, r.bad) for r in p.state.hosts.collect()} == plain.hosts


def test_portal_counters_at_both_pauses(both):
    t, p, (plain, _, pause) = both
    n = sum(x[1] == "learning" for x in plain.log)
    from topicharvest.operators import evaluate

    for state, upto in ((p.paused, pause), (p.state, len(plain.log))):
        r = evaluate.crawl_summary(workloads.harvested(state)).first()
        log = plain.log[n:upto]
        assert (r.visited, r.stored, r.links, r.positive, r.max_depth) == counters(log)
        assert r.hosts == len({r2.host for r2 in workloads.harvested(state).select("host").collect()})
    assert p.paused.visited.count() == max(1, t("pages").count() // 10)


def test_limits_hold_in_every_slot(both):
    """At most 2 pages of a host and 5 of a domain at a time."""
    _, p, _ = both
    from pyspark.sql import functions as F

    from topicharvest.functions import urls

    log = p.state.log
    assert log.groupBy("round", "slot", "host").count().agg(F.max("count")).first()[0] <= 2
    assert log.groupBy("round", "slot", urls.domain(F.col("host")).alias("d")).count().agg(F.max("count")).first()[0] <= 5
    assert {r.outcome for r in p.state.visited.select("outcome").distinct().collect()} <= {"stored", "duplicate", "failed", "type"}


def test_pages_are_judged_in_one_pass_for_a_model(both, monkeypatch):
    """The crawl's classes are those of the model by the tree's descent, and no round reads the postings again."""
    from topicharvest.operators import tree

    _, p, _ = both
    model, docs = p.learned.model, p.state.visited.where("outcome = 'stored'").select("node")
    ids = docs.withColumnRenamed("node", "doc_id")
    want = {r.doc_id: (r.topic, round(r.confidence, 9)) for r in tree.classify_tree(model.vectors(ids), model.trained, model.topics, ids).collect()}
    monkeypatch.setattr(model, "postings", None)
    assert {r.node: (r.topic, round(r.confidence, 9)) for r in model.classify(docs).collect()} == want
