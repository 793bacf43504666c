"""The lean ways of the classifiers: what is written and what is not."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from topicharvest.functions.text import tokens
from topicharvest.operators import baselines, features, svm, weights
from topicharvest.plans import classification, registry, workloads
from topicharvest.plans.registry import Tables
from topicharvest.session import kept


def test_max_entropy_takes_as_many_features_as_there_are(spark):
    """Sparse training vectors: documents are never written as dense ones, however many features were chosen."""
    rows = [(d, f"w{d % 3}_{i}", 1.0) for d in range(12) for i in range(3)] + [(99, "unknown", 1.0)]
    v = spark.createDataFrame(rows, "doc_id long, feature string, w double")
    training = spark.createDataFrame([(f"t{d % 3}", d) for d in range(6)], "topic string, doc_id long")
    wide = spark.range(60_000).select(F.concat(F.lit("x"), "id").alias("term"))
    chosen = v.where("doc_id < 6").select(F.col("feature").alias("term")).distinct().unionByName(wide)
    got = {r.doc_id: r.topic for r in baselines.max_entropy(v, training, chosen).collect()}
    assert got == {d: f"t{d % 3}" for d in range(12)}


def test_unit_vectors(spark):
    p = spark.createDataFrame([(1, "a", 2), (1, "b", 1), (1, "d", 1), (2, "b", 3), (2, "c", 1), (3, "a", 1), (3, "c", 5), (3, "b", 1)], "doc_id long, term string, tf long")
    idf = weights.idf(weights.doc_freq(p), 3)
    want = {(r.doc_id, r.feature): r.w for r in weights.tfidf(p, idf, norm=True).collect()}
    for most in (200_000, 1, 0):  # all terms are sent, the most frequent alone, or none
        got = {(r.doc_id, r.feature): r.w for r in weights.unit_vectors(kept(p), 3, most=most).collect()}
        assert got.keys() == want.keys() and all(got[k] == pytest.approx(want[k]) for k in want)
        assert np.allclose([sum(w * w for (d, _), w in got.items() if d == k) for k in (1, 2, 3)], 1)


def test_subgradient_writes_no_rows_of_single_features(spark, monkeypatch):
    """Examples are packed into a row each; what is checkpointed is the model, and it equals plain steps."""
    rng = np.random.default_rng(3)
    rows = [("a", "t", d, 1 if d % 3 else -1, f, float(rng.random())) for d in range(40) for f in ("u", "v", "w", svm.BIAS)]
    rows = [(*r[:5], 1.0 if r[4] == svm.BIAS else r[5]) for r in rows]
    x, written, cut = spark.createDataFrame(rows, "topic string, space string, doc_id long, y int, feature string, w double"), [], svm.cut
    monkeypatch.setattr(svm, "cut", lambda df: written.append(df.count()) or cut(df))
    got = svm.train_subgradient(x, 0.05, 4)
    assert all(n < 40 for n in written)
    names = ["u", "v", "w", svm.BIAS]
    m = np.array([[r[5] for r in rows[4 * d : 4 * d + 4]] for d in range(40)])
    y = np.array([1 if d % 3 else -1 for d in range(40)])
    k = np.where(y == 1, 40 / (2 * (y == 1).sum()), 40 / (2 * (y == -1).sum()))
    w = 0.05 * (k * y) @ m
    for t in range(2, 5):
        near = y * (m @ w) < 1
        w = (1 - 1 / t) * w + 0.05 / t * (k * y * near) @ m
    assert {r.feature: r.w for r in got.model.collect()} == pytest.approx(dict(zip(names[:3], w[:3], strict=True)))
    meta = got.meta.first()
    assert (meta.b, meta.n, meta.epochs) == (pytest.approx(w[3]), 40, 4) and meta.r2 == pytest.approx((m * m).sum(1).max())


def test_archetype_gate_prepares_the_corpus_once(spark, small, monkeypatch):
    """Postings, vectors and the copy graph are the same with and without the gate."""
    made, shared = [], []
    monkeypatch.setattr(workloads.graphs, "copy_links", lambda docs: made.append(1) or spark.createDataFrame([], "src long, dst long"))
    monkeypatch.setattr(workloads, "drift", lambda t, gate, tables=None: shared.append(tables or workloads.drift_tables(t)) or tables[3].withColumn("epoch", F.lit(0)))
    registry.queries()["workload_archetype_gate"](spark, small).collect()
    assert len(made) == 1 and shared[0] is shared[1]


def test_pairs_are_counted_in_the_row(spark):
    """Pairs of a document are counted before any shuffle, also where its words are more than are taken at a time."""
    texts = [(1, "b a b  Ä a"), (2, None), (3, "one"), (4, "x x x"), (5, "a b " * 30)]
    docs = spark.createDataFrame(texts, "doc_id long, text string")
    want = {}
    for d, text in texts:
        ws = (text or "").lower().split()
        for i, x in enumerate(ws):
            for y in ws[i + 1 : i + 3]:
                if x != y:
                    k = (d, f"p:{min(x, y)}_{max(x, y)}")
                    want[k] = want.get(k, 0) + 1
    got = features.space_pairs(docs, 3)
    assert {(r.doc_id, r.feature): r.w for r in got.collect()} == want
    assert "Exchange" not in got._jdf.queryExecution().executedPlan().toString()


def test_spaces_make_vectors_of_the_documents_asked_for(spark, small):
    """Estimates need training documents alone: vectors are made of no others, with the frequencies of the whole corpus."""
    t = Tables(spark, small)
    some = classification.rated(t)
    vs, xs, _ = classification.spaces(t, some)
    whole, ys, _ = classification.spaces(t)
    ids = {r.doc_id for r in some.collect()}
    for k in "tpsc":
        assert {r.doc_id for r in vs[k].select("doc_id").distinct().collect()} <= ids
        rows = {(r.doc_id, r.feature): r.w for r in whole[k].collect() if r.doc_id in ids}
        assert {(r.doc_id, r.feature): r.w for r in vs[k].collect()} == pytest.approx(rows)
        assert xs[k].count() == ys[k].count()


def test_frequent_information(spark, small):
    """The selection from counts of buckets equals that from all terms, also where buckets mislead and few terms are there."""
    t = Tables(spark, small)
    p, trn = kept(weights.term_freq(t("documents"))), kept(classification.training_toxic(t))
    mi = kept(features.mutual_information(p, trn))
    for k, buckets, more in ((20, 1 << 20, 8), (20, 64, 1), (50, 7, 1), (100_000, 512, 1)):
        want = features.select_features(mi, 10, pre=k)
        got = features.select_features(features.frequent_information(p, trn, k, buckets, more), 10, pre=k)
        rows = lambda df: {(r.topic, r.term, r["rank"], round(r.mi, 12)) for r in df.collect()}
        assert rows(got) == rows(want)


def test_meta_vs_single_asks_for_labelled_documents(spark, small, monkeypatch):
    """Vectors are asked for of the labelled documents alone: votes are cast on the held-out ones, the others train."""
    asked = []

    def spaces(t, only=None):
        asked.append(only)
        raise KeyError("asked")

    monkeypatch.setattr(workloads, "spaces", spaces)
    with pytest.raises(KeyError, match="asked"):
        registry.queries()["workload_meta_vs_single"](spark, small)
    assert {r.doc_id for r in asked[0].collect()} == {r.doc_id for r in Tables(spark, small)("labels").where("toxic is not null").collect()}


def test_tuning_tries_counts_up_to_the_selection_of_all_preselected(spark, small, monkeypatch):
    """The grid reaches the usual selection, and every count is taken from as many preselected terms as anywhere else."""
    asked, tried = [], []
    select, count = features.select_features, svm.by_count
    monkeypatch.setattr(features, "select_features", lambda mi, k, **o: asked.append((k, o.get("pre"))) or select(mi, k, **o))

    def by_count(x, chosen, counts):
        tried.extend(counts)
        got = count(x, chosen, counts).where("feature <> '(bias)'").groupBy("topic", "space").count().collect()
        most = {r.topic: r.n for r in x.where("feature <> '(bias)'").groupBy("topic").count().withColumnRenamed("count", "n").collect()}
        assert {(r.topic, r.space): r["count"] for r in got if r.space == str(max(counts))} == {(k, str(max(counts))): n for k, n in most.items()}
        raise KeyError("asked")

    monkeypatch.setattr(svm, "by_count", by_count)
    with pytest.raises(KeyError, match="asked"):
        registry.queries()["tune_feature_count"](spark, small)
    assert asked == [(features.SELECT, features.PRESELECT)] and set(tried) >= {50, 100, 200, 400, features.SELECT}


@pytest.mark.parametrize("name", ["tune_feature_count", "workload_feature_counts"])
def test_counts_ask_for_labelled_documents(spark, small, monkeypatch, name):
    """Vectors of labelled documents alone: of training documents for the estimates, of held-out ones too for the precision."""
    asked = []

    def terms(t, only=None):
        asked.append({r.doc_id for r in only.collect()})
        raise KeyError("asked")

    for module in (classification, workloads):
        monkeypatch.setattr(module, "toxic_terms", terms, raising=False)
    with pytest.raises(KeyError, match="asked"):
        registry.queries()[name](spark, small)
    rated = {r.doc_id for r in Tables(spark, small)("labels").where("toxic is not null").collect()}
    assert asked == [{d for d in rated if d % 5} if name == "tune_feature_count" else rated]


def test_dual_solver_passes_over_settled_examples(monkeypatch):
    """Examples far beyond the margin aren't asked in every pass, and the optimum is that of all of them."""
    rng, passes, deal = np.random.default_rng(3), [], np.random.default_rng

    class Dealer:
        def __init__(self, seed):
            self.rng = deal(seed)

        def permutation(self, some):
            passes.append(some if isinstance(some, int) else len(some))
            return self.rng.permutation(some)

    y = np.where(np.arange(300) % 2 == 0, 1, -1)
    x = np.hstack([rng.normal(size=(300, 2)) + y[:, None] * 1.5, np.ones((300, 1))])
    monkeypatch.setattr(np.random, "default_rng", Dealer)
    w, alpha, epochs = svm.solve_dual([(np.arange(3), r) for r in x], y, 3, max_epochs=5000)
    primal = w @ w / 2 + np.maximum(0, 1 - y * (x @ w)).sum()
    assert primal - (alpha.sum() - w @ w / 2) < 1e-2 and np.allclose(w, (alpha * y) @ x)
    assert len(passes) == epochs < 5000 and passes[-1] == 300 and sum(passes) < 0.5 * 300 * epochs


def test_frequent_pairs(spark, small):
    """Pairs counted by task give the selection of all pairs, also where buckets mislead; pairs asked for by name are whole."""
    t = Tables(spark, small)
    docs = t("documents").select("doc_id", "text").unionByName(spark.createDataFrame([(-1, ""), (-2, None), (-3, "one")], "doc_id long, text string"))
    words, trn = kept(docs.select("doc_id", tokens(F.col("text")).alias("ws"))), kept(classification.training_toxic(t))
    p = kept(features.space_pairs(docs))
    mi = kept(features.mutual_information(p.select("doc_id", F.col("feature").alias("term"), F.col("w").alias("tf")), trn))
    rows = lambda df: {(r.topic, r.term, r["rank"], round(r.mi, 12)) for r in df.collect()}
    for k, buckets, more in ((50, 1 << 20, 8), (20, 64, 1), (1_000_000, 512, 1)):
        want = features.select_features(mi, 10, pre=k)
        assert rows(features.select_features(features.frequent_pairs(words, trn, k, 5, buckets, more), 10, pre=k)) == rows(want)
    names = [r.feature for r in p.select("feature").distinct().orderBy("feature").limit(500).collect()]
    some = features.space_pairs(words, only=names)
    whole = {tuple(r) for r in p.where(F.col("feature").isin(names)).collect()}
    assert {tuple(r) for r in some.where(F.col("feature").isin(names)).collect()} == whole and some.count() < p.count() / 2


def test_spaces_write_no_pair_that_was_not_selected(spark, small, monkeypatch):
    """Pairs are asked for by name: the vectors of a query's documents never hold all of them."""
    asked, pairs = [], features.space_pairs
    monkeypatch.setattr(features, "space_pairs", lambda docs, *a, **o: asked.append(o.get("only")) or pairs(docs, *a, **o))
    t = Tables(spark, small)
    vs, _, trn = classification.spaces(t, classification.rated(t))
    assert len(asked) == 1 and 0 < len(asked[0]) <= features.SELECT * trn.select("topic").distinct().count()
    assert {r.feature for r in vs["p"].select("feature").distinct().collect()} == set(asked[0])
