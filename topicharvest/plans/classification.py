"""Training, decisions, estimates, tree descent and combined decisions, as queries."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..functions.text import tokens
from ..operators import baselines, estimate, features, meta, svm, tree
from ..operators.weights import doc_freq_texts, term_freq, unit, unit_vectors
from ..session import BROADCAST_KEYS, cut, kept, small
from . import sqlbase as b
from .analysis import postings, rounded, training_lang, training_toxic
from .registry import query

c = F.col
SELECT, PRE, EPOCHS, COST = features.SELECT, features.PRESELECT, 5, 0.05
#: Spaces of single terms that differ in how many the selection keeps.
SIZES = (("t250", 250), ("t500", 500), ("t2000", 2000))
#: Numbers of features that tuning tries, up to those of the selection.
COUNTS = (50, 100, 200, 400, 1_000, SELECT)


# ---- the corpus prepared once per query


def prepared(t, training=None):
    """(unit vectors of all documents, training, features of each topic)."""
    return corpus(t, training)[1:]


def corpus(t, training=None):
    """The same with the postings in front. Documents are dealt by their id, so that counting their words needs no further shuffle."""
    docs = t("documents")
    p = kept(term_freq(docs.select("doc_id", "text").repartition("doc_id")))
    v = unit_vectors(p, docs.count())
    trn = cut(training_lang(t).unionByName(training_toxic(t)) if training is None else training)
    chosen = cut(features.select_features(features.mutual_information(p, small(trn, BROADCAST_KEYS)), SELECT, pre=PRE))
    return p, v, trn, chosen


def subgradient(t):
    v, trn, chosen = prepared(t)
    x = svm.examples(v, trn, chosen)
    return v, trn, chosen, x, svm.train_subgradient(x, COST, EPOCHS)


def train_sql(sizes=(("t", SELECT),), pre: int = PRE, cost: float = COST, epochs: int = EPOCHS) -> str:
    """Tables from postings, uvec and training on: sel, topics, ex, x, model (space, topic, feature, w), mm (space, topic, b, norm_w)."""
    kept = ", ".join(f"('{n}', {k})" for n, k in sizes)
    out = f"""{b.MI}, sp AS (SELECT * FROM (VALUES {kept}) v(space, size)),
pre AS (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY parent, topic ORDER BY tf DESC, term) AS r FROM mis) WHERE r <= {pre}),
ranked AS (SELECT parent, topic, term, row_number() OVER (PARTITION BY parent, topic ORDER BY round(mi, 12) DESC, term) AS rank FROM pre),
sel AS (SELECT space, parent, topic, term FROM ranked JOIN sp ON rank <= size),
topics AS (SELECT DISTINCT parent, topic FROM training),
ex AS (SELECT *, count(*) OVER (PARTITION BY topic) / (2.0 * count(*) OVER (PARTITION BY topic, y)) AS k
  FROM (SELECT s.topic, t.doc_id, CASE WHEN t.topic = s.topic THEN 1 ELSE -1 END AS y FROM topics s JOIN training t USING (parent))),
x AS MATERIALIZED (SELECT space, ex.topic, ex.doc_id, y, k, feature, w FROM ex JOIN uvec USING (doc_id) JOIN sel ON sel.topic = ex.topic AND term = feature
  UNION ALL SELECT space, topic, doc_id, y, k, '(bias)', 1.0 FROM ex CROSS JOIN sp),
w1 AS MATERIALIZED (SELECT space, topic, feature, {cost} * sum(k * y * w) AS v FROM x GROUP BY ALL)"""
    for i in range(2, epochs + 1):
        out += f""",
f{i} AS (SELECT space, topic, doc_id, sum(w * v) AS f FROM x JOIN w{i - 1} USING (space, topic, feature) GROUP BY ALL),
g{i} AS (SELECT space, topic, feature, sum(k * y * w) AS g FROM x JOIN f{i} USING (space, topic, doc_id) WHERE round(y * f, 9) < 1 GROUP BY ALL),
w{i} AS MATERIALIZED (SELECT space, topic, feature, (1 - 1.0 / {i}) * v + {cost} / {i} * coalesce(g, 0) AS v FROM w{i - 1} LEFT JOIN g{i} USING (space, topic, feature))"""
    return out + f""",
model AS (SELECT space, topic, feature, v AS w FROM w{epochs} WHERE feature <> '(bias)'),
mm AS (SELECT space, topic, sum(v) FILTER (feature = '(bias)') AS b, sqrt(sum(v * v) FILTER (feature <> '(bias)')) AS norm_w FROM w{epochs} GROUP BY space, topic),
marg AS (SELECT space, topic, doc_id, y, round(y * sum(w * v), 9) AS m FROM x JOIN w{epochs} USING (space, topic, feature) GROUP BY space, topic, doc_id, y),
radius AS (SELECT space, topic, max(s) AS r2 FROM (SELECT space, topic, doc_id, sum(w * w) AS s FROM x GROUP BY ALL) GROUP BY ALL),
risk AS (SELECT space, topic, y, round(2 * CASE WHEN m > 1 THEN 0 ELSE {cost} END * r2 + greatest(0, 1 - m), 9) >= 1 AS bad FROM marg JOIN radius USING (space, topic)),
est AS (SELECT space, topic, coalesce((n_pos - d_pos) / nullif(n_pos - d_pos + d_neg, 0), 0) AS prec FROM (SELECT space, topic, count(*) FILTER (y = 1) AS n_pos, count(*) FILTER (bad AND y = 1) AS d_pos, count(*) FILTER (bad AND y = -1) AS d_neg FROM risk GROUP BY space, topic))"""


#: Scores of all documents under every model.
SCORES_SQL = """hits AS (SELECT doc_id, space, topic, sum(uvec.w * model.w) AS s FROM uvec JOIN model USING (feature) GROUP BY ALL),
scores AS (SELECT d.doc_id, mm.space, mm.topic, coalesce(s, 0) + b AS f, (coalesce(s, 0) + b) / norm_w AS confidence FROM documents d CROSS JOIN mm LEFT JOIN hits USING (doc_id, space, topic))"""
_BOTH = f"""{b.UNIT}, {b.TRAIN_LANG.replace('training AS', 'train1 AS')}, {b.TRAIN_TOXIC.replace('training AS', 'train2 AS')},
training AS (SELECT * FROM train1 UNION ALL SELECT * FROM train2)"""
_TRAIN = f"{_BOTH}, {train_sql()}"
_SCORES = f"{_TRAIN}, {SCORES_SQL}"


@query("svm_subgradient", f"WITH {_TRAIN} SELECT topic, feature, round(w, 6) + 0 AS w FROM model")
def _(t):
    return rounded(subgradient(t)[4].model.drop("space"), "w")


def _decide(scorer):
    def run(t):
        v, _, _, _, trained = subgradient(t)
        return rounded(svm.decide(v, trained, t("documents"), scorer).drop("space"), "f", "confidence")

    return run


_DECIDE = f"WITH {_SCORES} SELECT doc_id, topic, round(f, 6) + 0 AS f, round(confidence, 6) + 0 AS confidence, CASE WHEN round(f, 9) > 0 THEN 1 ELSE -1 END AS res FROM scores"
query("decide_join", _DECIDE)(_decide("join"))
query("decide_packed", _DECIDE)(_decide("packed"))
query("decide_arrow", _DECIDE)(_decide("arrow"))


@query("score_training", f"WITH {_SCORES} SELECT topic, doc_id, y, round(confidence, 6) + 0 AS confidence FROM ex JOIN scores USING (topic, doc_id)")
def _(t):
    """A document's features outside the topic's selection carry no weight, so training scores equal decisions."""
    _, _, _, x, trained = subgradient(t)
    return rounded(svm.score_training(x, trained).drop("space"), "confidence")


LEVEL1 = "l1 AS (SELECT doc_id, coalesce(min_by(topic, (-round(confidence, 9), topic)) FILTER (round(f, 9) > 0), 'ROOT/OTHERS') AS topic, coalesce(max(confidence) FILTER (round(f, 9) > 0), max(confidence)) AS confidence, 1 AS level FROM scores JOIN topics USING (topic) WHERE parent = 'ROOT' GROUP BY doc_id)"
_LEVEL2 = "l2 AS (SELECT s.doc_id, coalesce(min_by(s.topic, (-round(s.confidence, 9), s.topic)) FILTER (round(f, 9) > 0), any_value(l1.topic) || '/OTHERS') AS topic, coalesce(max(s.confidence) FILTER (round(f, 9) > 0), max(s.confidence)) AS confidence, 2 AS level FROM scores s JOIN topics t ON t.topic = s.topic JOIN l1 ON l1.doc_id = s.doc_id AND l1.topic = t.parent GROUP BY s.doc_id)"
TREE_SQL = f"{_SCORES}, {LEVEL1}, {_LEVEL2}, assigned AS (SELECT * FROM l1 WHERE topic NOT IN (SELECT parent FROM topics) UNION ALL SELECT * FROM l2)"


def assigned(t):
    v, trn, _, _, trained = subgradient(t)
    return tree.classify_tree(v, trained, trn.select("topic", "parent").distinct(), t("documents"))


@query("tree_assign", f"WITH {TREE_SQL} SELECT doc_id, topic, round(confidence, 6) + 0 AS confidence, level FROM assigned")
def _(t):
    return rounded(assigned(t), "confidence")


@query("single_topic", "SELECT * FROM (VALUES ('de', 'ROOT', 1, false), ('OTHERS', 'ROOT', 1, true)) v(topic, parent, level, is_others)")
def _(t):
    return tree.single_topic(t.spark, "de")


# ---- catch-all populations

_OTHER_DF = f"WITH {b.TFIDF}, dfv AS (SELECT feature, count(*) AS df FROM vec GROUP BY feature) SELECT doc_id FROM vec JOIN dfv USING (feature) GROUP BY doc_id ORDER BY round(avg(df), 6) DESC, doc_id LIMIT 50"


@query("others_common", _OTHER_DF)
def _(t):
    from .analysis import tfidf as vectors

    return tree.others_sample(t("documents"), "common", vectors=vectors(t))


@query("others_siblings", f"WITH {b.TRAIN_LANG} SELECT DISTINCT doc_id FROM training WHERE topic <> 'de' ORDER BY doc_id LIMIT 50")
def _(t):
    return tree.others_sample(t("documents"), "siblings", training=training_lang(t).where("topic <> 'de'"))


@query("others_arbitrary", "SELECT doc_id FROM documents ORDER BY md5('others ' || CAST(doc_id AS VARCHAR)), doc_id LIMIT 50")
def _(t):
    return tree.others_sample(t("documents"), "arbitrary")


# ---- solvers that SQL doesn't express; tests compare them with plain versions


def toxic_examples(t, space="t"):
    v, trn, chosen = prepared(t, training_toxic(t))
    return v, trn, chosen, svm.examples(v, trn, chosen, space)


@query("svm_dual")
def _(t):
    _, _, _, x = toxic_examples(t)
    return rounded(svm.train_dual(x).meta, "b", "norm_w", "r2")


@query("svm_primal")
def _(t):
    v, trn, chosen = prepared(t, training_lang(t))
    return rounded(svm.train_primal(svm.examples(v, trn, chosen)).meta, "b", "norm_w", "r2")


@query("xi_alpha")
def _(t):
    _, _, _, x = toxic_examples(t)
    trained = svm.train_dual(x)
    return rounded(estimate.xi_alpha(trained.duals, trained.meta), "err", "rec", "prec", "f1")


@query("leave_one_out")
def _(t):
    v, trn, chosen = prepared(t, training_lang(t))
    return rounded(estimate.leave_one_out(svm.examples(v, trn, chosen), max_epochs=30), "err", "rec", "prec")


def rated(t):
    """The documents (doc_id) labelled for toxicity, held-out ones included."""
    return small(t("labels").where("toxic is not null").select("doc_id").distinct(), BROADCAST_KEYS)


def trained_for_toxicity(t):
    return small(training_toxic(t).select("doc_id").distinct(), BROADCAST_KEYS)


def toxic_terms(t, only=None):
    """(documents, their unit vectors, training, the features of each topic) for the toxicity of each language.

    only: the documents (doc_id) that vectors are made of, if not of all; training documents must be among them. Document
    frequencies are those of all documents either way.
    """
    every = t("documents")
    docs = every if only is None else every.join(only, "doc_id", "left_semi")
    postings_ = kept(term_freq(docs.select("doc_id", "text").repartition("doc_id")))
    df = None if only is None else kept(doc_freq_texts(every).join(postings_.select("term").distinct(), "term", "left_semi"))
    v = unit_vectors(postings_, every.count(), df=df)
    trn = cut(training_toxic(t))
    chosen = cut(features.select_features(features.mutual_information(postings_, small(trn, BROADCAST_KEYS)), SELECT, pre=PRE))
    return docs, v, trn, chosen


def spaces(t, only=None):
    """Examples of several spaces for the toxicity of each language: terms, pairs of selected terms' windows, shapes, all together.

    only: as of toxic_terms.
    """
    docs, v, trn, chosen = toxic_terms(t, only)
    x = svm.examples(v, trn, chosen, "t")
    words = kept(docs.select("doc_id", tokens(c("text")).alias("ws")))
    chosen_pairs = cut(features.select_features(features.frequent_pairs(words, trn, PRE), SELECT, pre=PRE))
    names = [r[0] for r in chosen_pairs.select("term").distinct().collect()]  # as many as were selected
    some = kept(features.space_pairs(words, only=names).join(F.broadcast(chosen_pairs.select(c("term").alias("feature")).distinct()), "feature", "left_semi"))
    pv = kept(unit(some))
    sv = kept(unit(features.space_shapes(docs)))
    xs = {"t": x, "p": svm.examples(pv, trn, chosen_pairs, "p"), "s": svm.examples(sv, trn, None, "s")}
    terms = v.join(F.broadcast(chosen.select(c("term").alias("feature")).distinct()), "feature", "left_semi")
    joined = features.combine(terms, pv, sv)
    both = features.combine(chosen.select("topic", "term"), chosen_pairs.select("topic", "term"), trn.select("topic").distinct().crossJoin(F.broadcast(sv.select(c("feature").alias("term")).distinct())))
    xs["c"] = svm.examples(joined, trn, both, "c")
    return {"t": v, "p": pv, "s": sv, "c": joined}, xs, trn


def space_estimates(t):
    """The estimates of every space; they come from training documents alone, so no other document gets vectors or votes."""
    _, xs, _ = spaces(t, trained_for_toxicity(t))
    trained = svm.train_dual(features.combine(*xs.values()))
    return cut(estimate.xi_alpha(trained.duals, trained.meta))


def voted(t):
    """(votes on all documents in every space, estimates)."""
    vs, xs, _ = spaces(t)
    trained = svm.train_dual(features.combine(*xs.values()))
    votes = None
    for space, v in vs.items():
        own = svm.Trained(trained.model.where(c("space") == space), trained.meta.where(c("space") == space))
        some = svm.decide(v, own, t("documents"))
        votes = some if votes is None else votes.unionByName(some)
    return kept(votes), cut(estimate.xi_alpha(trained.duals, trained.meta))


@query("best_space")
def _(t):
    return estimate.best_space(space_estimates(t))


@query("tune_feature_count")
def _(t):
    _, v, trn, chosen = toxic_terms(t, trained_for_toxicity(t))
    trained = svm.train_dual(svm.by_count(svm.examples(v, trn, chosen), chosen, COUNTS))
    est = estimate.xi_alpha(trained.duals, trained.meta).withColumn("k", c("space").cast("int"))
    return rounded(estimate.ranked_grid(est), "prec")


# ---- combined decisions of three classifiers for every topic: the same terms, more or fewer of them kept

_VOTED = f"{_BOTH}, {train_sql(SIZES)}, {SCORES_SQL}, votes AS (SELECT doc_id, topic, space, CASE WHEN round(f, 9) > 0 THEN 1 ELSE -1 END AS res, confidence FROM scores)"


def term_votes(t):
    """(votes of the classifiers over 250, 500 and 2,000 terms on all documents, their estimates)."""
    p, v, trn, _ = corpus(t)
    mi = cut(features.mutual_information(p, small(trn, BROADCAST_KEYS)))
    x = features.combine(*(svm.examples(v, trn, features.select_features(mi, k, pre=PRE), name) for name, k in SIZES))
    x = kept(x)
    trained = svm.train_subgradient(x, COST, EPOCHS)
    return kept(svm.decide(v, trained, t("documents"))), cut(estimate.xi_alpha(svm.margins(x, trained, COST), trained.meta))


@query("xi_alpha_terms", f"WITH {_BOTH}, {train_sql(SIZES)} SELECT space, topic, round(prec, 6) + 0 AS prec FROM est")
def _(t):
    """The estimate from the margins of the sub-gradient solver, for three feature counts."""
    return rounded(term_votes(t)[1].select("space", "topic", "prec"), "prec")


#: Rule -> (weight of a vote, upper and lower threshold).
RULES = {"unanimous": ("1.0", 2.5, -2.5), "majority": ("1.0", 0, 0), "weighted": ("prec", 0, 0), "thresholds": ("prec", 0.5, -1)}


def meta_sql(name: str) -> str:
    weight, t1, t2 = RULES[name]
    return f"SELECT doc_id, topic, s, CASE WHEN s > {t1} THEN 1 WHEN s < {t2} THEN -1 ELSE 0 END AS res, confidence FROM (SELECT doc_id, topic, round(sum({weight} * res), 9)::DOUBLE AS s, avg(confidence)::DOUBLE AS confidence FROM votes JOIN est USING (space, topic) GROUP BY doc_id, topic)"


def decided(name: str, votes, est):
    if name == "unanimous":
        return meta.meta_unanimous(votes, len(SIZES))
    if name == "majority":
        return meta.meta_majority(votes)
    if name == "weighted":
        return meta.meta_weighted(votes, est)
    _, t1, t2 = RULES[name]
    return meta.meta(votes, est.select("topic", "space", c("prec").alias("weight")), t1, t2)


for _rule in RULES:
    query(f"meta_{_rule}", f"WITH {_VOTED}, said AS ({meta_sql(_rule)}) SELECT doc_id, topic, round(s, 6) + 0 AS s, res, round(confidence, 6) + 0 AS confidence FROM said")(lambda t, n=_rule: rounded(decided(n, *term_votes(t)), "s", "confidence"))


@query("meta_policy", "SELECT *, CASE WHEN phase = 'learning' THEN 'unanimous' WHEN critical THEN 'best' ELSE 'weighted' END AS rule FROM (SELECT doc_id, CASE WHEN doc_id % 5 = 0 THEN 'harvesting' ELSE 'learning' END AS phase, coalesce(toxic = 1, false) AS critical FROM labels)")
def _(t):
    """The rule that decides each labelled document: the held-out fold is harvested, and toxic ones are critical."""
    rows = [(p, k, meta.MetaPolicy(k).rule(p)) for k in (False, True) for p in ("learning", "harvesting")]
    rules = t.spark.createDataFrame(rows, "phase string, critical boolean, rule string")
    docs = t("labels").select("doc_id", F.when(c("doc_id") % 5 == 0, "harvesting").otherwise("learning").alias("phase"), F.coalesce(c("toxic") == 1, F.lit(False)).alias("critical"))
    return docs.join(F.broadcast(rules), ["phase", "critical"]).select("doc_id", "phase", "critical", "rule")


# ---- baselines

_NB = f"""WITH {b.POSTINGS}, {b.TRAIN_LANG}, ct AS (SELECT topic, term, sum(tf) AS n FROM postings JOIN training USING (doc_id) GROUP BY ALL), voc AS (SELECT count(DISTINCT term) AS v FROM ct),
tt AS (SELECT topic, sum(n) + (SELECT v FROM voc) AS z FROM ct GROUP BY topic), dd AS (SELECT topic, count(*) AS d, sum(count(*)) OVER () AS a FROM training GROUP BY topic),
kn AS (SELECT doc_id, term, tf FROM postings WHERE term IN (SELECT term FROM ct)),
nb AS (SELECT doc_id, tt.topic, ln(CAST(any_value(d) AS DOUBLE) / any_value(a)) + sum(tf * ln((coalesce(n, 0) + 1.0) / z)) AS logp FROM kn CROSS JOIN tt JOIN dd ON dd.topic = tt.topic LEFT JOIN ct ON ct.topic = tt.topic AND ct.term = kn.term GROUP BY doc_id, tt.topic)"""


@query("baseline_naive_bayes", f"{_NB} SELECT doc_id, topic, round(logp, 3) AS logp FROM nb")
def _(t):
    return baselines.naive_bayes(cut(postings(t)), training_lang(t).select("topic", "doc_id")).withColumn("logp", F.round("logp", 3))


@query("baseline_naive_bayes_topic", f"{_NB} SELECT doc_id, topic FROM (SELECT *, row_number() OVER (PARTITION BY doc_id ORDER BY round(logp, 6) DESC, topic) AS r FROM nb) WHERE r = 1")
def _(t):
    return baselines.best_topic(baselines.naive_bayes(cut(postings(t)), training_lang(t).select("topic", "doc_id")))


@query("baseline_max_entropy")
def _(t):
    v, trn, chosen = prepared(t, training_lang(t))
    return baselines.max_entropy(v, trn.select("topic", "doc_id"), chosen)


@query("baseline_single_terms", f"WITH {TREE_SQL} SELECT topic, count(*) AS n FROM assigned GROUP BY topic")
def _(t):
    """One classifier over single terms."""
    return assigned(t).groupBy("topic").agg(F.count(F.lit(1)).alias("n"))
