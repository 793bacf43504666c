"""The self-learning crawl: crawl a while, analyse links, promote archetypes, retrain, push hubs, and harvest at last.

postings(docs) gives the (doc_id, term, tf) of analysed pages, with doc_id = node; `Store.postings` reads no others. The local document database, from which each
retraining takes its document frequencies, is what was stored so far and the training documents.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..session import cut, kept, small
from . import archetypes, estimate, features, links, svm, tree, weights
from . import crawl as crawling
from .focus import real

c = F.col


@dataclass(frozen=True)
class LearnConfig:
    n_auth: int = archetypes.N_AUTH
    n_conf: int = archetypes.N_CONF
    gate: bool = True
    drop_seeds: bool = False
    select: int = features.SELECT
    pre: int = features.PRESELECT
    cost: float = 0.05
    steps: int = 5
    retrain_after: int = 100  # pages visited between two retrainings
    epochs: int = 5  # retrainings at most
    max_pred: int = 50
    iters: int = 5
    hubs: int = 20
    variant: str = "relevance"


@dataclass
class Model:
    """One epoch's classifier: document frequencies, features, hyperplanes and their estimated precision."""

    idf: DataFrame
    chosen: DataFrame
    trained: svm.Trained
    estimates: DataFrame
    topics: DataFrame
    postings: Callable[[DataFrame], DataFrame]
    every: DataFrame | None = None  # (doc_id) of all documents that a crawl may ask about
    _judged: DataFrame | None = None

    def judged(self) -> DataFrame:
        """doc_id, topic, confidence of all documents: a judgement depends on the document alone, so one pass serves every round."""
        if self._judged is None:
            raw = self.postings(self.every).join(small(self.idf), "term").select("doc_id", c("term").alias("feature"), (c("tf") * c("idf")).alias("w")).where("w <> 0")
            self._judged = kept(tree.descend(svm.score_all(raw, self.trained, self.every), self.topics).select("doc_id", "topic", "confidence"))
        return self._judged

    def vectors(self, docs: DataFrame) -> DataFrame:
        """Unit vectors of docs (doc_id): only their postings are read and weighted."""
        return weights.tfidf(self.postings(docs), self.idf, norm=True)

    def assign(self, docs: DataFrame) -> DataFrame:
        """doc_id, topic, confidence by descent in the topic tree."""
        docs = docs.select("doc_id").distinct()
        if self.every is not None:
            return self.judged().join(small(docs), "doc_id", "left_semi")
        return tree.classify_tree(self.vectors(docs), self.trained, self.topics, docs).select("doc_id", "topic", "confidence")

    def classify(self, batch: DataFrame) -> DataFrame:
        if self.every is not None:  # nothing to compute: the crawl joins it
            return self.judged().withColumnRenamed("doc_id", "node").join(small(batch.select("node")), "node")
        return self.assign(batch.select(c("node").alias("doc_id"))).select(c("doc_id").alias("node"), "topic", "confidence")

    def decisions(self, docs: DataFrame) -> DataFrame:
        """doc_id, topic, confidence, res of docs under every topic."""
        return svm.decide(self.vectors(docs), self.trained, docs.select("doc_id").distinct()).select("doc_id", "topic", "confidence", "res")


def retrain(postings: Callable[[DataFrame], DataFrame], training: DataFrame, topics: DataFrame, local: DataFrame, config: LearnConfig, every: DataFrame | None = None) -> Model:
    """Document frequencies of the local documents, features, hyperplanes and their estimate, in this order.

    training (epoch, topic, doc_id, origin); topics (topic, parent); local (doc_id): what is stored beside the training documents.
    """
    docs = cut(local.select("doc_id").unionByName(training.select("doc_id")).distinct())
    mine = cut(postings(docs))
    idf = cut(weights.idf(weights.doc_freq(mine), docs.count()))
    labelled = cut(training.join(F.broadcast(topics), "topic").select("parent", "topic", "doc_id"))
    chosen = cut(features.select_features(features.mutual_information(mine, labelled), config.select, pre=config.pre))
    vectors = weights.tfidf(mine.join(labelled.select("doc_id").distinct(), "doc_id", "left_semi"), idf, norm=True)
    x = cut(svm.examples(vectors, labelled, chosen))
    trained = svm.train_subgradient(x, config.cost, config.steps)
    estimates = cut(estimate.xi_alpha(svm.margins(x, trained, config.cost), trained.meta))
    return Model(idf, chosen, trained, estimates, topics, postings, every)


def stored(state: crawling.CrawlState) -> DataFrame:
    return state.visited.where("outcome = 'stored'")


def rescore(state: crawling.CrawlState, model: Model) -> crawling.CrawlState:
    """What was stored is classified again by the retrained model; ways and states stay."""
    now = model.assign(stored(state).select(c("node").alias("doc_id"))).select(c("doc_id").alias("node"), c("topic").alias("new"), c("confidence").alias("conf"))
    both = state.visited.join(cut(now), "node", "left")
    topic = F.coalesce("new", "topic")
    return replace(state, visited=cut(both.select("node", "state", topic.alias("topic"), F.coalesce("conf", "confidence").alias("confidence"), F.coalesce(c("new").isNotNull() & real(topic), F.lit(False)).alias("accepted"), "outcome")))


def analyse(state: crawling.CrawlState, web: DataFrame, config: LearnConfig) -> DataFrame:
    """topic, node, authority, hub over the documents classified positively and their surroundings."""
    base = cut(links.base_set(stored(state).select(c("node").alias("doc_id"), "topic", "confidence")))
    edges = links.induced(links.expand(base, web, config.max_pred), web)
    return cut(links.hubs_authorities(links.weighted(edges, config.variant, None, base), config.iters))


def _confidences(state: crawling.CrawlState, training: DataFrame, model: Model, others: str | None) -> DataFrame:
    """topic, doc_id, confidence of what was classified positively, and of all training documents under their own topic.

    others: a catch-all topic whose positive documents are candidates too.
    """
    said = stored(state).where(real(c("topic")) | (c("topic") == F.lit(others))).select("topic", c("node").alias("doc_id"), "confidence")
    own = model.decisions(training).join(training.select("topic", "doc_id"), ["topic", "doc_id"]).select("topic", "doc_id", "confidence")
    return cut(said.unionByName(own).groupBy("topic", "doc_id").agg(F.max("confidence").alias("confidence")))


def push_hubs(frontier: DataFrame, hubs: DataFrame, hosts: DataFrame) -> DataFrame:
    """The queues with hubs (topic, node, hub) in front: queued ones are raised, others join; hosts (node, host)."""
    most = frontier.groupBy("topic").agg(F.max("priority").alias("most"))
    new = hubs.join(hosts, "node").join(F.broadcast(most), "topic", "left").select(
        "topic", "node", "host", (F.greatest(F.coalesce("most", F.lit(0.0)), F.lit(1.0)) + c("hub")).alias("priority"), F.lit(0).alias("depth"), F.lit(0).alias("tunnel"), F.lit(-1).cast("long").alias("src"))
    rest = frontier.join(new.select("topic", "node"), ["topic", "node"], "left_anti")
    return rest.select(*new.columns).unionByName(new)


@dataclass
class Learned:
    state: crawling.CrawlState
    training: DataFrame
    history: DataFrame  # training of all epochs
    model: Model
    hubs: DataFrame  # topic, node, hub of the last analysis
    confidence: DataFrame  # topic, doc_id, epoch, confidence under the model that promoted


def learn(state: crawling.CrawlState, store, web: DataFrame, postings: Callable[[DataFrame], DataFrame], training: DataFrame, topics: DataFrame, config: LearnConfig, crawl_config: crawling.CrawlConfig, phases: crawling.PhaseController | None = None, others: str | None = None) -> Learned:
    """The learning phase. It ends when every topic has enough training documents, when an epoch neither visits nor promotes anything,
    or after config.epochs retrainings."""
    phases = phases or crawling.PhaseController(min(config.n_auth, config.n_conf))
    hosts = store.pages.select("node", "host")
    training = cut(training)
    every = cut(store.pages.select(c("node").alias("doc_id")))
    history, seen, model = training, None, retrain(postings, training, topics, training, config, every)
    for epoch in range(1, config.epochs + 1):
        before = state.visited.select("node").distinct().count()
        state = crawling.crawl(state, store, web, model.classify, replace(crawl_config, max_pages=before + config.retrain_after))
        confidence = _confidences(state, training, model, others)
        scores = analyse(state, web, config)
        hubs = cut(links.top_hubs(scores, config.hubs).select("topic", "node", "hub"))
        new = cut(archetypes.promote(training, confidence, links.top_authorities(scores, config.n_auth), config.n_auth, config.n_conf, config.gate, config.drop_seeds))
        one = confidence.withColumn("epoch", F.lit(epoch))
        seen = one if seen is None else seen.unionByName(one)
        same = new.select("topic", "doc_id").exceptAll(training.select("topic", "doc_id")).isEmpty() and new.count() == training.count()
        training, history = new, history.unionByName(new)
        model = retrain(postings, training, topics, stored(state).select(c("node").alias("doc_id")), config, every)
        state = rescore(state, model)
        unseen = hubs.join(state.visited.select("node"), "node", "left_anti")
        state = replace(state, frontier=cut(push_hubs(state.frontier, unseen, hosts)))
        if phases.phase(training.where(c("origin") != "others")) == "harvesting" or (same and state.visited.count() == before):
            break
    return Learned(state, training, history, model, hubs, cut(seen))


def harvest_state(learned: Learned, seeds: DataFrame, hosts: DataFrame) -> crawling.CrawlState:
    """Where the harvest begins: the best hubs in front of the seeds; pages are judged anew, host states and the log go on."""
    fresh = crawling.seed_state(seeds, hosts)
    return replace(fresh, frontier=cut(push_hubs(fresh.frontier, learned.hubs, hosts)), log=learned.state.log, round=learned.state.round, hosts=learned.state.hosts)


def harvest(learned: Learned, state: crawling.CrawlState, store, web: DataFrame, config: crawling.CrawlConfig, classify: Callable | None = None) -> crawling.CrawlState:
    return crawling.crawl(state, store, web, classify or learned.model.classify, config)
