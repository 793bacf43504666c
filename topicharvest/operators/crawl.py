"""The two-phase crawl over a stored corpus: fetching is a join of the batch with the page store.

A round takes the best links of each topic, drops duplicates, fetches, classifies, decides by focus and tunnel, and puts the
new links into the queues. Only a round number and a few counts are on the driver; every table of the state can be saved
after a round and a crawl goes on from there.

What a round reads and writes follows its batch: visited pages, fingerprints and the log grow by a table a round (joined together
every COMPACT rounds) and aren't rewritten; a `Store` lays pages and links out by buckets of the node, of which a batch reads
its own; the batch grows with the queues (`share`), so that a large crawl takes few rounds.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions import urls
from ..session import BROADCAST_KEYS, BROADCAST_ROWS, cut, shared_folder, small
from . import dedup, hosts
from . import focus as rules
from . import frontier as queue
from .ranking import global_rank

c = F.col
STATE = ("frontier", "visited", "log", "prints", "hosts")
COMPACT = 12
NOTHING = "ROOT/OTHERS"
_FRONTIER = "topic string, node long, host string, priority double, depth int, tunnel int, src long"
_VISITED = "node long, state int, topic string, confidence double, accepted boolean, outcome string"
_LOG = "round int, phase string, node long, host string, via string, topic string, confidence double, accepted boolean, depth int, tunnel int, n_links long, outcome string, slot int"
_PRINTS = "url_key long, site string, resource string, n_bytes long"
_HOSTS = "host string, failures int, bad boolean"


@dataclass(frozen=True)
class CrawlConfig:
    focus: str = "soft"
    tunnel_max: int = 2
    order: str = "prioritised_breadth"
    batch: int = 1_000
    share: float = 0.0  # of the queued links that a batch takes at least; 1: a crawl goes level by level
    max_pages: int | None = None
    max_depth: int | None = None
    max_rounds: int | None = None  # of this call; work left then is an error
    reopen: bool = True
    phase: str = "harvesting"
    domains: DataFrame | None = field(default=None, compare=False)
    locked: tuple[str, ...] = ()
    per_host: int | None = None  # pages of a host (and of a domain) at the same time; a round has `slots` times after each other
    per_domain: int | None = None
    slots: int = 1
    max_retry: int = hosts.MAX_RETRY
    queues: queue.FrontierConfig = queue.FrontierConfig()
    feedback_after: int | None = None
    feedback: Callable[["CrawlState"], "CrawlState"] | None = field(default=None, compare=False)

    @classmethod
    def learning(cls, domains: DataFrame | None = None, **other) -> "CrawlConfig":
        """Sharp focus, deep first, at most depth 4, on the seeds' domains."""
        return cls(**{"focus": "sharp", "order": "depth_first", "max_depth": 4, "domains": domains, "phase": "learning", **other})

    @classmethod
    def polite(cls, **other) -> "CrawlConfig":
        """Harvesting with the access limits of the frontier's configuration."""
        q = queue.FrontierConfig()
        return cls(**{"per_host": q.per_host, "per_domain": q.per_domain, "slots": 32, **other})


@dataclass
class CrawlState:
    frontier: DataFrame
    visited: DataFrame  # may hold a page more than once while a crawl runs; its least state counts
    log: DataFrame
    round: int = 0
    prints: DataFrame | None = None  # fingerprints of stored pages
    hosts: DataFrame | None = None

    def __post_init__(self):
        spark = self.frontier.sparkSession
        if self.prints is None:
            self.prints = spark.createDataFrame([], _PRINTS)
        if self.hosts is None:
            self.hosts = spark.createDataFrame([], _HOSTS)

    def save(self, path: str) -> None:
        for name in STATE:
            getattr(self, name).write.mode("errorifexists").parquet(f"{path}/round={self.round}/{name}")

    @classmethod
    def load(cls, spark: SparkSession, path: str, round_: int) -> "CrawlState":
        tables = {name: spark.read.parquet(f"{path}/round={round_}/{name}") for name in STATE}
        return cls(round=round_, **tables)


class Store:
    """Pages, links and postings on disk in buckets of the node; of each the buckets are read that a set of nodes falls into."""

    def __init__(self, pages: DataFrame, links: DataFrame, postings: DataFrame | None = None, buckets: int = 64):
        self.buckets, self.spark = buckets, pages.sparkSession
        self.at = shared_folder(self.spark, "crawl-store")
        self.pages, self.links = self._lay_out("pages", pages, "node"), self._lay_out("links", links, "src")
        self.all_postings = None if postings is None else self._lay_out("postings", postings, "doc_id")

    def _lay_out(self, name: str, df: DataFrame, key: str) -> DataFrame:
        typed = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in df.schema)
        df.withColumn("bucket", self.bucket(c(key))).repartition("bucket").write.partitionBy("bucket").parquet(f"{self.at}/{name}")
        return self.spark.read.schema(f"{typed}, bucket int").parquet(f"{self.at}/{name}")

    def postings(self, docs: DataFrame) -> DataFrame:
        """The postings of docs (doc_id)."""
        some = [r[0] for r in docs.select(self.bucket(c("doc_id"))).distinct().collect()]  # as many numbers as buckets at most
        table = self.all_postings if len(some) == self.buckets else self.all_postings.where(c("bucket").isin(some))
        return table.drop("bucket").join(small(docs.select("doc_id").distinct(), BROADCAST_KEYS), "doc_id", "left_semi")

    def bucket(self, node):
        return F.pmod(F.xxhash64(node), F.lit(self.buckets)).cast("int")

    def of(self, name: str, some: list[int] | None) -> DataFrame:
        """pages or links in some of the buckets."""
        table = getattr(self, name)
        return (table if some is None else table.where(c("bucket").isin(some))).drop("bucket")

    def buckets_of(self, nodes: DataFrame, rows: int) -> list[int] | None:
        """The buckets that `rows` nodes are in; None for all of them, which many nodes are in."""
        if rows >= 2 * self.buckets:
            return None
        return [r[0] for r in nodes.select(self.bucket(c("node"))).distinct().collect()]  # fewer than 2 * buckets numbers


class _Tables:
    """Pages and links as plain DataFrames, read whole."""

    def __init__(self, pages: DataFrame, links: DataFrame):
        self.pages, self.links = pages, links

    def of(self, name: str, some: list[int] | None) -> DataFrame:
        return getattr(self, name)

    def buckets_of(self, nodes: DataFrame, rows: int) -> None:
        return None


def seed_state(seeds: DataFrame, hosts_: DataFrame) -> CrawlState:
    """seeds (node, topic); hosts_ (node, host). Seeds have priority 1, depth 0."""
    spark = seeds.sparkSession
    f = seeds.join(hosts_, "node").select("topic", "node", "host", F.lit(1.0).alias("priority"), F.lit(0).alias("depth"), F.lit(0).alias("tunnel"), F.lit(-1).cast("long").alias("src"))
    return CrawlState(cut(f), spark.createDataFrame([], _VISITED), spark.createDataFrame([], _LOG))


def checked_pages(pages: DataFrame, ok=None, mime=None, mime_rules: DataFrame | None = None, declared=None) -> DataFrame:
    """node, host, url_key, site, resource, n_bytes, url_ok, fetched, typed of pages (page_id, url, html): what a fetch would tell.

    ok says whether fetching works (default: a page with content); mime and declared give the type and the announced size.
    """
    prints = dedup.fingerprinted(pages).select(c("page_id").alias("node"), "url_key", c("host").alias("site"), "resource", "n_bytes")
    told = pages.select(
        c("page_id").alias("node"), urls.host(c("url")).alias("host"), urls.url_ok(c("url")).alias("url_ok"), F.coalesce(F.col("html").isNotNull() if ok is None else ok, F.lit(False)).alias("fetched"),
        (F.lit("text/html") if mime is None else mime).alias("mime"), (F.lit(0) if declared is None else declared).alias("declared"), F.length("html").cast("long").alias("size"))
    told = told.withColumnRenamed("size", "n_bytes")
    rules_ = pages.sparkSession.createDataFrame(dedup.MIME_RULES, "mime string, allowed boolean, max_bytes long") if mime_rules is None else mime_rules
    typed = dedup.type_ok(told, rules_).select("node", F.lit(True).alias("typed"))
    return told.select("node", "host", "url_ok", "fetched").join(prints, "node").join(typed, "node", "left").withColumns({"typed": F.coalesce("typed", F.lit(False)), "n_bytes": F.coalesce("n_bytes", F.lit(0).cast("long"))})


def _outcomes(fetched: DataFrame, state: CrawlState, few=F.broadcast) -> DataFrame:
    """fetched with the outcome: duplicate (by URL or by resource), failed, type, duplicate (by size), or stored; first come, first kept.

    fetched: the batch's pages that weren't visited before, with a rank; a bounded number of rows. Rows that an earlier level drops
    stand behind the others in the next level's order.
    """
    f = fetched
    alive = F.lit(True)
    for i, keys in enumerate((("url_key",), ("site", "resource"), ("site", "n_bytes"))):
        if i == 2:
            alive = alive & c("fetched") & c("typed")
        # only the fingerprints that the batch asks for go on
        seen = state.prints.join(few(fetched.select(*keys).distinct()), list(keys), "left_semi").select(*keys).distinct().withColumn("had", F.lit(True))
        f = f.join(few(seen), list(keys), "left")
        n = F.row_number().over(W.partitionBy(*keys).orderBy(alive.desc(), "rank", "node"))
        f = f.withColumn(f"pass{i}", alive & c("had").isNull() & (n == 1)).drop("had")
        alive = c(f"pass{i}")
    outcome = F.when(~c("pass1"), "duplicate").when(~c("fetched"), "failed").when(~c("typed"), "type").when(c("pass2"), "stored").otherwise("duplicate")
    return f.withColumn("outcome", outcome).drop("pass0", "pass1", "pass2")


def _host_states(before: DataFrame, outcomes: DataFrame, max_retry: int) -> DataFrame:
    """host, failures (in a row), bad: attempts in order of their rank go on from what is known of a host."""
    tried = outcomes.where("outcome <> 'duplicate'").select("host", "rank", (c("outcome") == "failed").alias("failed"))
    last = tried.groupBy("host").agg(F.max(F.when(~c("failed"), c("rank"))).alias("good"), F.collect_list("failed").alias("all"))
    runs = tried.join(last.select("host", "good"), "host").groupBy("host").agg(F.count_if(c("failed") & (c("good").isNull() | (c("rank") > c("good")))).cast("int").alias("n"), F.max("good").isNull().alias("none_good"))
    both = before.join(runs, "host", "full")
    now = F.when(c("n").isNull(), c("failures")).when(c("none_good"), c("n") + F.coalesce("failures", F.lit(0))).otherwise(c("n"))
    return both.select("host", now.cast("int").alias("failures"), (F.coalesce("bad", F.lit(False)) | (now >= max_retry)).alias("bad"))


def crawl(state: CrawlState, pages: DataFrame | Store, links: DataFrame | None, classify: Callable[[DataFrame], DataFrame], config: CrawlConfig) -> CrawlState:
    """Goes on from `state` until the queues are empty or the page budget is used up.

    pages (node, host): the store. links (src, dst). Or pages is a Store of both. Where pages are those of checked_pages, guards,
    duplicate levels, types, failures and host states decide what is stored. classify(stored pages of the batch, with node) ->
    (node, topic, confidence); a topic ending in OTHERS rejects. Every page reached counts as visited, and a page that isn't stored
    is closed for good.
    """
    store = pages if isinstance(pages, Store) else _Tables(pages, links)
    checked = "url_key" in store.pages.columns
    first, parts, seen, length = state.round, 0, None, None  # pages visited and links queued, as far as they are known
    while True:
        budget, queued = config.batch, None
        if config.share:
            queued = state.frontier.count() if length is None else length
            budget = max(budget, int(config.share * queued))
        if config.max_pages is not None:
            seen = state.visited.select("node").distinct().count() if seen is None else seen
            budget = min(budget, config.max_pages - seen)
            if budget <= 0:
                break
        ready = queue.lock_domains(state.frontier, list(config.locked)) if config.locked else state.frontier
        if checked:
            ready = ready.join(state.hosts.where("bad").select("host"), "host", "left_anti")
        limit = budget if config.share else min(budget, config.queues.outgoing_cap)
        quota = [None if x is None else x * config.slots for x in (config.per_host, config.per_domain)]
        if queued is not None and queued <= limit and config.domains is None and quota == [None, None]:
            outgoing = ready if config.max_depth is None else ready.where(c("depth") <= config.max_depth)  # all of the queues
        else:
            outgoing = queue.next_batch(ready, config.order, limit, config.domains, config.max_depth, *quota)
        one = outgoing.groupBy("node").agg(F.min_by(F.struct("topic", "host", "priority", "depth", "tunnel", "src"), F.struct("tunnel", (-F.round("priority", 9)).alias("p"), "topic")).alias("x"))
        # several topics may ask for as many pages as the budget has; the batch is a bounded number of rows
        best = [F.round("priority", 9).desc(), c("node")]
        batch = one.select("node", "x.*")
        if budget > BROADCAST_ROWS:
            batch = global_rank(batch, best).where(c("rank") <= budget).withColumn("rank", c("rank").cast("int"))
        else:
            batch = batch.orderBy(*best).limit(budget).withColumn("rank", F.row_number().over(W.orderBy(*best)))
        batch = cut(_slots(batch, config))  # the batch's rows
        taken = batch.count()
        few = F.broadcast if taken <= BROADCAST_ROWS else lambda df: df
        # rows of a batch that may be broadcast stand in one task, where ranks and groups need no shuffle
        close = (lambda df: df.coalesce(1)) if taken <= BROADCAST_ROWS else lambda df: df
        if not taken:
            break
        if config.max_rounds is not None and state.round - first >= config.max_rounds:
            raise RuntimeError(f"{config.max_rounds} rounds have passed and the queues aren't empty")
        some = store.buckets_of(batch, taken)
        nodes = few(batch.select("node"))
        known = state.visited.join(nodes, "node", "left_semi").groupBy("node").agg(F.min_by(F.struct("topic", "confidence", "outcome"), "state").alias("k"))
        came = store.of("pages", some).join(few(batch.select("node", "rank")), "node").join(few(known), "node", "left")  # at most `budget` rows
        came = close(cut(came))
        again = came.where("k is not null").select("node", c("k.topic").alias("here"), c("k.confidence").alias("confidence"), c("k.outcome").alias("outcome"), F.lit(False).alias("fresh"))
        told = came.where("k is null").drop("k")
        if checked:
            told = close(cut(_outcomes(told, state, few)))
            state = replace(state, hosts=cut(_host_states(state.hosts, told, config.max_retry)), prints=state.prints.unionByName(told.where("outcome = 'stored'").select(*_names(_PRINTS))))
            kept = told.where("outcome = 'stored'").select("node", "host")
            away = told.where("outcome <> 'stored'").select("node", F.lit(NOTHING).alias("here"), F.lit(0.0).alias("confidence"), "outcome", F.lit(True).alias("fresh"))
        else:
            kept, away = told, None
        seen = None if seen is None else seen + told.count()
        judged = classify(kept).select("node", c("topic").alias("here"), "confidence", F.lit("stored").alias("outcome"), F.lit(True).alias("fresh"))
        for more in (again, away):
            judged = judged if more is None else judged.unionByName(more)
        mine = store.of("links", some).join(nodes, c("src") == c("node"), "left_semi").where("src <> dst").select("src", "dst")
        counts = mine.groupBy(c("src").alias("node")).agg(F.count(F.lit(1)).alias("n"))
        ok, after = rules.step(c("topic"), c("here"), c("tunnel"), config.focus)
        stored = c("outcome") == "stored"
        got = judged.join(few(batch), "node").join(few(counts), "node", "left")
        # links are extracted once, when a page is stored
        got = cut(got.withColumns({"accepted": stored & ok, "after": F.when(stored, after).otherwise(0), "n_links": F.when(stored & c("fresh"), F.coalesce("n", F.lit(0))).otherwise(0).cast("long")}))
        out = got.where(stored & (c("after") <= config.tunnel_max))
        # accepted pages hand on their own class and confidence; rejected ones what the last accepted page had, halved
        handed = out.select(
            c("node").alias("from"), F.when(c("accepted"), c("here")).otherwise(c("topic")).alias("topic"), c("depth"), c("after").alias("tunnel"),
            F.when(c("accepted"), F.greatest("confidence", F.lit(0.0))).otherwise(c("priority") * config.queues.decay).alias("priority"),
        )
        found = mine.join(few(handed), c("src") == c("from")).select("topic", c("dst").alias("node"), "priority", (c("depth") + 1).alias("depth"), "tunnel", "src")
        found = found.join(store.pages.where("url_ok") if checked else store.pages, "node").select(*_names(_FRONTIER))
        visited = state.visited.unionByName(got.select("node", c("after").alias("state"), c("here").alias("topic"), "confidence", "accepted", "outcome"))
        log = got.select(
            F.lit(state.round).alias("round"), F.lit(config.phase).alias("phase"), "node", "host", c("topic").alias("via"), c("here").alias("topic"), "confidence", "accepted", "depth", "tunnel",
            "n_links", F.when(c("fresh"), c("outcome")).otherwise("again").alias("outcome"), "slot")
        # a page seen before is opened again only if this way would leave it with a shorter tunnel
        shut = ~((c("had") > 0) & (c("tunnel") + 1 < c("had"))) if config.reopen else F.lit(True)
        fresh = found.join(visited.select(c("node").alias("seen"), c("state").alias("had")), (c("node") == c("seen")) & shut, "left_anti")
        done = few(got.select(c("node").alias("seen"), c("topic").alias("for"), c("after").alias("had")))
        rest = state.frontier.join(done, (c("node") == c("seen")) & ((c("topic") == c("for")) | shut), "left_anti")
        merged = queue.enqueue(rest.select(*_names(_FRONTIER)), fresh)
        merged = cut(merged.select(*_names(_FRONTIER)))
        length = merged.count()
        if config.queues.incoming_cap is not None and length > config.queues.incoming_cap:  # else no topic's queue can be too long
            merged, length = cut(queue.cap_queues(merged, config.queues.incoming_cap).select(*_names(_FRONTIER))), None
        state = replace(state, frontier=merged, visited=visited, log=state.log.unionByName(log.select(*_names(_LOG))), round=state.round + 1)
        parts += 1
        if parts % COMPACT == 0:
            state = _compact(state)
        if config.feedback is not None and config.feedback_after is not None and state.round == config.feedback_after:
            state, seen, length = config.feedback(state), None, None
    return _compact(state)


def _slots(batch: DataFrame, config: CrawlConfig) -> DataFrame:
    """batch with the slot in which each page is fetched: at most per_host pages of a host and per_domain of a domain a slot."""
    slot = F.lit(1)
    for key, most in ((c("host"), config.per_host), (urls.domain(c("host")), config.per_domain)):
        if most is not None:
            slot = F.greatest(slot, F.ceil(F.row_number().over(W.partitionBy(key).orderBy("rank")) / most))
    return batch.withColumn("slot", slot.cast("int"))


def _compact(state: CrawlState) -> CrawlState:
    """One row a visited page (its least state), and one table instead of one a round."""
    visited = state.visited.groupBy("node").agg(F.min_by(F.struct(*_names(_VISITED)[1:]), "state").alias("x")).select("node", "x.*")
    return replace(state, visited=cut(visited), log=cut(state.log), prints=cut(state.prints))


def _names(ddl: str) -> list[str]:
    return [x.split(" ")[0] for x in ddl.split(", ")]


def by_table(classes: DataFrame) -> Callable[[DataFrame], DataFrame]:
    """A classifier that knows: classes (node, topic, confidence)."""
    return lambda batch: batch.select("node").join(classes, "node", "left").select("node", F.coalesce("topic", F.lit(NOTHING)).alias("topic"), F.coalesce("confidence", F.lit(0.0)).alias("confidence"))


def by_model(vectors: DataFrame, trained, topics: DataFrame, space: str = "t") -> Callable[[DataFrame], DataFrame]:
    """Classifies each batch as it arrives; vectors (doc_id, feature, w) with doc_id = node."""
    from .tree import classify_tree

    def run(batch: DataFrame) -> DataFrame:
        some = batch.select(c("node").alias("doc_id"))
        return classify_tree(vectors.join(some, "doc_id", "left_semi"), trained, topics, some, space).select(c("doc_id").alias("node"), "topic", "confidence")

    return run


@dataclass
class PhaseController:
    """Learning goes over to harvesting once every topic has min(n_auth, n_conf) training documents."""

    switch_at: int = 20

    def phase(self, training: DataFrame) -> str:
        least = training.groupBy("topic").count().agg(F.min("count")).first()[0] or 0
        return "harvesting" if least >= self.switch_at else "learning"
