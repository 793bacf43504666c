"""Search, rankings, clustering and directories, as queries."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..functions.text import tokens
from ..operators import baselines, cluster, search, weights
from ..session import cut
from . import sqlbase as b
from .analysis import _Q, _parts, postings, query_vectors, rounded
from .classification import TREE_SQL
from .classification import assigned as tree_assigned
from .linkage import _EDGES, EXPAND_SQL, hits_sql, scores
from .registry import query

c = F.col

#: The words of the lowest benchmark item.
_WORDS = f"qw AS (SELECT DISTINCT unnest({b.words('text')}) AS term FROM benchmark WHERE item_id = 0)"


def query_words(t):
    return t("benchmark").where("item_id = 0").select(F.explode(tokens(c("text"))).alias("term")).distinct()


def _search(mode, having):
    return f"WITH {b.POSTINGS}, {_WORDS} SELECT doc_id, count(*) AS matched FROM postings JOIN qw USING (term) GROUP BY doc_id {having}"


@query("search_vague", _search("vague", ""))
def _(t):
    return search.search(postings(t), query_words(t), "vague")


@query("search_exact", f"WITH {b.POSTINGS}, few AS (SELECT DISTINCT unnest(['the', 'of', 'and']) AS term) SELECT doc_id, count(*) AS matched FROM postings JOIN few USING (term) GROUP BY doc_id HAVING count(*) = 3")
def _(t):
    return search.search(postings(t), t.spark.createDataFrame([("the",), ("of",), ("and",)], "term string"), "exact")


@query("search_in_topics", f"WITH {b.POSTINGS}, {_WORDS} SELECT doc_id, count(*) AS matched FROM postings JOIN qw USING (term) WHERE doc_id IN (SELECT doc_id FROM documents WHERE lang IN ('de', 'en')) GROUP BY doc_id")
def _(t):
    return search.search(postings(t), query_words(t), "vague", t("documents").select("doc_id", c("lang").alias("topic")), ["de", "en"])


_TOP = "SELECT doc_id, score, row_number() OVER (ORDER BY score DESC, doc_id) AS rank FROM (SELECT doc_id, round({0}, 6) AS score FROM {1}) ORDER BY score DESC, doc_id LIMIT 10"


def cosine_scores(t, item=0):
    v, idf_ = _parts(t)
    q = query_vectors(t, idf_).where(c("item_id") == item)
    return weights.cosine(q, v, "item_id", "doc_id").select("doc_id", "score")


@query("rank_by_cosine", f"WITH {b.TFIDF}, {_Q} " + _TOP.format("score", "cos WHERE item_id = 0"))
def _(t):
    s = cut(cosine_scores(t))
    return search.rank_by(s, s, n=10)


@query("keyword_top", f"WITH {b.TFIDF}, {_Q} " + _TOP.format("score", "cos WHERE item_id = 0"))
def _(t):
    """The precomputed index of a general engine: no crawl, no classes."""
    v, idf_ = _parts(t)
    return baselines.keyword_top(v, query_vectors(t, idf_).where("item_id = 0").select("feature", "w"))


@query("rank_by_confidence", f"WITH {TREE_SQL} " + _TOP.format("confidence", "assigned WHERE topic LIKE 'de/%'"))
def _(t):
    a = cut(tree_assigned(t).where("topic like 'de/%'"))
    return search.rank_by(a, a, "confidence", 10)


@query("rank_by_authority", f"WITH {EXPAND_SQL}, {hits_sql(_EDGES['plain'])} " + _TOP.format("authority", "(SELECT node AS doc_id, authority FROM hits WHERE topic = 'de')"))
def _(t):
    s = cut(scores(t).where("topic = 'de'").select(c("node").alias("doc_id"), "authority"))
    return search.rank_by(s, s, "authority", 10)


@query("combine_ranks", f"""WITH {b.TFIDF}, {_Q}, a AS (SELECT doc_id, score FROM cos WHERE item_id = 0), z AS (SELECT doc_id, CAST(n_chars AS DOUBLE) AS score FROM documents),
  u AS (SELECT doc_id, 0.7 * (score - (SELECT min(score) FROM a)) / ((SELECT max(score) FROM a) - (SELECT min(score) FROM a)) AS s FROM a UNION ALL SELECT doc_id, 0.3 * (score - (SELECT min(score) FROM z)) / ((SELECT max(score) FROM z) - (SELECT min(score) FROM z)) FROM z)
  SELECT doc_id, round(sum(s), 6) + 0 AS score FROM u GROUP BY doc_id""")
def _(t):
    return rounded(search.combine_ranks({"cosine": (cut(cosine_scores(t)), 0.7), "length": (t("documents").select("doc_id", c("n_chars").cast("double").alias("score")), 0.3)}), "score")


@query("preview", r"SELECT doc_id, regexp_replace(substr(text, greatest(strpos(lower(text), 'the') - 40, 1), 160), '\s+', ' ', 'g') AS preview FROM documents")
def _(t):
    return search.preview(t("documents"), t("documents"), "the")


@query("seed_from_queries", f"WITH {b.TFIDF}, {_Q}, r AS (SELECT item_id, doc_id, row_number() OVER (PARTITION BY item_id ORDER BY round(score, 6) DESC, doc_id) AS k FROM cos WHERE item_id IN (0, 1)) SELECT DISTINCT doc_id FROM r WHERE k <= 10")
def _(t):
    lists = []
    for item in (0, 1):
        s = cut(cosine_scores(t, item))
        lists.append(search.rank_by(s, s, n=10))
    return search.seed_from_queries(lists)


TREE_TRADE = "SELECT c_custkey AS doc_id, n_name AS topic, c_acctbal AS confidence FROM customer JOIN nation ON c_nationkey = n_nationkey"


@query("portal_nations", f"""WITH a AS ({TREE_TRADE}), tp AS (SELECT n_name AS topic, r_name AS parent FROM nation JOIN region ON n_regionkey = r_regionkey UNION ALL SELECT r_name, 'ROOT' FROM region),
  w AS (SELECT * FROM a UNION ALL SELECT doc_id, parent, confidence FROM a JOIN tp USING (topic) WHERE parent <> 'ROOT') SELECT topic, doc_id, rank, n_docs, parent FROM (SELECT topic, doc_id, row_number() OVER (PARTITION BY topic ORDER BY round(confidence, 9) DESC, doc_id) AS rank, count(*) OVER (PARTITION BY topic) AS n_docs FROM w) JOIN tp USING (topic) WHERE rank <= 10""")
def _(t):
    n = t("nation").join(F.broadcast(t("region")), c("n_regionkey") == c("r_regionkey"))
    topics = n.select(c("n_name").alias("topic"), c("r_name").alias("parent")).unionByName(t("region").select(c("r_name").alias("topic"), F.lit("ROOT").alias("parent")))
    a = t("customer").join(F.broadcast(t("nation")), c("c_nationkey") == c("n_nationkey")).select(c("c_custkey").alias("doc_id"), c("n_name").alias("topic"), c("c_acctbal").alias("confidence"))
    return search.portal(a, topics)


# ---- clusters


def dense(t):
    return t("embeddings").select(c("vec_id").alias("id"), F.transform("embedding", lambda x: x.cast("double")).alias("v"))


K, KITERS = 4, 3


def kmeans_sql(k=K, iters=KITERS):
    out = "p AS (SELECT vec_id AS id, list_transform(embedding, lambda x: CAST(x AS DOUBLE)) AS v FROM embeddings)"
    out += f", c0 AS (SELECT row_number() OVER (ORDER BY id) - 1 AS cluster, v FROM (SELECT * FROM p ORDER BY id LIMIT {k}))"
    for i in range(1, iters + 2):
        out += f", a{i} AS MATERIALIZED (SELECT id, any_value(pv) AS v, arg_min(cluster, (d, cluster)) AS cluster FROM (SELECT p.id, p.v AS pv, c.cluster, round(list_sum(list_transform(list_zip(p.v, c.v), lambda z: (z[1] - z[2]) * (z[1] - z[2]))), 9) AS d FROM p CROSS JOIN c{i - 1} c) GROUP BY id)"
        out += f", c{i} AS MATERIALIZED (SELECT cluster, list(m ORDER BY pos) AS v FROM (SELECT cluster, pos, avg(x) AS m FROM (SELECT cluster, unnest(v) AS x, unnest(range(1, len(v) + 1)) AS pos FROM a{i}) GROUP BY ALL) GROUP BY cluster)"
    return out + f", clusters AS (SELECT id, CAST(cluster AS INTEGER) AS cluster FROM a{iters + 1})"


@query("kmeans", f"WITH {kmeans_sql()} SELECT id, cluster FROM clusters")
def _(t):
    return cluster.kmeans(dense(t), K, KITERS)


@query("kmeans_mllib")
def _(t):
    return cluster.kmeans(dense(t), K, 10, "mllib").groupBy("cluster").agg(F.count(F.lit(1)).alias("n"))


def vec_labels(t):
    return t("embeddings").select(c("vec_id").alias("id"), "label", F.lit(1.0).alias("weight"))


@query("cluster_impurity", f"WITH {kmeans_sql()}, n AS (SELECT cluster, label, CAST(count(*) AS DOUBLE) AS n FROM clusters JOIN embeddings ON vec_id = id GROUP BY ALL), h AS (SELECT cluster, -sum(n / z * ln(n / z)) AS h, any_value(z) AS z FROM (SELECT *, sum(n) OVER (PARTITION BY cluster) AS z FROM n) GROUP BY cluster) SELECT round(sum(z * h) / sum(z), 6) AS impurity FROM h")
def _(t):
    return rounded(cluster.impurity(cluster.kmeans(dense(t), K, KITERS), vec_labels(t)), "impurity")


_KS = (2, 3, 4, 5, 6)
_IMPURE = " UNION ALL ".join(f"SELECT {k} AS k, impurity FROM (WITH {kmeans_sql(k, 2)}, n AS (SELECT cluster, label, CAST(count(*) AS DOUBLE) AS n FROM clusters JOIN embeddings ON vec_id = id GROUP BY ALL), h AS (SELECT cluster, -sum(n / z * ln(n / z)) AS h, any_value(z) AS z FROM (SELECT *, sum(n) OVER (PARTITION BY cluster) AS z FROM n) GROUP BY cluster) SELECT round(sum(z * h) / sum(z), 6) AS impurity FROM h)" for k in _KS)


@query("choose_k", f"WITH i AS MATERIALIZED ({_IMPURE}) SELECT k, impurity, k = (SELECT arg_min(k, (impurity, k)) FROM i) AS chosen FROM i")
def _(t):
    return cluster.choose_k(dense(t), vec_labels(t), _KS, iters=2)


@query("label_clusters", f"""WITH {b.POSTINGS}, training AS (SELECT 'cluster' AS parent, CAST(doc_id % 3 AS VARCHAR) AS topic, doc_id FROM documents WHERE lang = 'en'), {b.MI},
  top AS (SELECT topic, term, rank FROM (SELECT *, row_number() OVER (PARTITION BY parent, topic ORDER BY round(mi, 12) DESC, term) AS rank FROM (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY parent, topic ORDER BY tf DESC, term) AS r FROM mis) WHERE r <= 500)) WHERE rank <= 5)
  SELECT CAST(topic AS INTEGER) AS cluster, string_agg(term, ' ' ORDER BY rank) AS terms FROM top GROUP BY topic""")
def _(t):
    """Three groups of English documents, by id, stand for clusters."""
    groups = t("documents").where("lang = 'en'").select(c("doc_id").alias("id"), (c("doc_id") % 3).alias("cluster"))
    return cluster.label_clusters(groups, postings(t))


@query("vector_lsh")
def _(t):
    """Nearest neighbours by random projections: vectors whose number divides by 100 against all, with recall of the exact ten nearest.

    query, n_found, recall. Bucket length and tables are set by the data's spread, and a query's candidates are compared exactly.
    """
    return cluster.lsh_recall(dense(t), 10)
