"""Document analysis, weights, feature ranking and spaces, as queries."""

from __future__ import annotations

import gzip
import io
import os
import tempfile
import zipfile

import pyarrow as pa
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions import htmlparse, text, urls
from ..operators import features, weights
from ..sources import formats, graphs
from ..session import cut
from . import sqlbase as b
from .registry import query

c = F.col


def rounded(df, *names):
    """Six places, and no negative zero."""
    return df.withColumns({n: F.round(n, 6) + 0.0 for n in names})


def training_lang(t, n: int = b.N_TRAIN):
    w = W.partitionBy("lang").orderBy("doc_id")
    ranked = t("documents").select("doc_id", "lang").withColumn("r", F.row_number().over(w)).where(c("r") <= n)
    return ranked.select(F.lit("ROOT").alias("parent"), c("lang").alias("topic"), "doc_id")


def training_toxic(t):
    d = t("documents").select("doc_id", "lang").join(t("labels").where("toxic is not null"), "doc_id").where("doc_id % 5 <> 0")
    return d.select(c("lang").alias("parent"), F.concat("lang", F.when(c("toxic") == 1, "/toxic").otherwise("/civil")).alias("topic"), "doc_id")


def postings(t, **options):
    return weights.term_freq(t("documents"), **options)


def tfidf(t, norm: bool = False):
    p = cut(postings(t))
    return weights.tfidf(p, weights.idf(weights.doc_freq(p), t("documents").count()), norm=norm)


@query("html_text", f"SELECT page_id, {b.html_text('html')} AS text FROM pages")
def _(t):
    return htmlparse.html_text(t("pages")).select("page_id", "text")


@query("extract_links", f"WITH {b.RAW} SELECT page_id, href, anchor, 'a' AS kind FROM raw")
def _(t):
    return htmlparse.extract_links(t("pages"))


_FRAMES = htmlparse.FRAME.replace("'", "''")


@query("extract_frames", f"WITH {b.RAW}, f AS (SELECT unnest(regexp_extract_all(html, '{_FRAMES}', 1)) AS src FROM pages) SELECT 'a' AS kind, count(*) AS n FROM raw HAVING count(*) > 0 UNION ALL SELECT 'frame', count(*) FROM f HAVING count(*) > 0")
def _(t):
    return htmlparse.extract_links(t("pages"), frames=True).groupBy("kind").agg(F.count(F.lit(1)).alias("n"))


_ESCAPED = "coalesce(text, '')"
for _old, _new in (("&", "&amp;"), ("<", "&lt;"), (">", "&gt;"), ('"', "&quot;"), ("''", "&#x27;")):
    _ESCAPED = f"replace({_ESCAPED}, '{_old}', '{_new}')"


@query("normalise_formats", f"""SELECT doc_id || '.txt' AS name, 37 + length({_ESCAPED}) AS n, '' AS fault FROM documents WHERE doc_id % 3 <> 2
  UNION ALL SELECT doc_id || '.zip!c.html', length(coalesce(text, '')), '' FROM documents WHERE doc_id % 3 = 2 UNION ALL SELECT doc_id || '.zip!d.bin', 0, 'no handler for bin' FROM documents WHERE doc_id % 3 = 2""")
def _(t):
    """Each document as a text, a compressed text or an archive of two members."""
    def packed(batches):
        for batch in batches:
            names, bodies = [], []
            for d, words in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                body = (words or "").encode()
                if d % 3 == 2:
                    held = io.BytesIO()
                    with zipfile.ZipFile(held, "w") as z:
                        z.writestr("c.html", body)
                        z.writestr("d.bin", b"\0\1")
                    body = held.getvalue()
                names.append(f"{d}.{('txt', 'txt.gz', 'zip')[d % 3]}")
                bodies.append(gzip.compress(body) if d % 3 == 1 else body)
            yield pa.RecordBatch.from_arrays([pa.array(names, pa.string()), pa.array(bodies, pa.binary())], names=["path", "content"])

    raw = t("documents").where("doc_id is not null").select("doc_id", "text").mapInArrow(packed, "path string, content binary")
    return formats.normalise(raw).select("name", F.length("html").alias("n"), "fault")


@query("token_words", f"SELECT doc_id, CAST(len({b.words('text')}) AS BIGINT) AS n, array_to_string({b.words('text')}, ' ') AS words FROM documents")
def _(t):
    w = text.tokens(c("text"))
    return t("documents").select("doc_id", F.size(w).cast("long").alias("n"), F.array_join(w, " ").alias("words"))


@query("drop_stopwords", f"SELECT doc_id, array_to_string(list_filter({b.words('text')}, lambda x: {b.stop_case('lang')}), ' ') AS words FROM documents")
def _(t):
    return t("documents").select("doc_id", F.array_join(text.without_stopwords(text.tokens(c("text")), c("lang")), " ").alias("words"))


@query("anchor_terms", f"WITH {b.RAW} SELECT page_id, unnest({b.anchor_words('anchor')}) AS term FROM raw")
def _(t):
    return graphs.raw_links(t("pages")).select("page_id", F.explode(text.anchor_terms(c("anchor"))).alias("term"))


@query("porter_stems", f"WITH {b.TOK}, v AS (SELECT DISTINCT term FROM tok WHERE lang = 'en') {text.porter_sql('v')}")
def _(t):
    words = t("documents").where("lang = 'en'").select(F.explode(text.tokens(c("text"))).alias("term")).distinct()
    return text.stems(words)


@query("term_freq", f"WITH {b.POSTINGS} SELECT * FROM postings")
def _(t):
    return postings(t)


@query("term_freq_pages", f"SELECT page_id, term, count(*) AS tf FROM (SELECT page_id, unnest({b.words(b.html_text('html'))}) AS term FROM pages) GROUP BY ALL")
def _(t):
    return weights.term_freq(htmlparse.html_text(t("pages")), key="page_id")


@query("doc_freq", f"WITH {b.IDF} SELECT * FROM dfs")
def _(t):
    return weights.doc_freq(postings(t))


@query("idf", f"WITH {b.IDF} SELECT term, round(idf, 6) AS idf, round(ln(1 + exp(idf)), 6) AS smooth FROM idfs")
def _(t):
    df, n = weights.doc_freq(postings(t)), t("documents").count()
    return rounded(weights.idf(df, n).join(weights.idf(df, n, smooth=True).withColumnRenamed("idf", "smooth"), "term"), "idf", "smooth")


@query("tfidf", f"WITH {b.TFIDF} SELECT doc_id, feature, round(w, 6) AS w FROM vec")
def _(t):
    return rounded(tfidf(t), "w")


@query("tfidf_unit", f"WITH {b.UNIT} SELECT doc_id, feature, round(w, 6) AS w FROM uvec")
def _(t):
    return rounded(tfidf(t, norm=True), "w")


_Q = f"q AS (SELECT item_id, term, count(*) AS tf FROM (SELECT item_id, unnest({b.words('text')}) AS term FROM benchmark) GROUP BY ALL), qv AS (SELECT item_id, term AS feature, tf * idf AS w FROM q JOIN idfs USING (term) WHERE tf * idf <> 0), qn AS (SELECT item_id, sqrt(sum(w * w)) AS n FROM qv GROUP BY item_id), dots AS (SELECT item_id, doc_id, sum(qv.w * vec.w) AS dot FROM qv JOIN vec USING (feature) GROUP BY ALL), cos AS (SELECT item_id, doc_id, dot / (n * norm) AS score FROM dots JOIN qn USING (item_id) JOIN nrm USING (doc_id))"


def query_vectors(t, idf_):
    return weights.tfidf(weights.term_freq(t("benchmark"), key="item_id"), idf_, key="item_id")


def _parts(t):
    p = cut(postings(t))
    idf_ = cut(weights.idf(weights.doc_freq(p), t("documents").count()))
    return weights.tfidf(p, idf_), idf_


@query("cosine_query", f"WITH {b.TFIDF}, {_Q} SELECT item_id, doc_id, round(score, 6) AS score FROM cos")
def _(t):
    v, idf_ = _parts(t)
    return rounded(weights.cosine(query_vectors(t, idf_), v, "item_id", "doc_id"), "score")


@query("euclidean_query", f"WITH {b.TFIDF}, {_Q} SELECT item_id, doc_id, round(sqrt(greatest(n * n + norm * norm - 2 * dot, 0)), 6) AS dist FROM dots JOIN qn USING (item_id) JOIN nrm USING (doc_id)")
def _(t):
    v, idf_ = _parts(t)
    return rounded(weights.euclidean(query_vectors(t, idf_), v, "item_id", "doc_id"), "dist")


@query("query_document", f"SELECT conv_id AS q, term, count(*) AS tf FROM (SELECT conv_id, unnest({b.words('text')}) AS term FROM conversations WHERE role = 'user') GROUP BY ALL")
def _(t):
    """What users say in a conversation is a query."""
    return weights.query_documents(t("conversations").where("role = 'user'").select(c("conv_id").alias("q"), "text"))


@query("mi_weights", f"WITH {b.POSTINGS}, {b.TRAIN_LANG}, {b.MI} SELECT parent, topic, term, n_xv, tf, round(mi, 6) AS mi FROM mis")
def _(t):
    return rounded(features.mutual_information(postings(t), training_lang(t)), "mi")


@query("mi_weights_level2", f"WITH {b.POSTINGS}, {b.TRAIN_TOXIC}, {b.MI} SELECT parent, topic, term, n_xv, tf, round(mi, 6) AS mi FROM mis")
def _(t):
    return rounded(features.mutual_information(postings(t), training_toxic(t)), "mi")


@query("mi_occurrence", f"""WITH {b.POSTINGS}, {b.TRAIN_LANG}, cells AS (SELECT parent, topic, term, sum(tf) AS n_xv FROM postings JOIN training USING (doc_id) GROUP BY ALL),
  tot AS (SELECT parent, topic, sum(n_xv) AS n_v, sum(sum(n_xv)) OVER (PARTITION BY parent) AS n FROM cells GROUP BY parent, topic)
  SELECT parent, topic, term, CAST(n_xv AS BIGINT) AS tf, round(CAST(n_xv AS DOUBLE) / n * ln(CAST(n_xv AS DOUBLE) * n / (CAST(n_x AS DOUBLE) * n_v)), 6) AS mi FROM (SELECT *, sum(n_xv) OVER (PARTITION BY parent, term) AS n_x FROM cells) JOIN tot USING (parent, topic)""")
def _(t):
    return rounded(features.mutual_information(postings(t), training_lang(t), "occurrence"), "mi").drop("n_xv")


def _ranked(order, k=None, pre=5000):
    limit = f"WHERE rank <= {k}" if k else ""
    pre_sql = f"SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY parent, topic ORDER BY tf DESC, term) AS r FROM mis) WHERE r <= {pre}" if pre else "SELECT * FROM mis"
    return f"SELECT parent, topic, term, round(mi, 6) AS mi, rank FROM (SELECT *, row_number() OVER (PARTITION BY parent, topic ORDER BY round({order}, 12) DESC, term) AS rank FROM ({pre_sql})) {limit}"


_MI = f"WITH {b.POSTINGS}, {b.TRAIN_LANG}, {b.MI} "


@query("preselect", f"{_MI} SELECT parent, topic, term, tf FROM (SELECT *, row_number() OVER (PARTITION BY parent, topic ORDER BY tf DESC, term) AS r FROM mis) WHERE r <= 500")
def _(t):
    return features.preselect(features.mutual_information(postings(t), training_lang(t)), 500).select("parent", "topic", "term", "tf")


@query("select_features", _MI + _ranked("mi", 200, 500))
def _(t):
    return rounded(features.select_features(features.mutual_information(postings(t), training_lang(t)), 200, pre=500), "mi")


@query("baseline_all_features", _MI + _ranked("mi", None, None))
def _(t):
    return rounded(features.select_features(features.mutual_information(postings(t), training_lang(t)), None, pre=None), "mi")


@query("baseline_frequency_features", _MI + _ranked("CAST(tf AS DOUBLE)", 200, 500))
def _(t):
    return rounded(features.select_features(features.mutual_information(postings(t), training_lang(t)), 200, by="tf", pre=500), "mi")


@query("space_terms", f"WITH {b.POSTINGS} SELECT doc_id, 't:' || term AS feature, CAST(tf AS DOUBLE) AS w FROM postings")
def _(t):
    return features.space_terms(postings(t))


_POS = f"pos AS (SELECT doc_id, ws, unnest(range(1, len(ws) + 1)) AS i FROM (SELECT doc_id, {b.words('text')} AS ws FROM documents)), pairs AS (SELECT doc_id, least(ws[i], ws[i + d]) AS a, greatest(ws[i], ws[i + d]) AS b FROM pos, (VALUES (1), (2), (3), (4)) v(d) WHERE i + d <= len(ws) AND ws[i] <> ws[i + d])"


@query("space_pairs", f"WITH {_POS} SELECT doc_id, 'p:' || a || '_' || b AS feature, CAST(count(*) AS DOUBLE) AS w FROM pairs GROUP BY ALL")
def _(t):
    return features.space_pairs(t("documents"))


@query("baseline_all_pairs", f"{_MI}, f AS (SELECT DISTINCT term FROM ({_ranked('mi', 50, 500)})), w AS (SELECT DISTINCT doc_id, term FROM postings JOIN f USING (term)) SELECT x.doc_id, 'p:' || x.term || '_' || y.term AS feature, 1.0::DOUBLE AS w FROM w x JOIN w y USING (doc_id) WHERE x.term < y.term")
def _(t):
    chosen = features.select_features(features.mutual_information(postings(t), training_lang(t)), 50, pre=500)
    return features.space_pairs(t("documents"), None, chosen)


@query("space_neighbours", f"""WITH {b.TFIDF}, {b.COPY}, best AS (SELECT doc_id, feature, w FROM (SELECT *, row_number() OVER (PARTITION BY doc_id ORDER BY round(w, 9) DESC, feature) AS r FROM vec) WHERE r <= 50),
  two AS (SELECT src AS doc_id, dst AS other FROM copy UNION SELECT dst, src FROM copy) SELECT two.doc_id, 'n:' || feature AS feature, round(sum(w), 6) AS w FROM two JOIN best ON best.doc_id = other GROUP BY ALL""")
def _(t):
    return rounded(features.space_neighbours(tfidf(t), graphs.copy_links(t("documents"))), "w")


def anchored(t):
    """Page links with the anchor word that made them."""
    keys = graphs.page_keys(t("pages")).select(c("page_id").alias("dst"), F.explode(F.array_distinct(text.tokens(c("h1")))).alias("word"))
    rare = keys.groupBy("word").count().where("count <= 25").select("word")
    return graphs.raw_links(t("pages")).withColumn("word", F.lower("anchor")).join(keys.join(rare, "word"), "word").where("page_id <> dst").select(c("page_id").alias("src"), "dst", "anchor")


@query("space_anchors", f"WITH {b.KEYS}, {b.RAW}, {b.TITLE}, e AS (SELECT dst, anchor FROM raw r JOIN rare ON rare.word = lower(anchor) JOIN tw ON tw.word = rare.word WHERE r.page_id <> dst) SELECT dst AS doc_id, 'a:' || term AS feature, CAST(count(*) AS DOUBLE) AS w FROM (SELECT dst, unnest({b.anchor_words('anchor')}) AS term FROM e) GROUP BY ALL")
def _(t):
    return features.space_anchors(anchored(t))


_SHAPE = " UNION ALL ".join(f"SELECT doc_id, 's:{n}' AS feature, length(regexp_replace(text, '{neg}', '', 'g')) * 100.0 / greatest(length(text), 1) AS w FROM documents" for n, neg in (("upper", r"\P{Lu}"), ("digit", "[^0-9]"), ("mark", "[^!?]"), ("symbol", "[^#$%&*|]"), ("line", r"[^\n]")))


@query("space_shapes", f"SELECT doc_id, feature, round(w, 6) AS w FROM ({_SHAPE}) WHERE w > 0")
def _(t):
    return rounded(features.space_shapes(t("documents")), "w")


@query("combine_spaces", f"WITH {b.POSTINGS}, {_POS} SELECT left(feature, 2) AS space, count(*) AS n, sum(w) AS w FROM (SELECT 't:' || term AS feature, CAST(tf AS DOUBLE) AS w FROM postings UNION ALL SELECT 'p:' || a || '_' || b, CAST(count(*) AS DOUBLE) FROM pairs GROUP BY doc_id, a, b) GROUP BY 1")
def _(t):
    both = features.combine(features.space_terms(postings(t)), features.space_pairs(t("documents")))
    return both.groupBy(F.substring("feature", 1, 2).alias("space")).agg(F.count(F.lit(1)).alias("n"), F.sum("w").alias("w"))


@query("page_keys", f"WITH {b.KEYS} SELECT * FROM keys")
def _(t):
    return graphs.page_keys(t("pages"))


@query("graph_nav", f"WITH {b.KEYS}, {b.RAW} SELECT page_id, host || href AS target FROM raw JOIN keys USING (page_id)")
def _(t):
    return graphs.nav_links(t("pages"))


@query("graph_title", f"WITH {b.KEYS}, {b.RAW}, {b.TITLE} SELECT src, dst FROM title")
def _(t):
    return graphs.title_links(t("pages"))


@query("graph_copy", f"WITH {b.COPY} SELECT src, dst FROM copy")
def _(t):
    return graphs.copy_links(t("documents"))


@query("graph_dir", f"WITH {b.KEYS}, {b.RAW}, {b.DIR} SELECT src, dst FROM dir")
def _(t):
    return graphs.dir_links(t("pages"))


@query("graph_web", f"WITH {b.WEB} SELECT src, dst FROM web")
def _(t):
    return graphs.web(t("pages"), t("documents"))


@query("graph_trade", f"WITH {b.TRADE} SELECT topic, src, dst FROM trade")
def _(t):
    return graphs.trade_links(t)


@query("canonical_urls", r"SELECT page_id, regexp_replace(lower(regexp_extract(url, '^[a-z]+://([^/?#]*)', 1)), '^(www|m|blog)\.', '') || regexp_replace(regexp_extract(url, '^[a-z]+://[^/?#]*([^?#]*)', 1), '(\.html|/)$', '') AS url, length(regexp_extract(url, '^[a-z]+://([^/?#]*)', 1)) BETWEEN 1 AND 255 AND length(regexp_replace(url, '\?.*$', '')) <= 1000 AS ok FROM pages")
def _(t):
    return t("pages").select("page_id", urls.canonical(c("url")).alias("url"), urls.url_ok(c("url")).alias("ok"))


@query("homepage_hint", r"SELECT page_id, len(list_filter(string_split(regexp_extract(url, '^[a-z]+://[^/?#]*([^?#]*)', 1), '/'), lambda x: x <> '')) <= 1 OR contains(lower(regexp_extract(html, '<title>(.*?)</title>', 1)), 'home') AS hint FROM pages")
def _(t):
    return t("pages").select("page_id", urls.homepage_hint(c("url"), c("html")).alias("hint"))


@query("read_bookmarks", f"""WITH {b.KEYS}, k AS (SELECT page_id, host, coalesce(lang, '') AS lang FROM keys WHERE host <> '') SELECT host || CASE lang WHEN '' THEN '' ELSE '/' || lang END AS topic, replace(url, '"', '%22') AS url, CASE lang WHEN '' THEN 1 ELSE 2 END AS level FROM k JOIN pages USING (page_id)""")
def _(t):
    """Bookmark files of all pages: a folder a host, in it a folder a language; a file has 10,000 pages at most."""
    from ..session import shared_folder

    at = shared_folder(t.spark, "bookmarks")
    k = graphs.page_keys(t("pages").where("url is not null")).select("page_id", "host", "lang").where("host <> ''")
    link = F.concat(F.lit('<a href="'), F.replace("url", F.lit('"'), F.lit("%22")), F.lit('">'), c("page_id").cast("string"), F.lit("</a>"))
    inner = F.when(c("lang") == "", link).otherwise(F.concat(F.lit("<h3>"), "lang", F.lit("</h3><dl>"), link, F.lit("</dl>")))
    pages = k.join(t("pages").select("page_id", "url"), "page_id")
    pages.select(F.concat(F.lit("<dl><h3>"), "host", F.lit("</h3><dl>"), inner, F.lit("</dl></dl>")).alias("value")).write.option("maxRecordsPerFile", 10_000).text(at)
    topics, seeds = formats.read_bookmarks(t.spark, at)
    return seeds.join(topics.select("topic", "level").distinct(), "topic").select("topic", "url", "level")
