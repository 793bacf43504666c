"""SQL of relations that many oracles start from: each value is the text of one or more common table expressions."""

from __future__ import annotations

from ..functions.htmlparse import DROPPED, ENTITIES
from ..functions.text import ANCHOR_PHRASES, STOPWORDS

WORDS = r"list_filter(string_split_regex(lower(coalesce({0}, '')), '[^\p{{L}}]+'), lambda x: x <> '')"
_EVERY = sorted({w for ws in STOPWORDS.values() for w in ws})


def words(text: str) -> str:
    return WORDS.format(text)


def strings(values) -> str:
    return ", ".join(f"'{v}'" for v in values)


def stop_case(lang: str, x: str = "x") -> str:
    """True where x isn't on the list of its language."""
    return "CASE " + " ".join(f"WHEN {lang} = '{k}' THEN {x} NOT IN ({strings(v)})" for k, v in STOPWORDS.items()) + f" ELSE {x} NOT IN ({strings(_EVERY)}) END"


TOK = f"tok AS (SELECT doc_id, lang, unnest({words('text')}) AS term FROM documents)"
POSTINGS = f"{TOK}, postings AS (SELECT doc_id, term, count(*) AS tf FROM tok GROUP BY ALL)"
IDF = f"{POSTINGS}, dfs AS (SELECT term, count(*) AS df FROM postings GROUP BY term), idfs AS (SELECT term, ln(CAST((SELECT count(*) FROM documents) AS DOUBLE) / df) AS idf FROM dfs)"
TFIDF = f"{IDF}, vec AS (SELECT doc_id, term AS feature, tf * idf AS w FROM postings JOIN idfs USING (term) WHERE tf * idf <> 0), nrm AS (SELECT doc_id, sqrt(sum(w * w)) AS norm FROM vec GROUP BY doc_id)"
UNIT = f"{TFIDF}, uvec AS (SELECT doc_id, feature, w / norm AS w FROM vec JOIN nrm USING (doc_id))"

N_TRAIN = 30
#: The lowest ids of each language under ROOT, and of each toxicity under a language.
TRAIN_LANG = f"training AS (SELECT 'ROOT' AS parent, lang AS topic, doc_id FROM (SELECT doc_id, lang, row_number() OVER (PARTITION BY lang ORDER BY doc_id) AS r FROM documents) WHERE r <= {N_TRAIN})"
TRAIN_TOXIC = "training AS (SELECT lang AS parent, lang || CASE toxic WHEN 1 THEN '/toxic' ELSE '/civil' END AS topic, doc_id FROM documents JOIN labels USING (doc_id) WHERE doc_id % 5 <> 0 AND toxic IS NOT NULL)"
MI = """cells AS (SELECT parent, topic, term, count(*) AS docs, sum(tf) AS tf FROM postings JOIN training USING (doc_id) GROUP BY ALL),
sizes AS (SELECT parent, topic, count(DISTINCT doc_id) AS n_v FROM training GROUP BY ALL), tot AS (SELECT *, sum(n_v) OVER (PARTITION BY parent) AS n FROM sizes),
mis AS (SELECT parent, topic, term, docs AS n_xv, CAST(tf AS BIGINT) AS tf, CAST(docs AS DOUBLE) / n * ln(CAST(docs AS DOUBLE) * n / (n_x * n_v)) AS mi FROM (SELECT *, sum(docs) OVER (PARTITION BY parent, term) AS n_x FROM cells) JOIN tot USING (parent, topic))"""

_HOST = r"lower(regexp_extract(url, '^[a-z]+://([^/?#]*)', 1))"
_PATH = r"regexp_extract(url, '^[a-z]+://[^/?#]*([^?#]*)', 1)"
KEYS = rf"keys AS (SELECT page_id, {_HOST} AS host, regexp_extract({_PATH}, '^/([a-z]+)/([0-9]+)', 1) AS lang, TRY_CAST(regexp_extract({_PATH}, '^/([a-z]+)/([0-9]+)', 2) AS BIGINT) AS doc_id, {_PATH} AS path, regexp_extract(html, '<h1>(.*?)</h1>', 1) AS h1 FROM pages)"
RAW = r"""raw AS (SELECT page_id, unnest(regexp_extract_all(html, '<a href="([^"]*)"[^>]*>([^<]*)</a>', 1)) AS href, unnest(regexp_extract_all(html, '<a href="([^"]*)"[^>]*>([^<]*)</a>', 2)) AS anchor FROM pages)"""
TITLE = f"tw AS (SELECT DISTINCT page_id AS dst, unnest({words('h1')}) AS word FROM keys), rare AS (SELECT word FROM tw GROUP BY word HAVING count(*) <= 25), title AS (SELECT DISTINCT r.page_id AS src, dst FROM raw r JOIN rare ON rare.word = lower(anchor) JOIN tw ON tw.word = rare.word WHERE r.page_id <> dst)"
COPY = "lines AS (SELECT DISTINCT doc_id, trim(line) AS line FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS line FROM documents) WHERE length(trim(line)) >= 20), shared_lines AS (SELECT line, count(*) AS n, min(doc_id) AS least FROM lines GROUP BY line HAVING count(*) > 1), copy AS (SELECT a.doc_id AS src, b.doc_id AS dst FROM lines a JOIN shared_lines s USING (line) JOIN lines b USING (line) WHERE s.n <= 50 AND a.doc_id <> b.doc_id UNION SELECT doc_id, least FROM lines JOIN shared_lines USING (line) WHERE n > 50 AND doc_id <> least UNION SELECT least, doc_id FROM lines JOIN shared_lines USING (line) WHERE n > 50 AND doc_id <> least)"
LIFTED = "lifted AS (SELECT DISTINCT a.page_id AS src, b.page_id AS dst FROM copy JOIN keys a ON a.doc_id = copy.src JOIN keys b ON b.doc_id = copy.dst WHERE a.page_id <> b.page_id)"
DIR = r"dir AS (SELECT DISTINCT r.page_id AS src, b.page_id AS dst FROM raw r JOIN keys a ON a.page_id = r.page_id JOIN keys b ON b.host = a.host AND starts_with(b.path, regexp_replace(lower(r.href), '/+$', '') || '/') WHERE r.page_id <> b.page_id)"
WEB = f"{KEYS}, {RAW}, {TITLE}, {COPY}, {LIFTED}, {DIR}, web AS (SELECT * FROM title UNION SELECT * FROM lifted UNION SELECT * FROM dir)"
TRADE = "trade AS (SELECT DISTINCT p_type AS topic, o_custkey AS src, l_partkey AS dst FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN part ON p_partkey = l_partkey)"


def html_text(html: str) -> str:
    x = f"coalesce({html}, '')"
    for p in (*DROPPED, "<[^>]*>"):
        x = f"regexp_replace({x}, '{p}', ' ', 'g')"
    for e, ch in ENTITIES:
        x = f"replace({x}, '{e}', '{ch.replace(chr(39), chr(39) * 2)}')"
    return rf"trim(regexp_replace({x}, '[ \t\r\n]+', ' ', 'g'))"


def anchor_words(anchor: str) -> str:
    x = f"lower(coalesce({anchor}, ''))"
    for p in ANCHOR_PHRASES:
        x = rf"regexp_replace({x}, '(^|[^\p{{L}}]){p}($|[^\p{{L}}])', ' ', 'g')"
    return f"list_filter({words(x)}, lambda y: y NOT IN ({strings(_EVERY)}))"
