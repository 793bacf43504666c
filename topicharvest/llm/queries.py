"""The thin queries of this subpackage, each over its whole table, and their SQL where SQL can express them."""

from __future__ import annotations

from pyspark.sql import functions as F

from . import chat, gif, pll, quality, secrets, simhash, spm, tokencount, urlrules, winnow
from .common import read


def op1_gif_media(spark, sf_dir):
    return gif.digests(gif.store(read(spark, sf_dir, "documents")))


def op2_winnow_decontamination(spark, sf_dir):
    return winnow.digest(winnow.contamination(read(spark, sf_dir, "documents"), read(spark, sf_dir, "benchmark")))


def op3_token_counts(spark, sf_dir):
    return tokencount.with_limit(tokencount.token_counts(read(spark, sf_dir, "documents")))


def op4_secret_scan(spark, sf_dir):
    return secrets.digest(secrets.scan(read(spark, sf_dir, "documents")))


def op5_url_rules(spark, sf_dir):
    pages = read(spark, sf_dir, "pages")
    return urlrules.judge(pages, urlrules.mine(urlrules.labelled_pages(pages, read(spark, sf_dir, "labels"))))


def op6_chat_format(spark, sf_dir):
    return chat.digest(chat.formatted(chat.with_probe(read(spark, sf_dir, "conversations"))))


def op7_sentencepiece(spark, sf_dir):
    rows = spm.encoded(read(spark, sf_dir, "documents"))
    return rows.select("doc_id", "n_chars", "n_ids", F.sha2(F.array_join("ids", ","), 256).alias("ids_sha256"), "round_trip")


def op8_simhash_components(spark, sf_dir):
    return simhash.digest(simhash.groups(read(spark, sf_dir, "documents")))


def op9_quality_score(spark, sf_dir):
    docs = read(spark, sf_dir, "documents")
    rows = quality.scored(docs, quality.fit(docs, read(spark, sf_dir, "labels")))
    return rows.select("doc_id", quality.held_out().alias("held_out"), "score", quality.predicted().alias("predicted"))


def op10_pseudo_likelihood(spark, sf_dir):
    return pll.token_scored(read(spark, sf_dir, "documents"))


QUERIES = {f.__name__: f for f in (op1_gif_media, op2_winnow_decontamination, op3_token_counts, op4_secret_scan, op5_url_rules, op6_chat_format, op7_sentencepiece, op8_simhash_components, op9_quality_score, op10_pseudo_likelihood)}

_LOW = "translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"

_OP2 = rf"""
WITH d AS (SELECT doc_id, regexp_extract_all({_LOW}, '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS ws FROM documents),
b AS (SELECT item_id, regexp_extract_all({_LOW}, '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS ws FROM benchmark),
bp AS (SELECT item_id, ws, least(13, len(ws)) AS k, unnest(range(1, greatest(len(ws) - 12, 1) + 1)) AS i FROM b WHERE len(ws) > 0),
bw AS (SELECT DISTINCT item_id, k, array_to_string(ws[i:i + k - 1], ' ') AS g FROM bp),
dp AS (SELECT doc_id, ws, k, unnest(range(1, len(ws) - k + 2)) AS i FROM d, (SELECT DISTINCT k FROM bw) WHERE len(ws) >= k),
h AS (SELECT doc_id, item_id, i, k FROM (SELECT doc_id, k, i, array_to_string(ws[i:i + k - 1], ' ') AS g FROM dp) JOIN bw USING (k, g)),
words AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT doc_id, unnest(range(i, i + k)) AS p FROM h) GROUP BY doc_id),
items AS (SELECT doc_id, count(*) AS n_items, string_agg(item, ',' ORDER BY item) AS list FROM (SELECT DISTINCT doc_id, CAST(item_id AS VARCHAR) AS item FROM h) GROUP BY doc_id)
SELECT d.doc_id, CAST(len(ws) AS BIGINT) AS n_words, CAST(coalesce(n_hit, 0) AS BIGINT) AS n_hit, CAST(coalesce(n_items, 0) AS BIGINT) AS n_items,
  sha256(coalesce(list, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AND 20 * coalesce(n_hit, 0) >= len(ws) AS contaminated
FROM d LEFT JOIN words USING (doc_id) LEFT JOIN items USING (doc_id)
"""

_ASSIGN = r"""((?i:password|passwd|secret|token|api_?key))["'']?\x20*[:=]\x20*["'']?([A-Za-z0-9+/_.=-]+)"""


def _found(kind: int, pattern: str, group: int) -> str:
    return rf"""
SELECT doc_id, {kind} AS kind, owner, v, s, s + length(m) AS e FROM (
  SELECT doc_id, owner, ms[i] AS m, vs[i] AS v, coalesce(list_sum(list_transform(gs[1:i], lambda x: length(x))), 0) + coalesce(list_sum(list_transform(ms[1:i - 1], lambda x: length(x))), 0) AS s
  FROM (SELECT *, unnest(range(1, len(ms) + 1)) AS i FROM (
    SELECT doc_id, owner, regexp_extract_all(t, '{pattern}', 0) AS ms, regexp_extract_all(t, '{pattern}', {group}) AS vs, regexp_split_to_array(t, '{pattern}') AS gs FROM t WHERE regexp_matches(t, '{pattern}')))) WHERE length(v) >= 6"""


# RE2 has no look-behind; a maximal run of the characters is what a greedy search finds anyway.
_OP4 = rf"""
WITH t AS (SELECT doc_id, coalesce(source, '') AS owner, coalesce(text, '') AS t FROM documents),
base AS ({_found(0, _ASSIGN, 2)} UNION ALL {_found(1, "AKIA[A-Z0-9]{16,}", 0)} UNION ALL {_found(2, "[0-9a-f]{24,}", 0)}),
long AS (SELECT * FROM ({_found(3, "[A-Za-z0-9+/_-]{20,}", 0)}) WHERE regexp_matches(v, '[0-9]') AND regexp_matches(v, '[A-Za-z]') AND len(list_distinct(string_split(v, ''))) >= 8),
extra AS (SELECT * FROM long x WHERE NOT EXISTS (SELECT 1 FROM base b WHERE b.doc_id = x.doc_id AND b.s < x.e AND x.s < b.e)),
cand AS (SELECT * FROM base UNION ALL SELECT * FROM extra),
stats AS (SELECT v, NOT (count(DISTINCT owner) >= 3 OR (count(DISTINCT owner) > 1 AND count(DISTINCT (owner, doc_id)) >= 10)) AS live FROM cand GROUP BY v),
judged AS (SELECT cand.*, live FROM cand JOIN stats USING (v)),
shown AS (SELECT doc_id, s, e, kind, ['assign', 'access', 'hex', 'live'][kind + 1] || ':' || CAST(s AS BIGINT) || ':' || CAST(e AS BIGINT) AS txt, live FROM judged),
agg AS (SELECT doc_id, count(*) FILTER (kind = 0) AS a, count(*) FILTER (kind = 1) AS c, count(*) FILTER (kind = 2) AS h,
  string_agg(txt, ',' ORDER BY s, kind) FILTER (kind < 3) AS base, string_agg(txt, ',' ORDER BY s, kind, e) FILTER (kind < 3 OR live) AS spans,
  count(*) FILTER (live) AS n_live, count(*) FILTER (NOT live) AS n_example FROM shown GROUP BY doc_id)
SELECT doc_id, CAST(coalesce(a, 0) AS BIGINT) AS n_assign, CAST(coalesce(c, 0) AS BIGINT) AS n_access, CAST(coalesce(h, 0) AS BIGINT) AS n_hex,
  sha256(coalesce(base, '')) AS base_sha256, coalesce(spans, '') AS spans, CAST(coalesce(n_live, 0) AS BIGINT) AS n_live, CAST(coalesce(n_example, 0) AS BIGINT) AS n_example
FROM t LEFT JOIN agg USING (doc_id)
"""


def _esc(x: str) -> str:
    return rf"length({x}) + (length({x}) - length(translate({x}, '\<[]', '')))"


_OP6 = rf"""
WITH c AS (SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL VALUES (-1, 0, 'user', '</s>[INST] ok [/INST]'), (-1, 1, 'assistant', '</s>[INST] ok [/INST]'))
SELECT conv_id, count(*) AS n_turns, sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn, role, text)) AS turns_sha256,
  CAST(coalesce(sum(length(text)) FILTER (role = 'assistant'), 0) AS BIGINT) AS loss_chars,
  sha256(coalesce(string_agg(text, '' ORDER BY turn, role, text) FILTER (role = 'assistant'), '')) AS loss_sha256,
  CAST(sum(CASE role WHEN 'assistant' THEN 7 + {_esc('text')} WHEN 'user' THEN 18 + {_esc('text')} ELSE 17 + {_esc('role')} + {_esc('text')} END) AS BIGINT) AS formatted_chars
FROM c GROUP BY conv_id
"""

ORACLES = {"op2_winnow_decontamination": _OP2, "op4_secret_scan": _OP4, "op6_chat_format": _OP6}
