"""Flat, fixed schemas of the tables; streams and text formats are read with these, never inferred."""

from __future__ import annotations

TABLES: dict[str, str] = {
    "region": "r_regionkey int, r_name string",
    "nation": "n_nationkey int, n_name string, n_regionkey int",
    "customer": "c_custkey long, c_name string, c_nationkey int, c_acctbal double, c_mktsegment string",
    "supplier": "s_suppkey long, s_name string, s_nationkey int, s_acctbal double",
    "part": "p_partkey long, p_name string, p_brand string, p_type string, p_size int, p_retailprice double",
    "orders": "o_orderkey long, o_custkey long, o_orderstatus string, o_totalprice double, o_orderdate timestamp, o_orderpriority string",
    "lineitem": "l_orderkey long, l_partkey long, l_suppkey long, l_linenumber int, l_quantity double, l_extendedprice double, l_discount double, l_tax double, l_returnflag string, l_linestatus string, l_shipdate timestamp",
    "events": "event_id long, ts timestamp, user_id long, event_type string, value double, props string",
    "documents": "doc_id long, text string, lang string, source string, n_chars long",
    "embeddings": "vec_id long, embedding array<float>, label int",
    "pages": "page_id long, url string, html string",
    "benchmark": "item_id long, text string",
    "labels": "doc_id long, quality int, toxic int",
    "conversations": "conv_id long, turn long, role string, text string",
}

# State and result tables of a crawl.
POSTINGS = "doc_id long, term string, tf long"
TOPICS = "topic string, parent string, level int, is_others boolean"
TRAINING = "epoch int, topic string, doc_id long, origin string"
MODEL = "topic string, space string, feature string, w double"
MODEL_META = "topic string, space string, b double, norm_w double, err_xa double, prec_xa double, rec_xa double, n_pos long, n_neg long, epochs int"
ASSIGNED = "doc_id long, topic string, confidence double, level int"
LINKS = "src long, dst long"
FRONTIER = "topic string, node long, priority double, depth int, tunnel int, src long"
VISITED = "url_hash long, host_key string, path string, n_bytes long, round int"
HOST_STATE = "host long, state string, failures int, last_ts timestamp"
