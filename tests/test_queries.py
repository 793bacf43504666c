"""Every query with SQL against DuckDB on the smallest tables, and what the main plans look like."""

import datetime
import decimal

import duckdb
import pytest
from pyspark.sql import functions as F

from topicharvest.plans import registry
from topicharvest.plans.registry import Tables
from topicharvest.schemas import TABLES

ORACLES = registry.oracles()


@pytest.fixture(scope="module")
def duck(small):
    con = duckdb.connect()
    con.execute("SET timezone = 'UTC'")
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{small}/{t}.parquet'")
    return con


def plain(v):
    if isinstance(v, bool) or v is None:
        return v
    if isinstance(v, (int, float, decimal.Decimal)):
        v = float(v)
        return None if v != v else round(v, 5) + 0.0
    if isinstance(v, datetime.datetime):
        return v.replace(tzinfo=None)
    return v


@pytest.mark.parametrize("name", sorted(ORACLES))
def test_equals_sql(spark, duck, small, name):
    df = registry.queries()[name](spark, small)
    r = duck.execute(ORACLES[name])
    names = [d[0] for d in r.description]
    assert sorted(df.columns) == sorted(names)
    order = sorted(names)
    mine = sorted(([plain(x[c]) for c in order] for x in df.collect()), key=repr)
    theirs = sorted(([plain(x[names.index(c)]) for c in order] for x in r.fetchall()), key=repr)
    assert mine == theirs


def plan(df):
    return df._jdf.queryExecution().toString()


def test_filters_reach_the_scan(spark, small):
    p = plan(registry.queries()["op_scan_prune"](spark, small))
    assert "GreaterThan(o_totalprice" in p and "ReadSchema: struct<o_orderkey:bigint,o_custkey:bigint,o_orderstatus:string,o_totalprice:double>" in p


def test_no_python_and_no_product_in_native_queries(spark, small):
    for name in ("term_freq", "mi_weights", "select_features", "graph_web", "sharp_focus", "cap_queues", "host_states", "dns_cache", "op_join_range"):
        p = plan(registry.queries()[name](spark, small)).split("== Physical Plan ==")[-1]
        assert "CartesianProduct" not in p and "ArrowEvalPython" not in p and "MapInArrow" not in p, name


def test_top_k_is_cut_before_the_shuffle(spark, small):
    t = Tables(spark, small)
    from pyspark.sql import Window as W

    w = W.partitionBy("p_type").orderBy("p_partkey")
    assert "WindowGroupLimit" in plan(t("part").withColumn("r", F.row_number().over(w)).where("r <= 5"))


def test_unknown_tables_are_refused(spark, small):
    with pytest.raises(KeyError):
        Tables(spark, small)("nothing")


def test_reach_regression(spark):
    """Counts of pages visited and German pages found by tunnel length on the middle tables."""
    got = {r.tunnel_max: (r.visited, r.german) for r in registry.queries()["workload_tunnels"](spark, "/root/testdata/sf0.01").collect()}
    assert got == {0: (91, 11), 1: (213, 31), 2: (214, 31)}
