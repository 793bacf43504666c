"""Nulls, empty and very long texts, repeated rows, empty tables and clashing columns, as the docstrings define them."""

import os

import pytest
from pyspark.sql import functions as F

from topicharvest.llm import common, pll, quality, simhash, tokencount, urlrules

CLASHES = ("fp", "score", "predicted", "quality", "toxic", "component_id", "n", "word", "ids", "n_ids", "n_tokens", "n_bytes", "mean_score", "held_out", "count", "salt")
COLUMNS = "doc_id long, text string, lang string, source string, n_chars long"
LONG = "one long text of many words " * 8000


def clashing(docs, but=()):
    return docs.withColumns({n: F.lit("clash") for n in CLASHES if n not in but})


@pytest.fixture(scope="module")
def odd(spark):
    rows = [(1, None), (2, ""), (3, "a plain text of a few words"), (3, "a plain text of a few words"), (None, "a text without a key"), (4, LONG), (5, " \n"), (6, "token = hunter2hunter2")]
    return spark.createDataFrame([(i, t, None if i == 3 else "en", None if i == 4 else "web", None if t is None else len(t)) for i, t in rows], COLUMNS)


def as_set(df, *names):
    return sorted((tuple(r[n] for n in names) for r in df.collect()), key=repr)


# ---- token counts


def test_token_counts_of_odd_rows(odd):
    tok = tokencount.tokenizer(tokencount.VOCABULARY)
    assert len(LONG) > tokencount.CHUNK
    want = sorted(((r.doc_id, len((r.text or "").encode()), len(tok.encode(r.text or "", add_special_tokens=False).ids)) for r in odd.collect()), key=repr)
    got = tokencount.with_limit(tokencount.token_counts(clashing(odd)))
    assert as_set(got, "doc_id", "n_bytes", "n_tokens") == want and got.columns == ["doc_id", "n_bytes", "n_tokens", "over_limit"]
    assert tokencount.token_counts(odd.where("false")).count() == 0


# ---- URL rules


def test_urls_of_odd_rows(spark):
    urls = [(1, "http://a.net/x"), (1, "http://a.net/x"), (2, None), (None, "http://h/en/7"), (3, "http://h/en/8"), (4, "http://h/" + "a/" * 5000)]
    pages = spark.createDataFrame(urls, "page_id long, url string").withColumns({n: F.lit("clash") for n in ("html", "rule", "verdict", "items", "bad", "quality", "doc_id", "mined")})
    labels = spark.createDataFrame([(7, None, 1), (None, 0, 1), (8, 0, None)], "doc_id long, quality int, toxic int")
    got = urlrules.judge(pages, urlrules.mine(urlrules.labelled_pages(pages, labels)))
    assert sorted((-1 if r.page_id is None else r.page_id, r.rule, r.verdict) for r in got.select("page_id", F.coalesce("rule", F.lit("")).alias("rule"), "verdict").collect()) == [
        (-1, "", "allow"), (1, "net/", "block"), (1, "net/", "block"), (2, "", "allow"), (3, "", "allow"), (4, "", "allow")]
    none, unlabelled = pages.where("false"), labels.where("false")
    assert urlrules.judge(none, urlrules.mine(urlrules.labelled_pages(none, labels))).count() == 0
    assert urlrules.judge(pages, urlrules.mine(urlrules.labelled_pages(pages, unlabelled))).count() == len(urls)


# ---- quality


def test_quality_of_odd_rows(spark, odd):
    labels = spark.createDataFrame([(i, i % 2, None) for i in range(1, 7)] + [(3, None, 1), (None, 1, 1)], "doc_id long, quality int, toxic int").withColumns({"text": F.lit("x"), "score": F.lit(1.0)})
    forest = quality.fit(clashing(odd), labels)
    plain, other = quality.scored(odd, forest), quality.scored(clashing(odd), forest)
    assert as_set(plain, "doc_id", "score") == as_set(other, "doc_id", "score") and plain.count() == odd.count()
    scores = {r.doc_id: r.score for r in plain.collect()}
    assert scores[1] == scores[2]  # null counts as empty
    none = quality.fit(odd.where("false"), labels)
    assert quality.scored(odd.where("false"), none).count() == 0 and {r.score for r in quality.scored(odd, none).collect()} == {0.5}


# ---- pseudo-likelihood


def test_pseudo_likelihood_of_odd_rows(odd):
    names = ("doc_id", "n_tokens", "score", "mean_score")
    first, again = (as_set(pll.token_scored(x).select("doc_id", "n_tokens", F.round("score", 3).alias("score"), F.round("mean_score", 6).alias("mean_score")), *names) for x in (odd, clashing(odd)))
    assert len(first) == odd.count() and first == again
    rows = {r[0]: r for r in first}
    assert rows[1][1] == rows[2][1] == rows[5][1] == 0 and first.count(rows[3]) == 2 and rows[4][1] == 48_000


# ---- the pipeline


def stored(folder, **tables):
    for name, df in tables.items():
        df.write.parquet(os.path.join(folder, f"{name}.parquet"))
    return str(folder)


def test_pipeline_of_odd_rows(spark, small, odd, tmp_path):
    import corpus_pipeline as p

    docs = common.read(spark, small, "documents").select("doc_id", "text", "lang", "source", F.col("n_chars").cast("long")).where("doc_id >= 20").unionByName(odd)
    labels, benchmark = common.read(spark, small, "labels"), common.read(spark, small, "benchmark")
    at = stored(tmp_path, documents=clashing(docs), labels=labels, benchmark=benchmark.unionByName(spark.createDataFrame([(None, "a b"), (901, None), (902, "")], benchmark.schema)))
    now, kept = common.read(spark, at, "documents"), []
    for i, (_, stage) in enumerate(p.STAGES):
        stage(spark, now, at).write.parquet(f"{at}/stage{i}")
        now = spark.read.parquet(f"{at}/stage{i}")
        kept.append(now)
    assert all(set(x.columns) == set(p.COLUMNS) for x in kept[:4])
    good = quality.scored(docs, quality.fit(docs, labels), carry=("text",)).where(quality.predicted() == 1)
    assert as_set(kept[0], "doc_id", "text") == as_set(good, "doc_id", "text")
    groups = {(r.doc_id, r.component_id) for r in simhash.groups(kept[0]).collect()}
    left = [r.doc_id for r in kept[1].collect()]
    assert {i for i in left if i is not None} == {g for i, g in groups if i is not None} and len({i for i in left if i is not None}) == len([i for i in left if i is not None])
    assert as_set(kept[3], "doc_id") == as_set(kept[2], "doc_id") == as_set(kept[4], "doc_id") and all(r.round_trip for r in kept[4].select("round_trip").collect())


def test_later_stages_of_odd_rows(spark, small, odd):
    """Without the classifier, which would reject most of these rows."""
    import corpus_pipeline as p

    unique = p.near_duplicates(spark, odd, small)
    assert as_set(unique, "doc_id") == sorted([(1,), (3,), (4,), (6,), (None,)], key=repr)  # null, empty and blank texts are one group
    clean = p.decontamination(spark, unique, small)
    assert as_set(clean, "doc_id") == as_set(unique, "doc_id")
    masked = {r.doc_id: r for r in p.secret_scan(spark, clean, small).collect()}
    assert masked[1].text is None and masked[6].text == "[SECRET]" and masked[6].n_chars == 8 and masked[4].text == LONG and masked[4].source is None
    pieces = {r.doc_id: r for r in p.sentencepiece_ids(spark, clean, small).collect()}
    assert pieces[1].n_ids == 0 and pieces[1].ids == [] and all(r.round_trip for r in pieces.values())


@pytest.mark.parametrize("empty", ["documents", "labels and benchmark"])
def test_pipeline_of_empty_tables(spark, odd, tmp_path, empty):
    import corpus_pipeline as p

    labels = spark.createDataFrame([(1, 1, 0)], "doc_id long, quality int, toxic int")
    benchmark = spark.createDataFrame([(1, "some words of an item")], "item_id long, text string")
    if empty == "documents":
        at = stored(tmp_path, documents=odd.where("false"), labels=labels, benchmark=benchmark)
        assert p.run(spark, at).count() == 0
    else:
        at = stored(tmp_path, documents=odd, labels=labels.where("false"), benchmark=benchmark.where("false"))
        assert as_set(p.run(spark, at), "doc_id") == sorted([(1,), (3,), (4,), (6,), (None,)], key=repr)
