"""A training-data pipeline over `documents`: five stages, each written as Parquet and reread as the next one's input.

Every stage works on all rows of its input and hands on the columns of documents alone, so further columns, whatever their
names, end with the first stage. Null text counts as empty: the classifier scores it like any other text, SimHash gives it
fingerprint zero (one such document of a group stays), it can't be contaminated or hold secrets, and it has no ids. Rows
without a doc_id pass the near-duplicate stage unless their text is contaminated; of rows that repeat a kept doc_id
one stays. An empty table gives an empty table of the same columns. Where no label
can train the classifier (none, null ones, or all of held-out or absent documents), the first stage keeps every document.
"""

from __future__ import annotations

import os
import uuid

from pyspark.sql import functions as F

from topicharvest.llm import quality, secrets, simhash, spm, winnow
from topicharvest.llm.common import read

COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")


def quality_classifier(spark, docs, sf_dir):
    """Documents that the classifier rejects go; it learns from the labels of the input. Without any to learn from, all stay."""
    forest = quality.fit(docs, read(spark, sf_dir, "labels"))
    if not len(forest.feature):
        return docs.select(*COLUMNS)
    return quality.scored(docs, forest, carry=COLUMNS).where(quality.predicted() == 1).select(*COLUMNS)


def near_duplicates(spark, docs, sf_dir):
    """One document of each SimHash component stays, that of the smallest id."""
    return simhash.keep_one(docs, simhash.groups(docs)).select(*COLUMNS)


def decontamination(spark, docs, sf_dir):
    """Documents that hold benchmark passages to the contract's degree go."""
    return winnow.clean(docs, read(spark, sf_dir, "benchmark")).select(*COLUMNS)


def secret_scan(spark, docs, sf_dir):
    """Every document stays; the spans found are masked and n_chars follows."""
    masked = secrets.redact(docs, secrets.scan(docs))
    return masked.withColumn("n_chars", F.when(F.col("text").isNull(), F.col("n_chars")).otherwise(F.length("text").cast("long"))).select(*COLUMNS)


def sentencepiece_ids(spark, docs, sf_dir):
    """doc_id, lang, source, n_chars, n_ids, ids, round_trip of every document."""
    return spm.encoded(docs.drop("n_chars"), carry=("lang", "source")).select("doc_id", "lang", "source", "n_chars", "n_ids", "ids", "round_trip")


STAGES = [
    ("quality classifier", quality_classifier),
    ("simhash near-dedup", near_duplicates),
    ("benchmark decontamination", decontamination),
    ("secret scans", secret_scan),
    ("sentencepiece", sentencepiece_ids),
]

#: The classifier and the piece search are beyond SQL; tests compare the stages with plain versions.
ORACLE_SQL = None


def run(spark, sf_dir):
    """The rows of the last stage over documents. What lies between stages goes to the shared checkpoint folder."""
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if named is None:
        import tempfile

        named = tempfile.mkdtemp(prefix="pipeline-")
    at = os.path.join(named, f"pipeline-{uuid.uuid4().hex}")
    docs = read(spark, sf_dir, "documents")
    for i, (_, stage) in enumerate(STAGES):
        stage(spark, docs, sf_dir).write.parquet(f"{at}/{i}")
        docs = spark.read.parquet(f"{at}/{i}")
    return docs
