"""Loading in bulk: appended batches, files of a bounded number of rows, and compaction."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def bulk_store(df: DataFrame, path: str, batch: int = 100_000, by: list[str] | None = None) -> None:
    """Append df; rows of one partition value meet in few files, of at most `batch` rows each."""
    out = df.repartition(*by) if by else df
    writer = out.write.mode("append").option("maxRecordsPerFile", batch)
    (writer.partitionBy(*by) if by else writer).parquet(path)


def compact(spark: SparkSession, source: str, target: str, rows_per_file: int = 1_000_000) -> None:
    """Rewrite many small files as few large ones."""
    spark.read.parquet(source).repartition(1 + spark.read.parquet(source).count() // rows_per_file).write.parquet(target)


def bucketed(df: DataFrame, table: str, key: str, buckets: int = 64) -> None:
    """A table clustered by a key, so that later joins on it move one side only."""
    df.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).saveAsTable(table)


def files_written(df: DataFrame, path: str, small: int = 40) -> DataFrame:
    """kind, files, rows, seconds of one bulk write against a write in many small files."""
    spark, rows = df.sparkSession, []
    for kind, parts in (("bulk", 1), ("small", small)):
        began = time.time()
        df.repartition(parts).write.parquet(f"{path}/{kind}")
        took = time.time() - began
        back = spark.read.parquet(f"{path}/{kind}")
        rows.append((kind, back.select(F.input_file_name()).distinct().count(), back.count(), round(took, 3)))
    return spark.createDataFrame(rows, "kind string, files long, rows long, seconds double")
