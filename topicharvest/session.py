"""Reading tables and cutting lineage with the session as it is given; nothing here changes its settings."""

from __future__ import annotations

import os
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .schemas import TABLES

#: A side is broadcast only if it is known to be no larger than this.
BROADCAST_ROWS = 200_000
#: The same for rows of a key and a number or two.
BROADCAST_KEYS = 1_000_000


def load(spark: SparkSession, folder: str, name: str) -> DataFrame:
    """A Parquet table; a name outside the schema module is refused."""
    if name not in TABLES:
        raise KeyError(name)
    return spark.read.parquet(f"{folder}/{name}.parquet")


def shared_folder(spark: SparkSession, name: str) -> str:
    """A new folder that executors and driver share: under spark.checkpoint.dir, or a temporary one where that is unset."""
    root = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir() or tempfile.mkdtemp(prefix="harvest-")
    return os.path.join(root, f"{name}-{uuid.uuid4().hex}")


def cut(df: DataFrame) -> DataFrame:
    """Write df to the shared checkpoint folder; what follows starts from there, also after executors are lost."""
    sc = df.sparkSession.sparkContext
    if sc.getCheckpointDir() is None:
        sc.setCheckpointDir(df.sparkSession.conf.get("spark.checkpoint.dir", None) or tempfile.mkdtemp(prefix="checkpoints-"))
    return df.checkpoint()


def kept(df: DataFrame) -> DataFrame:
    """Like `cut`, for tables as large as the corpus: compressed columns in the shared folder, a small part of the size of a checkpoint's rows."""
    at = shared_folder(df.sparkSession, "kept")
    df.write.parquet(at)
    return df.sparkSession.read.schema(df.schema).parquet(at)


def small(df: DataFrame, bound: int = BROADCAST_ROWS) -> DataFrame:
    """df marked for broadcast if a count says that it has at most `bound` rows, else df as it is (a shuffled join)."""
    return F.broadcast(df) if df.limit(bound + 1).count() <= bound else df
