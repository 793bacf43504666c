"""Ranks over a whole table without bringing it into one task."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..session import cut

c = F.col


def global_rank(df: DataFrame, order: list[Column], name: str = "rank") -> DataFrame:
    """df with the position of each row in `order` (a total order), from 1.

    Rows are dealt out by ranges of the order, numbered inside each range, and each range adds how many rows lie before it.
    The ranges are written once, since a second deal could cut them elsewhere; their sizes are as many rows as partitions.
    """
    n = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    dealt = cut(df.repartitionByRange(n, *order).withColumn("__range", F.spark_partition_id()))
    sizes = dealt.groupBy("__range").agg(F.count(F.lit(1)).alias("__n"))
    before = sizes.select("__range", (F.sum("__n").over(W.orderBy("__range").rowsBetween(W.unboundedPreceding, 0)) - c("__n")).alias("__before"))
    local = dealt.withColumn("__local", F.row_number().over(W.partitionBy("__range").orderBy(*order)))
    return local.join(F.broadcast(before), "__range").withColumn(name, (c("__local") + c("__before")).cast("long")).drop("__range", "__local", "__before")
