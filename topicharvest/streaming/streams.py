"""Streaming forms of the crawl log: windows, late rows, duplicates, joins, host states, look-ups, bulk loading.

Every stream reads files with a declared schema and stops when it has read them all; what it made is read back as a table.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..session import shared_folder

c = F.col
LOG = "event_id long, us long, host long, ok boolean"


def staged(parts: list[DataFrame], name: str) -> tuple[str, str]:
    """(folder, schema): the parts written one after another as files of one stream."""
    spark = parts[0].sparkSession
    at = shared_folder(spark, f"stream-{name}")
    for p in parts:
        p.coalesce(1).write.mode("append").parquet(at)
    return at, parts[0].schema.simpleString()[len("struct<") : -1]


def source(spark: SparkSession, at: str, schema, files: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files).parquet(at)


def restarted(parts: list[DataFrame], name: str, mode: str, build: Callable[[DataFrame], DataFrame]) -> DataFrame:
    """Each part arrives after the query over the parts before it has ended; the query is started again from its checkpoint."""
    spark, schema = parts[0].sparkSession, parts[0].schema
    at, folders = shared_folder(spark, f"stream-{name}"), (shared_folder(spark, f"out-{name}"), shared_folder(spark, f"check-{name}"))
    for p in parts:
        p.coalesce(1).write.mode("append").parquet(at)
        out = finished(build(source(spark, at, schema)), name, mode, None, folders)
    return out


def finished(stream: DataFrame, name: str, mode: str, latest: tuple[list[str], str] | None = None, folders: tuple[str, str] | None = None) -> DataFrame:
    """Runs `stream` over all files there are. complete: the last result; append: all rows; update: of each key the last row.

    latest: (key columns, column that grows) for update mode.
    """
    spark = stream.sparkSession
    at, check = folders or (shared_folder(spark, f"out-{name}"), shared_folder(spark, f"check-{name}"))

    def keep(df: DataFrame, batch: int) -> None:
        df.withColumn("batch", F.lit(batch)).write.mode("overwrite").parquet(f"{at}/step={batch}")

    q = stream.writeStream.outputMode(mode).foreachBatch(keep).option("checkpointLocation", check).trigger(availableNow=True).start()
    q.awaitTermination()
    out = spark.read.parquet(at).drop("step")
    if mode == "complete":
        last = out.agg(F.max("batch")).first()[0]
        return out.where(c("batch") == last).drop("batch")
    if mode == "update" and latest is not None:
        keys, grows = latest
        rest = [x for x in out.columns if x not in (*keys, "batch")]
        return out.groupBy(*keys).agg(F.max_by(F.struct(*rest), F.struct("batch", grows)).alias("x")).select(*keys, "x.*")
    return out.drop("batch")


def host_states_stream(log: DataFrame, max_retry: int = 3) -> DataFrame:
    """host, state, failures, attempts after each batch: slow on a failure, ok on a success, bad for good after max_retry in a row."""

    def run(key, pdfs: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        failures, bad, n = state.get if state.exists else (0, False, 0)
        for pdf in [pd.concat(list(pdfs)).sort_values(["us", "event_id"])]:
            for ok in pdf.ok:
                failures = 0 if ok else failures + 1
                bad = bad or failures >= max_retry
            n += len(pdf)
        state.update((failures, bad, n))
        yield pd.DataFrame({"host": [key[0]], "state": ["bad" if bad else "slow" if failures else "ok"], "failures": [failures], "attempts": [n]})

    return log.groupBy("host").applyInPandasWithState(run, "host long, state string, failures long, attempts long", "failures long, bad boolean, n long", "update", GroupStateTimeout.NoTimeout)


def dns_cache_stream(log: DataFrame, ttl_us: int) -> DataFrame:
    """event_id, host, outcome of each look-up as it arrives; the state of a host is when it was last used."""

    def run(key, pdfs: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        last = state.get[0] if state.exists else None
        pdf = pd.concat(list(pdfs)).sort_values(["us", "event_id"])
        out = []
        for us in pdf.us.tolist():
            out.append("miss" if last is None else "expired" if us - last > ttl_us else "hit")
            last = us
        state.update((last,))
        yield pd.DataFrame({"event_id": pdf.event_id.to_numpy(), "host": key[0], "outcome": out})

    return log.groupBy("host").applyInPandasWithState(run, "event_id long, host long, outcome string", "last long", "append", GroupStateTimeout.NoTimeout)


def dns_cache_evicting(log: DataFrame, ttl_us: int, delay: str = "1 hour") -> DataFrame:
    """event_id, host, outcome (hit or miss) of each look-up; a host's state goes once the watermark has passed its time to live, so
    what is held follows the hosts of one such span and not all hosts there ever were."""

    def run(key, pdfs: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        last = state.get[0] if state.exists else None
        pdf = pd.concat(list(pdfs)).sort_values(["us", "event_id"])
        out = []
        for us in pdf.us.tolist():
            out.append("hit" if last is not None and us - last <= ttl_us else "miss")
            last = us
        state.update((last,))
        state.setTimeoutTimestamp(max((last + ttl_us) // 1000 + 1, state.getCurrentWatermarkMs() + 1))
        yield pd.DataFrame({"event_id": pdf.event_id.to_numpy(), "host": key[0], "outcome": out})

    timed = log.withColumn("at", F.timestamp_micros("us")).withWatermark("at", delay)
    return timed.groupBy("host").applyInPandasWithState(run, "event_id long, host long, outcome string", "last long", "append", GroupStateTimeout.EventTimeTimeout)


def classify_on_arrival(pages: DataFrame, keys: Callable[[DataFrame], DataFrame], static: DataFrame, on: str) -> DataFrame:
    """Arriving pages joined with a static table (a model, classes) of a checked size."""
    from ..session import small

    return keys(pages).join(small(static), on)
