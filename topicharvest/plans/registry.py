"""All queries of the library and their SQL, by name.

A query is a function of `Tables`; `query(name, sql)` registers it together with the SQL that says the same to another engine.
"""

from __future__ import annotations

import importlib
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from ..session import load

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}
_MODULES = ("relational", "analysis", "classification", "linkage", "crawling", "retrieval", "measures", "streams", "workloads")


class Tables:
    """t("name") reads a table of one folder."""

    def __init__(self, spark: SparkSession, folder: str):
        self.spark, self.folder = spark, folder

    def __call__(self, name: str) -> DataFrame:
        return load(self.spark, self.folder, name)


def query(name: str, sql: str | None = None):
    def keep(f: Callable[[Tables], DataFrame]):
        if name in QUERIES:
            raise ValueError(f"two queries named {name}")
        QUERIES[name] = lambda spark, folder: f(Tables(spark, folder))
        if sql is not None:
            ORACLES[name] = sql
        return f

    return keep


def _all() -> None:
    for m in _MODULES:
        importlib.import_module(f"{__package__}.{m}")


def queries() -> dict:
    _all()
    return dict(QUERIES)


def oracles() -> dict:
    _all()
    return dict(ORACLES)
