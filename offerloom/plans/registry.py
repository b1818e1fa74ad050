"""Named queries with their SQL twins."""

from __future__ import annotations

import functools
import os
from collections.abc import Callable
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}
ROOT = str(Path(__file__).resolve().parents[2])


def ready(spark: SparkSession) -> None:
    """Lets Python workers import this package where the driver found it."""
    env = spark.sparkContext.environment
    if ROOT not in env.get("PYTHONPATH", "").split(os.pathsep):
        env["PYTHONPATH"] = os.pathsep.join(x for x in (env.get("PYTHONPATH"), ROOT) if x)


def query(sql: str | None = None, name: str | None = None):
    """Registers a query under its function's name."""

    def add(f):
        n = name or f.__name__

        @functools.wraps(f)
        def run(spark: SparkSession, sf_dir: str) -> DataFrame:
            ready(spark)
            return f(spark, sf_dir)

        QUERIES[n] = run
        if sql:
            SQL[n] = " ".join(sql.split("\n")).strip()
        return run

    return add


class Tables:
    """Tables of one folder as attributes."""

    def __init__(self, spark: SparkSession, sf_dir: str):
        self._spark, self._dir = spark, sf_dir

    def __getattr__(self, name: str) -> DataFrame:
        return self._spark.read.parquet(f"{self._dir}/{name}.parquet")


def over(**plans) -> None:
    """Registers ``name=(function of Tables, SQL)``."""
    for name, (f, sql) in plans.items():
        query(sql, name)(lambda spark, sf_dir, f=f: f(Tables(spark, sf_dir)))
