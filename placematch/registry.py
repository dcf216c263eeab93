"""Registered queries and their DuckDB SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def query(sql: str | None = None, name: str | None = None):
    def add(f):
        key = name or f.__name__
        QUERIES[key] = f
        if sql is not None:
            ORACLES[key] = sql.strip()
        return f

    return add


_FITTED: dict[tuple, object] = {}


def state(spark: SparkSession, folder: str) -> tuple:
    """Names, sizes and times of the files of a folder, so that what was learned from a table that changed is not used."""
    path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(folder)
    system = path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
    return tuple(sorted((x.getPath().getName(), x.getLen(), x.getModificationTime()) for x in system.listStatus(path))) if system.exists(path) else ()


def once(spark: SparkSession, key: tuple, make: Callable[[], object]):
    """What make() gives, made once for a session, key (an input folder first) and state of that folder: models are tables
    in the shared folder."""
    key = (spark.sparkContext.applicationId, *key, state(spark, key[0]))
    if key not in _FITTED:
        _FITTED[key] = make()
    return _FITTED[key]


def forget() -> None:
    """Drops remembered models, so that the next query fits anew."""
    _FITTED.clear()
