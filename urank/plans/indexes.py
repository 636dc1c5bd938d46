"""Indexes that queries share: made on first use in the shared checkpoint folder, once for each data set and session."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from urank.operators import store
from urank.sources import fixtures
from urank.sources.io import scratch

_made: dict[tuple, store.RankIndex] = {}


def indexed(spark: SparkSession, key: tuple, make: Callable[[], DataFrame], fanout: int = 8, samples: int = 0) -> store.RankIndex:
    """The index of the instances that ``make`` gives; ``key`` names them.  Made anew if its files are gone.

    Its pyramid and its worlds are made when a query first reads them.
    """
    key = (spark.sparkContext.applicationId, *key, fanout, samples)
    if key not in _made or not _exists(spark, f"{_made[key].path}/meta"):
        _made[key] = store.build(make(), scratch(spark, "index"), fanout, samples, whole=False)
    return _made[key]


def _exists(spark: SparkSession, path: str) -> bool:
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    return at.getFileSystem(spark._jsc.hadoopConfiguration()).exists(at)


def compact(spark: SparkSession, folder: str) -> store.RankIndex:
    """The index of the compact fixture, with 200 worlds."""
    return indexed(spark, ("compact", folder), lambda: fixtures.compact(spark, folder), 8, 200)
