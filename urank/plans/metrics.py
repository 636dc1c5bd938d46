"""Measures of answers and of runs."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F


def precision_at_k(found: DataFrame, exact: DataFrame) -> DataFrame:
    """Share of the found that is right: query_id, precision."""
    ids = ["query_id", "object_id"]
    hits = found.select(*ids).join(exact.select(*ids), ids, "left_semi").groupBy("query_id").agg(F.count("*").alias("hits"))
    n = found.groupBy("query_id").agg(F.count("*").alias("n"))
    return n.join(hits, "query_id", "left").select("query_id", (F.coalesce("hits", F.lit(0)) / F.col("n")).alias("precision"))


def recall_at_k(found: DataFrame, exact: DataFrame) -> DataFrame:
    """Share of the right that is found: query_id, recall."""
    return precision_at_k(exact, found).withColumnRenamed("precision", "recall")


def score_error(found: DataFrame, exact: DataFrame, allowed: float) -> DataFrame:
    """Differences of scores: query_id, mean_error, max_error, within (share of objects within ``allowed``)."""
    both = found.select("query_id", "object_id", F.col("score").alias("a")).join(exact.select("query_id", "object_id", F.col("score").alias("b")), ["query_id", "object_id"])
    e = F.abs(F.col("a") - F.col("b"))
    return both.groupBy("query_id").agg(F.avg(e).alias("mean_error"), F.max(e).alias("max_error"), F.avg((e <= allowed).cast("double")).alias("within"))


def rank_gap(scores: DataFrame, k: int, alpha: tuple[int, int] = (9, 10)) -> DataFrame:
    """Distance from the score of rank ceil(alpha k) to that of rank k+1: query_id, gap."""
    at = -(-alpha[0] * k // alpha[1])
    n = scores.withColumn("n_", F.row_number().over(Window.partitionBy("query_id").orderBy("score", "object_id")))
    pick = lambda i: F.max(F.when(F.col("n_") == i, F.col("score")))
    return n.where(F.col("n_") <= k + 1).groupBy("query_id").agg((pick(k + 1) - pick(at)).alias("gap"))


def candidate_sizes(intervals: DataFrame, k: int) -> DataFrame:
    """Sizes of both selection methods' candidate sets and their bound: method, candidates, bound_2t."""
    from urank.operators import selection

    keys = ["query_id"]
    t = selection.max_overlap(intervals, keys)
    sizes = [m.groupBy("query_id").agg(F.count("*").alias("candidates")).withColumn("method", F.lit(n)) for n, m in (("bound", selection.kth_candidates(intervals, keys, k)), ("group", selection.group_candidates(intervals, keys, k)))]
    return sizes[0].unionByName(sizes[1]).join(t, "query_id").select("query_id", "method", "candidates", (2 * F.col("t")).alias("bound_2t"))


def probe_cost(candidates: DataFrame, cost_column: str | None = None) -> DataFrame:
    """Cost of retrieving all candidates' exact values: one each, or a column's sum."""
    return candidates.groupBy("query_id").agg((F.sum(cost_column) if cost_column else F.count("*")).alias("cost"))


def task_totals(spark: SparkSession) -> dict[str, float]:
    """Sums over all tasks so far: cpu_sec, run_sec, input_mb, input_rows, shuffle_mb (written)."""
    sc = spark.sparkContext
    stages = sc._jsc.sc().statusStore().stageList(None, False, False, sc._gateway.new_array(sc._jvm.double, 0), sc._jvm.java.util.ArrayList())
    out = dict.fromkeys(("cpu_sec", "run_sec", "input_mb", "input_rows", "shuffle_mb"), 0.0)
    for k in range(stages.size()):
        x = stages.apply(k)
        for name, value, unit in (("cpu_sec", x.executorCpuTime(), 1e9), ("run_sec", x.executorRunTime(), 1e3), ("input_mb", x.inputBytes(), 1e6), ("input_rows", x.inputRecords(), 1), ("shuffle_mb", x.shuffleWriteBytes(), 1e6)):
            out[name] += value / unit
    return out


def timed(action: Callable[[], object], queries: int = 1, spark: SparkSession | None = None) -> dict[str, float]:
    """Wall-clock seconds of an action, whole and per query.  With a session also the tasks' CPU seconds, their other seconds
    (reading, writing and waiting), and what they read and shuffled.
    """
    before = task_totals(spark) if spark is not None else None
    began = time.perf_counter()
    action()
    took = time.perf_counter() - began
    out = {"sec": took, "sec_per_query": took / max(queries, 1)}
    if before is not None:
        spent = {k: v - before[k] for k, v in task_totals(spark).items()}
        out |= {"cpu_sec": spent["cpu_sec"], "io_sec": max(0.0, spent["run_sec"] - spent["cpu_sec"])} | {k: spent[k] for k in ("input_mb", "input_rows", "shuffle_mb")}
    return out


def report(rows: DataFrame, by: list[str], value: str = "precision") -> DataFrame:
    """Means of a measure over every subset of its parameters (all levels of a cube)."""
    return rows.cube(*by).agg(F.avg(value).alias(f"mean_{value}"), F.count("*").alias("n"))


def pivoted(rows: DataFrame, row: str, column: str, value: str) -> DataFrame:
    """A table of means with a parameter across."""
    return rows.groupBy(row).pivot(column).agg(F.avg(value)).orderBy(row)
