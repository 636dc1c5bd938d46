"""Checks of what a nearest-neighbour answer should satisfy."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from urank.operators import ranks

_D = 1_000_000


def exact_k(answer: DataFrame, queries: DataFrame, k: int) -> DataFrame:
    """Queries that do not have k answers: query_id, n."""
    n = answer.groupBy("query_id").count()
    return queries.select("query_id").join(n, "query_id", "left").select("query_id", F.coalesce("count", F.lit(0)).alias("n")).where(F.col("n") != k)


def containment(answer_of: Callable[[int], DataFrame], largest: int) -> DataFrame:
    """Members of some k-answer that the (k+1)-answer lacks: query_id, object_id, k."""
    out = None
    wider = answer_of(1)
    for k in range(1, largest):
        smaller, wider = wider, answer_of(k + 1)
        lost = smaller.select("query_id", "object_id").exceptAll(wider.select("query_id", "object_id")).withColumn("k", F.lit(k))
        out = lost if out is None else out.unionAll(lost)
    return out


def unique_ranking(answer: DataFrame) -> DataFrame:
    """Objects that a query lists twice."""
    return answer.groupBy("query_id", "object_id").count().where("count > 1")


def value_invariance(rows: DataFrame, score: Callable[[DataFrame], DataFrame], change: Callable) -> DataFrame:
    """Answers that differ when all distances of placed instances go through a rising function: query_id, object_id."""
    before, after = score(rows), score(rows.withColumn("d", change(F.col("d"))))
    a, b = before.select("query_id", "object_id"), after.select("query_id", "object_id")
    return a.exceptAll(b).unionAll(b.exceptAll(a))


def cdf(instances: DataFrame, queries: DataFrame, metric: str = "l2", digits: int | None = None) -> DataFrame:
    """Mass of each object up to each of its distances, in millionths: query_id, object_id, d, upto."""
    rows = ranks.placed(instances, queries, metric, digits)
    upto = F.sum("w").over(Window.partitionBy("query_id", "object_id").orderBy("d").rangeBetween(Window.unboundedPreceding, 0))
    return rows.select("query_id", "object_id", "d", F.floor(upto * _D / F.col("w_total")).alias("upto")).distinct()


def dominance_pairs(instances: DataFrame, queries: DataFrame, metric: str = "l2", digits: int | None = None) -> DataFrame:
    """Pairs (x, y): at every distance x has at least y's mass within it, at some distance more.

    Both curves are compared at all distances of either.  Meant for few objects: pairs of objects are looked at.
    """
    steps = cdf(instances, queries, metric, digits)
    at = steps.select("query_id", "d").distinct()
    objects = steps.select("query_id", "object_id").distinct()
    grid = at.join(objects, "query_id").join(steps, ["query_id", "object_id", "d"], "left")
    filled = F.coalesce(F.last("upto", ignorenulls=True).over(Window.partitionBy("query_id", "object_id").orderBy("d").rowsBetween(Window.unboundedPreceding, 0)), F.lit(0))
    curve = grid.select("query_id", "object_id", "d", filled.alias("upto"))
    x = curve.select("query_id", F.col("object_id").alias("x"), "d", F.col("upto").alias("ux"))
    y = curve.select("query_id", F.col("object_id").alias("y"), "d", F.col("upto").alias("uy"))
    both = x.join(y, ["query_id", "d"]).where("x <> y")
    told = both.groupBy("query_id", "x", "y").agg(F.min(F.col("ux") - F.col("uy")).alias("least"), F.max(F.col("ux") - F.col("uy")).alias("most"))
    return told.where("least >= 0 and most > 0").select("query_id", "x", "y")


def unfair(pairs: DataFrame, answer: DataFrame) -> DataFrame:
    """Dominance pairs of which the answer holds y but not x."""
    has = answer.select("query_id", F.col("object_id"))
    y_in = pairs.join(has.withColumnRenamed("object_id", "y"), ["query_id", "y"], "left_semi")
    return y_in.join(has.withColumnRenamed("object_id", "x"), ["query_id", "x"], "left_anti")


def moved(instances: DataFrame, objects: list[int], query: list[float], factor: float) -> DataFrame:
    """The instances with those of some objects moved towards (factor below 1) or away from a point: tests of stability."""
    q = F.array(*(F.lit(float(x)) for x in query))
    shifted = F.zip_with("coords", q, lambda c, o: o + (c - o) * factor)
    return instances.withColumn("coords", F.when(F.col("object_id").isin(objects), shifted).otherwise(F.col("coords")))
