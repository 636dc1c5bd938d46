"""Bounds on ranks when instances are known only by intervals of distance.

An interval (query, object, least and greatest distance, weight) stands for some instances.  Every interval gives a start
and an end event; running sums of weight over events in the order (distance, start before end) give, at a start, the mass
that surely is nearer and, at an end, the mass that may be.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from urank.operators import ranks

KEYS = ["query_id", "object_id", "node_id"]


def _swept(intervals: DataFrame, key: str, buckets: int) -> DataFrame:
    """r_lo and r_hi of every interval, with its weights: ``key``, object_id, node_id, w, w_total, r_lo, r_hi."""
    p, own_columns = ranks.share(), [key, "object_id", "node_id", "w", "w_total"]
    start = intervals.select(*own_columns, F.col("d_lo").alias("at"), F.lit(0).alias("kind"), p.alias("begun"), F.lit(0.0).alias("ended"))
    end = intervals.select(*own_columns, F.col("d_hi").alias("at"), F.lit(1).alias("kind"), F.lit(0.0).alias("begun"), p.alias("ended"))
    events = start.unionByName(end)
    order = ["at", "kind"]
    both = ranks.prefix_sum(events, [key], order, {"all_begun": F.col("begun"), "all_ended": F.col("ended")}, buckets)
    own = Window.partitionBy(key, "object_id").orderBy(*order).rangeBetween(Window.unboundedPreceding, Window.currentRow)
    both = both.withColumn("lo_", F.col("all_ended") - F.sum("ended").over(own)).withColumn("hi_", F.col("all_begun") - F.sum("begun").over(own))
    lo, hi = F.max(F.when(F.col("kind") == 0, F.col("lo_"))), F.max(F.when(F.col("kind") == 1, F.col("hi_")))
    zero = F.lit(0.0)
    return both.groupBy(*own_columns).agg(F.greatest(lo, zero).alias("r_lo"), F.greatest(hi, zero).alias("r_hi"))


def interval_rank_bounds(intervals: DataFrame, key: str = "query_id", buckets: int = 0) -> DataFrame:
    """Add r_lo and r_hi to intervals (columns ``key``, object_id, node_id, d_lo, d_hi, w, w_total)."""
    return intervals.join(_swept(intervals, key, buckets).drop("w", "w_total"), [key, "object_id", "node_id"])


def object_bounds(ranked: DataFrame, score: str = "expected", key: str = "query_id", phi: tuple[int, int] = (1, 2)) -> DataFrame:
    """Bounds of each object's score: ``key``, object_id, rmin, rmax."""
    by = [key, "object_id"]
    if score == "expected":
        return ranked.groupBy(*by).agg(F.sum(F.col("r_lo") * ranks.share()).alias("rmin"), F.sum(F.col("r_hi") * ranks.share()).alias("rmax"))
    # the total is the object's own, never the retained weight: far intervals may be gone
    low = ranks.weighted_quantile(ranked.withColumn("r_lo", F.round("r_lo", 9)), by, "r_lo", "w", "w_total", phi).withColumnRenamed("quantile", "rmin")
    high = ranks.weighted_quantile(ranked.withColumn("r_hi", F.round("r_hi", 9)), by, "r_hi", "w", "w_total", phi).withColumnRenamed("quantile", "rmax")
    return low.join(high, by)


def sweep(intervals: DataFrame, score: str = "expected", key: str = "query_id", buckets: int = 0, phi: tuple[int, int] = (1, 2)) -> DataFrame:
    """Bounds of each object's score from intervals."""
    return object_bounds(_swept(intervals, key, buckets), score, key, phi)
