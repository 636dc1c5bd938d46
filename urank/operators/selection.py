"""Selection among values known only as intervals."""

from __future__ import annotations

import heapq

import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from urank.operators import ranks

#: Bounds must differ by more than this to decide; closer ones wait for exact values.
GUARD = 1e-9


def _nth(df: DataFrame, keys: list[str], column: str, k: Column | int, name: str, most: int) -> DataFrame:
    """The k-th smallest value per key; null if there are fewer.

    ``k`` may be a column that is equal within a key and at most ``most``: the ranking then keeps that many rows of each
    key before it shuffles.
    """
    ordered = df.withColumn("n_", F.row_number().over(Window.partitionBy(*keys).orderBy(column)))
    return ordered.where(F.col("n_") <= most).where(F.col("n_") == k).select(*keys, F.col(column).alias(name))


def kth_candidates(intervals: DataFrame, keys: list[str], k: int) -> DataFrame:
    """Intervals that may hold the k-th smallest value: those that meet [k-th least left end, k-th least right end]."""
    left, right = _nth(intervals, keys, "d_lo", k, "l_", k), _nth(intervals, keys, "d_hi", k, "r_", k)
    both = intervals.join(left, keys).join(right, keys)
    return both.where("d_lo <= r_ and d_hi >= l_").drop("l_", "r_")


def quantile_candidates(intervals: DataFrame, keys: list[str], phi: tuple[int, int] = (1, 2), mode: str = "ascending", total: str | None = None) -> DataFrame:
    """Intervals that may hold the weighted quantile.

    The upper limit comes from right ends in rising order, which is tight; ``mode="descending"`` takes it from right ends in
    falling order until 1 - phi of the weight is reached, which is valid but can be looser.
    """
    num, den = phi
    whole = F.col(total) if total else F.sum("w").over(Window.partitionBy(*keys))
    rows = intervals.withColumn("whole_", whole)
    up = lambda c: Window.partitionBy(*keys).orderBy(c).rangeBetween(Window.unboundedPreceding, 0)
    down = Window.partitionBy(*keys).orderBy(F.desc("d_hi")).rangeBetween(Window.unboundedPreceding, 0)
    left = rows.withColumn("c_", F.sum("w").over(up("d_lo"))).where(F.col("c_") * den >= F.col("whole_") * num).groupBy(*keys).agg(F.min("d_lo").alias("l_"))
    if mode == "ascending":
        right = rows.withColumn("c_", F.sum("w").over(up("d_hi"))).where(F.col("c_") * den >= F.col("whole_") * num).groupBy(*keys).agg(F.min("d_hi").alias("r_"))
    else:
        right = rows.withColumn("c_", F.sum("w").over(down)).where(F.col("c_") * den >= F.col("whole_") * (den - num)).groupBy(*keys).agg(F.max("d_hi").alias("r_"))
    both = intervals.join(left, keys).join(right, keys)
    return both.where("d_lo <= r_ and d_hi >= l_").drop("l_", "r_")


def decide_topk(bounds: DataFrame, keys: list[str], k: int, guard: float = GUARD, rows: int | None = None) -> DataFrame:
    """Bounds (rmin, rmax, status) with status ``in``, ``out`` or ``open`` brought up to date.

    With j places left, an open object is in if its upper bound is below the (j+1)-th least lower bound of the open ones,
    and out if its lower bound is above the j-th least upper bound.  Few rows (their number, if it is known) are decided
    by windows over a key; many are ranked in part before the shuffle, and the limits, a row for each key, joined.
    """
    bounds = bounds if "status" in bounds.columns else bounds.withColumn("status", F.lit("open"))
    is_open = F.col("status") == "open"
    left, open_ = F.lit(k) - F.sum((F.col("status") == "in").cast("int")), F.sum(is_open.cast("int"))
    if rows is not None and rows <= ranks.BUCKET_ROWS:
        whole = Window.partitionBy(*keys)
        told = bounds.withColumns({"left_": F.lit(k) - F.sum((F.col("status") == "in").cast("int")).over(whole), "open_": open_.over(whole)})
        told = told.withColumns({"a_": F.row_number().over(whole.orderBy(F.desc(is_open), "rmin")), "b_": F.row_number().over(whole.orderBy(F.desc(is_open), "rmax"))})
        low = F.max(F.when(is_open & (F.col("a_") == F.col("left_") + 1), F.col("rmin"))).over(whole)
        high = F.max(F.when(is_open & (F.col("b_") == F.col("left_")), F.col("rmax"))).over(whole)
        told = told.withColumns({"low_": low, "high_": high}).drop("a_", "b_")
    else:
        limits = bounds.groupBy(*keys).agg(left.alias("left_"), open_.alias("open_"))
        active = bounds.where(is_open).join(limits, keys)
        limits = limits.join(_nth(active, keys, "rmin", F.col("left_") + 1, "low_", k + 1), keys, "left")
        limits = limits.join(_nth(active, keys, "rmax", F.col("left_"), "high_", k), keys, "left")
        told = bounds.join(limits, keys, "left")
    status = (
        F.when(~is_open, F.col("status"))
        .when(F.col("left_") <= 0, F.lit("out"))
        .when(F.col("open_") <= F.col("left_"), F.lit("in"))
        .when(F.col("rmax") < F.col("low_") - guard, F.lit("in"))
        .when(F.col("rmin") > F.col("high_") + guard, F.lit("out"))
        .otherwise(F.lit("open"))
    )
    return told.withColumn("status", status).drop("left_", "open_", "low_", "high_")


def max_overlap(intervals: DataFrame, keys: list[str], buckets: int = 0) -> DataFrame:
    """The largest number of intervals that share a point; a running sum over ends, which buckets spread over tasks."""
    ends = intervals.select(*keys, F.col("d_lo").alias("at"), F.lit(0).alias("kind"), F.lit(1).alias("step")).union(intervals.select(*keys, "d_hi", F.lit(1), F.lit(-1)))
    # at one place all begin before any ends, so equal rows may count together
    depth = ranks.prefix_sum(ends, keys, ["at", "kind"], {"depth": F.col("step")}, buckets)
    return depth.groupBy(*keys).agg(F.max("depth").cast("long").alias("t"))


def overlap_groups(intervals: DataFrame, keys: list[str]) -> DataFrame:
    """A partition into groups of disjoint intervals, as few as possible (one number per interval, from 0).

    The greedy choice needs intervals in order, so a key is one task's work; it is a baseline to compare with.
    """

    def colour(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values(["d_lo", "d_hi", "object_id"])
        free, groups = [], []
        for lo, hi in zip(pdf["d_lo"], pdf["d_hi"], strict=True):
            g = heapq.heappop(free)[1] if free and free[0][0] < lo else len(free)
            heapq.heappush(free, (hi, g))
            groups.append(g)
        return pdf.assign(group_no=pd.Series(groups, index=pdf.index, dtype="int32"))

    schema = ", ".join(f"`{n}` {t}" for n, t in intervals.dtypes) + ", group_no int"
    return intervals.groupBy(*keys).applyInPandas(colour, schema)


def group_candidates(intervals: DataFrame, keys: list[str], k: int) -> DataFrame:
    """Candidates of the overlap-group baseline, from its t groups: at most two for each, so twice the largest overlap.

    In order of right ends the first k intervals hold the k-th value's upper limit r.  Of the others one in each group can
    begin at or before r, since all such share the point r; so at most t values from there come before one of the first
    k, and of those only the last t can be the k-th.
    """
    grouped = overlap_groups(intervals, keys)
    t = grouped.groupBy(*keys).agg((F.max("group_no") + 1).alias("t_"))
    ordered = grouped.withColumn("n_", F.row_number().over(Window.partitionBy(*keys).orderBy("d_hi", "object_id")))
    r = ordered.where(F.col("n_") <= k).groupBy(*keys).agg(F.max("d_hi").alias("r_"))
    late = F.col("n_") > k
    first = F.row_number().over(Window.partitionBy(*keys, "group_no", late).orderBy("n_")) == 1
    both = ordered.withColumn("first_", first).join(t, keys).join(r, keys)
    kept = both.where(~late & (F.col("n_") > k - F.col("t_")) | late & F.col("first_") & (F.col("d_lo") <= F.col("r_")))
    return kept.drop("n_", "t_", "r_", "first_", "group_no")
