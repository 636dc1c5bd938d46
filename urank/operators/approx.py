"""Approximate k nearest neighbours from worlds sampled in advance."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from urank.functions.geometry import distance
from urank.model import DECIMALS, dimension
from urank.operators import exact, ranks, selection, sweep
from urank.sources.io import materialised, release


def expected_rank(worlds: DataFrame, queries: DataFrame, metric: str = "l2") -> DataFrame:
    """Mean rank over the worlds."""
    return ranks.expected_rank_from_worlds(ranks.world_ranks(worlds, queries, metric))


def median_rank(worlds: DataFrame, queries: DataFrame, weight: str = "copies", metric: str = "l2", phi: tuple[int, int] = (1, 2)) -> DataFrame:
    """Median (or quantile) over an object's drawn instances of their mean ranks."""
    return ranks.median_rank_from_worlds(ranks.world_ranks(worlds, queries, metric), weight=weight, phi=phi)


def nearest_stream(worlds: DataFrame, queries: DataFrame, depth: int, metric: str = "l2", kept: DataFrame | None = None) -> DataFrame:
    """Of each world and query the objects of rank below ``depth``: query_id, world_id, object_id, instance_id, rank_.

    With the contributors' intervals (``kept``) only objects are read that can be so near: in every world ``depth`` objects
    lie within the depth-th smallest greatest distance, so one that begins beyond it has a higher rank.  The limit on the
    rank is pushed under the shuffle, so a partition sends few rows of each world.
    """
    rows = placed_in_worlds(worlds, queries, reached(kept, depth) if kept is not None else None, metric)
    near = F.rank().over(Window.partitionBy("query_id", "world_id").orderBy("d"))
    return rows.withColumn("n_", near).where(F.col("n_") <= depth).select("query_id", "world_id", "object_id", "instance_id", (F.col("n_") - 1).cast("double").alias("rank_"))


def reached(kept: DataFrame, depth: int) -> DataFrame:
    """The contributors that can have a rank below ``depth`` in some world: query_id, object_id."""
    nth = F.row_number().over(Window.partitionBy("query_id").orderBy("d_hi", "object_id"))
    within = kept.withColumn("n_", nth).where(F.col("n_") <= depth).groupBy("query_id").agg(F.max("d_hi").alias("within_"))
    return kept.join(within, "query_id").where("d_lo <= within_").select("query_id", "object_id")


def placed_in_worlds(worlds: DataFrame, queries: DataFrame, wanted: DataFrame | None, metric: str = "l2") -> DataFrame:
    """Distances of the wanted objects' draws to the queries that want them; of all draws to all queries without such."""
    if wanted is None:
        return ranks.placed(worlds, queries, metric)
    near = worlds.join(wanted, "object_id").join(ranks.few(queries.withColumnRenamed("coords", "q_coords")), "query_id")
    return near.withColumn("d", distance(F.col("coords"), F.col("q_coords"), dimension(worlds), metric)).drop("coords", "q_coords")


def world_ranked(worlds: DataFrame, queries: DataFrame, wanted: DataFrame | None, metric: str = "l2") -> DataFrame:
    """Ranks among the wanted objects in each world: those of all objects, if no nearer object is missing."""
    rows = placed_in_worlds(worlds, queries, wanted, metric)
    return rows.withColumn("rank_", (F.rank().over(Window.partitionBy("query_id", "world_id").orderBy("d")) - 1).cast("double"))


def region_bounds(kept: DataFrame) -> DataFrame:
    """Bounds of ranks in every world from regions alone: query_id, object_id, rmin0, rmax0."""
    one = F.lit(1).cast("long")
    intervals = kept.select("query_id", "object_id", F.lit(0).cast("long").alias("node_id"), "d_lo", "d_hi", one.alias("w"), one.alias("w_total"))
    return sweep.sweep(intervals, buckets=ranks.buckets_for(kept.count())).select("query_id", "object_id", F.col("rmin").alias("rmin0"), F.col("rmax").alias("rmax0"))


def pooled_scores(worlds: DataFrame, queries: DataFrame, score: str = "expected", metric: str = "l2", phi: tuple[int, int] = (1, 2), wanted: DataFrame | None = None) -> DataFrame:
    """Scores by masses of the pooled draws instead of single worlds: less noise, valid for independent objects only."""
    drawn = worlds.groupBy("object_id", "instance_id").agg(F.first("coords").alias("coords"), F.count("*").alias("w"))
    pooled = drawn.withColumn("w_total", F.sum("w").over(Window.partitionBy("object_id")))
    rows = placed_in_worlds(pooled, queries, wanted, metric)
    ranked = ranks.strictly_nearer(rows)
    return ranks.expected_rank(ranked) if score == "expected" else ranks.median_rank(ranked, phi)


def _scored(ranked: DataFrame, score: str, weight: str, phi: tuple[int, int]) -> DataFrame:
    return ranks.expected_rank_from_worlds(ranked) if score == "expected" else ranks.median_rank_from_worlds(ranked, weight=weight, phi=phi)


@dataclass
class StepLog:
    """What a run with steps did: for each depth the objects read, the ranks seen and the objects still open, over all queries."""

    steps: list[dict] = field(default_factory=list)


def knn(worlds: DataFrame, queries: DataFrame, k: int, score: str = "expected", kept: DataFrame | None = None, depth_step: int | None = None, weight: str = "copies", metric: str = "l2", pooled: bool = False, phi: tuple[int, int] = (1, 2), log: StepLog | None = None) -> DataFrame:
    """The k objects of least estimated rank: query_id, rank_no, object_id, score.

    ``kept`` are the contributors that a region filter found.  It is safe for expected ranks always, and for medians if
    objects are independent.  ``depth_step`` reads worlds nearest first, twice as deep each time, until the bounds decide;
    without it every contributor's draws are ranked in one pass.
    """
    wanted = None if kept is None else kept.select("query_id", "object_id")
    if depth_step is not None and not pooled:
        if kept is None:
            raise ValueError("reading worlds in steps of depth needs contributors for the first bounds")
        return _stepwise(worlds, queries, kept, k, score, depth_step, weight, metric, phi, log)
    scores = pooled_scores(worlds, queries, score, metric, phi, wanted) if pooled else _scored(world_ranked(worlds, queries, wanted, metric), score, weight, phi)
    if kept is not None:
        scores = scores.join(kept.where("is_candidate").select("query_id", "object_id"), ["query_id", "object_id"], "left_semi")
    return exact.rank_topk(scores, k)


def _stepwise(worlds: DataFrame, queries: DataFrame, kept: DataFrame, k: int, score: str, depth_step: int, weight: str, metric: str, phi: tuple[int, int], log: StepLog | None) -> DataFrame:
    s = (worlds.agg(F.max("world_id")).head()[0] or 0) + 1
    ids = ["query_id", "object_id"]
    most, n_kept = kept.groupBy("query_id").count().agg(F.max("count"), F.sum("count")).head()
    most = most or 0
    first = region_bounds(kept)
    bounds = materialised(first.join(kept.select(*ids, F.when(F.col("is_candidate"), F.lit("open")).otherwise(F.lit("out")).alias("status")), ids))
    depth = depth_step
    while True:
        seen = materialised(nearest_stream(worlds, queries, depth, metric, kept))
        still = bounds.where("status <> 'out'")
        draws = None if score == "expected" else worlds.join(still.select(*ids), "object_id").select("query_id", "world_id", "object_id", "instance_id")
        told = bounds_at_depth(seen, still.select(*ids, "rmin0", "rmax0"), depth, s, draws, weight, phi)
        before = bounds
        bounds = materialised(selection.decide_topk(still.select(*ids, "status", "rmin0", "rmax0").join(told, ids), ["query_id"], k, rows=n_kept))
        n_open = bounds.where("status = 'open'").count()
        if log is not None:
            log.steps.append({"depth": depth, "objects_read": reached(kept, depth).count(), "objects": n_kept, "ranks_seen": seen.count(), "open": n_open})
        release(seen, before)
        if depth >= most or not n_open:
            break
        depth *= 2
    # final scores: nothing beyond the farthest that the chosen may be is needed
    chosen = bounds.where("status <> 'out'").select(*ids)
    far = kept.join(chosen, ids).groupBy("query_id").agg(F.max("d_hi").alias("far_"))
    wanted = kept.join(far, "query_id").where("d_lo <= far_").select(*ids)
    ranked = world_ranked(worlds, queries, wanted, metric).join(chosen, ids, "left_semi")
    return exact.rank_topk(_scored(ranked, score, weight, phi), k)


def bounds_at_depth(seen: DataFrame, first: DataFrame, depth: int, s: int, draws: DataFrame | None = None, weight: str = "copies", phi: tuple[int, int] = (1, 2)) -> DataFrame:
    """Bounds of the estimate when only ranks below ``depth`` have been seen: query_id, object_id, rmin, rmax.

    An unseen world counts as at least the depth and at most the region's bound; this closed form never passes the final
    estimate, however the depth was reached.  Medians need to know which instance an unseen world drew (``draws``), but
    not its rank.
    """
    ids = ["query_id", "object_id"]
    least, most = F.greatest("rmin0", F.lit(float(depth))), F.greatest("rmax0", F.lit(float(depth)))
    if draws is None:
        known = seen.groupBy(*ids).agg(F.sum("rank_").alias("t_"), F.count("*").alias("n_"))
        both = first.join(known, ids, "left").select(*ids, "rmin0", "rmax0", F.coalesce("t_", F.lit(0.0)).alias("t_"), (F.lit(s) - F.coalesce("n_", F.lit(0))).alias("unseen_"))
        return both.select(*ids, ((F.col("t_") + F.col("unseen_") * least) / s).alias("rmin"), ((F.col("t_") + F.col("unseen_") * most) / s).alias("rmax"))
    rows = draws.join(seen.drop("instance_id"), ["query_id", "world_id", "object_id"], "left").join(first, ids)
    low, high = F.coalesce("rank_", least), F.coalesce("rank_", most)
    w = F.count("*") if weight == "copies" else F.lit(1).cast("long")
    per = rows.groupBy(*ids, "instance_id").agg(F.round(F.avg(low), DECIMALS + 3).alias("low_"), F.round(F.avg(high), DECIMALS + 3).alias("high_"), w.alias("w"))
    rmin = ranks.weighted_quantile(per, ids, "low_", phi=phi).withColumnRenamed("quantile", "rmin")
    return rmin.join(ranks.weighted_quantile(per, ids, "high_", phi=phi).withColumnRenamed("quantile", "rmax"), ids)
