"""Queries that are uncertain objects themselves."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from urank.functions.geometry import distance
from urank.model import dimension
from urank.operators import exact, index, prune, ranks, refine, worlds
from urank.sources.io import materialised


def _keyed(query_instances: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Query instances as point queries with numbers of their own, and the key of those numbers."""
    key = materialised(query_instances.withColumn("q_", F.monotonically_increasing_id()))
    return key.select(F.col("q_").alias("query_id"), "coords"), key.select("q_", "query_id", "qi_id", "w", "w_total")


def _combined(per: DataFrame, key: DataFrame) -> DataFrame:
    """Weighted mean over a query's instances."""
    rows = per.withColumnRenamed("query_id", "q_").join(key.withColumnRenamed("w", "qw").withColumnRenamed("w_total", "qt"), "q_")
    return rows.groupBy("query_id", "object_id").agg(F.sum(F.col("score") * F.col("qw") / F.col("qt")).alias("score"))


def scores(instances: DataFrame, query_instances: DataFrame, score: str = "expected", metric: str = "l2", phi: tuple[int, int] = (1, 2)) -> DataFrame:
    """Scores of all objects: the mean over query instances of the objects' scores for each."""
    q, key = _keyed(query_instances)
    ranked = ranks.instance_ranks(instances, q, metric)
    return _combined(ranks.expected_rank(ranked) if score == "expected" else ranks.median_rank(ranked, phi), key)


def knn(instances: DataFrame, query_instances: DataFrame, k: int, score: str = "expected", metric: str = "l2", phi: tuple[int, int] = (1, 2), kept: DataFrame | None = None) -> DataFrame:
    """The k nearest by those scores, over the instances of objects that can matter to some query instance."""
    if kept is None:
        kept = prune.region_filter(materialised(prune.build_regions(instances)), boxes(query_instances), k, metric)
    q, key = _keyed(query_instances)
    # an instance meets the query instances of those queries to which its object matters
    near = instances.join(kept.select(F.col("query_id").alias("of_"), "object_id", "is_candidate"), "object_id")
    at = ranks.few(q.join(key.select(F.col("q_").alias("query_id"), F.col("query_id").alias("of_")), "query_id").withColumnRenamed("coords", "q_coords"))
    rows = near.join(at, "of_").withColumn("d", distance(F.col("coords"), F.col("q_coords"), dimension(instances), metric)).drop("coords", "q_coords", "of_")
    ranked = ranks.strictly_nearer(rows, ranks.buckets_for(prune.rows_of_a_query(kept))).where("is_candidate")
    return exact.rank_topk(_combined(ranks.expected_rank(ranked) if score == "expected" else ranks.median_rank(ranked, phi), key), k)


def boxes(query_instances: DataFrame) -> DataFrame:
    """The box of each uncertain query: query_id, q_lo, q_hi."""
    made = prune.build_regions(query_instances.withColumnRenamed("query_id", "object_id"))
    return made.select(F.col("object_id").alias("query_id"), F.col("mbr_lo").alias("q_lo"), F.col("mbr_hi").alias("q_hi"))


def per_instance(instances: DataFrame, query_instances: DataFrame, k: int, k_prime: int | None = None, score: str = "expected", metric: str = "l2") -> DataFrame:
    """Baseline: k' nearest of each query instance, then combined; with is_guaranteed.

    An object absent from a list scores at least that list's last score.  The answer is sure only if no object that is
    absent somewhere could still come before the k-th; such objects' lower bounds are compared with it.
    """
    k_prime = 4 * k if k_prime is None else k_prime
    q, key = _keyed(query_instances)
    method = exact.expected_rank_knn if score == "expected" else exact.median_rank_knn
    lists = materialised(method(instances, q, k_prime, metric=metric).withColumnRenamed("query_id", "q_"))
    ends = lists.groupBy("q_").agg(F.max("score").alias("end_"))
    parts = key.join(ends, "q_").select("q_", "query_id", (F.col("w") / F.col("w_total")).alias("share_"), "end_")
    all_ends = parts.groupBy("query_id").agg(F.sum(F.col("share_") * F.col("end_")).alias("floor_"))
    met = lists.join(parts, "q_").groupBy("query_id", "object_id").agg(F.sum(F.col("score") * F.col("share_")).alias("seen_"), F.sum("share_").alias("part_"), F.sum(F.col("end_") * F.col("share_")).alias("ends_"))
    low = met.join(all_ends, "query_id").select("query_id", "object_id", (F.col("seen_") + F.col("floor_") - F.col("ends_")).alias("score"), (F.col("part_") > 1 - 1e-9).alias("whole_"), "floor_")
    best = exact.rank_topk(low.select("query_id", "object_id", "score"), k).join(low.select("query_id", "object_id", "whole_", "floor_"), ["query_id", "object_id"])
    sure = F.min(F.col("whole_").cast("int")).over(Window.partitionBy("query_id")) == 1
    last = F.max("score").over(Window.partitionBy("query_id"))
    return best.withColumn("is_guaranteed", sure & (last <= F.col("floor_"))).select("query_id", "rank_no", "object_id", "score", "is_guaranteed")


def _flat(query_instances: DataFrame) -> DataFrame:
    """Every query instance a query node of one level."""
    return query_instances.select("query_id", F.lit(0).alias("level"), F.col("qi_id").alias("qn"), F.lit(0).cast("long").alias("q_parent"), F.col("coords").alias("q_lo"), F.col("coords").alias("q_hi"), F.col("w").alias("qw"), F.col("w_total").alias("qw_total"))


def _tree(query_instances: DataFrame, fanout: int) -> DataFrame:
    """The query's own pyramid."""
    rows = query_instances.select(F.col("query_id").alias("object_id"), F.col("qi_id").alias("instance_id"), "coords", "w", "w_total")
    nodes = index.build_pyramid(rows, fanout)
    return nodes.select(F.col("object_id").alias("query_id"), "level", F.col("node_id").alias("qn"), F.col("parent_id").alias("q_parent"), F.col("mbr_lo").alias("q_lo"), F.col("mbr_hi").alias("q_hi"), F.col("w").alias("qw"), F.col("w_total").alias("qw_total"))


def refined(nodes: DataFrame, query_instances: DataFrame, k: int, score: str = "expected", synchronised: bool = True, fanout: int = 4, metric: str = "l2", log: refine.RoundLog | None = None, kept: DataFrame | None = None, phi: tuple[int, int] = (1, 2), last: int | None = None) -> DataFrame:
    """The k nearest by refinement, with the query as its instances (shared) or as a tree (synchronised)."""
    q = materialised(_tree(query_instances, fanout) if synchronised else _flat(query_instances))
    return refine.answered(refine.refine(nodes, q, k, score, metric, phi, log, kept, True, last), k)


def drawn_queries(query_instances: DataFrame, s: int, seed: int = 1) -> DataFrame:
    """A query instance for each world: world_id, query_id, q_coords."""
    as_objects = query_instances.select(F.col("query_id").alias("object_id"), F.col("qi_id").alias("instance_id"), "coords", "w", "w_total")
    return worlds.sample_worlds(as_objects, s, seed + 1).select("world_id", F.col("object_id").alias("query_id"), F.col("coords").alias("q_coords"))


def sampled(drawn: DataFrame, query_instances: DataFrame, k: int, score: str = "expected", seed: int = 1, metric: str = "l2", kept: DataFrame | None = None, phi: tuple[int, int] = (1, 2)) -> DataFrame:
    """The k nearest by sampled worlds, each with a query instance drawn for it; ``kept`` are contributors of the queries' boxes."""
    s = (drawn.agg(F.max("world_id")).head()[0] or 0) + 1
    at = ranks.few(drawn_queries(query_instances, s, seed))
    if kept is None:
        rows = drawn.join(at, "world_id").withColumn("is_candidate", F.lit(True))
    else:
        rows = drawn.join(kept.select("query_id", "object_id", "is_candidate"), "object_id").join(at, ["world_id", "query_id"])
    rows = rows.withColumn("d", distance(F.col("coords"), F.col("q_coords"), dimension(drawn), metric))
    ranked = rows.withColumn("rank_", (F.rank().over(Window.partitionBy("query_id", "world_id").orderBy("d")) - 1).cast("double")).where("is_candidate")
    found = ranks.expected_rank_from_worlds(ranked) if score == "expected" else ranks.median_rank_from_worlds(ranked, phi=phi)
    return exact.rank_topk(found, k)
