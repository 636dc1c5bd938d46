"""Exact k nearest neighbours by expected or median rank, in one scan of the contributors' instances."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from urank.functions.geometry import distance
from urank.model import DECIMALS, dimension
from urank.operators import prune, ranks
from urank.sources.io import materialised


def rank_topk(scores: DataFrame, k: int) -> DataFrame:
    """The k best by (score, id): query_id, rank_no, object_id, score."""
    rounded = scores.withColumn("score", F.round("score", DECIMALS))
    number = F.row_number().over(Window.partitionBy("query_id").orderBy("score", "object_id"))
    return rounded.withColumn("rank_no", number).where(F.col("rank_no") <= k).select("query_id", "rank_no", "object_id", "score")


def contributors(instances: DataFrame, queries: DataFrame, k: int, metric: str = "l2") -> DataFrame:
    """The region filter's rows for a table of instances without an index; regions are made once and stored."""
    return prune.region_filter(materialised(prune.build_regions(instances)), queries, k, metric)


def contributor_rows(instances: DataFrame, queries: DataFrame, kept: DataFrame | None, metric: str = "l2", digits: int | None = None) -> DataFrame:
    """Distances of the instances that can matter, with is_candidate; of all instances if ``kept`` is None."""
    if kept is None:
        return ranks.placed(instances, queries, metric, digits).withColumn("is_candidate", F.lit(True))
    # one row per query and contributor, so each instance meets only the queries to which it matters
    near = instances.join(kept.select("query_id", "object_id", "is_candidate"), "object_id").join(ranks.few(queries.withColumnRenamed("coords", "q_coords")), "query_id")
    d = distance(F.col("coords"), F.col("q_coords"), dimension(instances), metric)
    return near.withColumn("d", d if digits is None else F.round(d, digits)).drop("coords", "q_coords")


def prepared(instances: DataFrame, queries: DataFrame, k: int, metric: str, prune_regions: bool, buckets: int | None, kept: DataFrame | None, digits: int | None) -> tuple[DataFrame, int]:
    """Placed instances, and the buckets that their number asks for.  Boxes bound no angle, so cosine is never filtered."""
    if kept is None and prune_regions and metric != "cosine":
        kept = contributors(instances, queries, k, metric)
    if buckets is None:
        buckets = ranks.buckets_for(instances.count() if kept is None else prune.rows_of_a_query(kept))
    return contributor_rows(instances, queries, kept, metric, digits), buckets


def scores(instances: DataFrame, queries: DataFrame, k: int, score: str = "expected", metric: str = "l2", filtered: bool = True, buckets: int | None = None, phi: tuple[int, int] = (1, 2), digits: int | None = None, kept: DataFrame | None = None) -> DataFrame:
    """Exact scores of all candidates.  ``kept`` are contributors that an index has found already."""
    rows, buckets = prepared(instances, queries, k, metric, filtered, buckets, kept, digits)
    ranked = ranks.strictly_nearer(rows, buckets).where("is_candidate")
    return ranks.expected_rank(ranked) if score == "expected" else ranks.median_rank(ranked, phi)


def expected_rank_knn(instances: DataFrame, queries: DataFrame, k: int, prune: bool = True, metric: str = "l2", buckets: int | None = None, digits: int | None = None, kept: DataFrame | None = None) -> DataFrame:
    """The k objects of least expected rank for each query."""
    return rank_topk(scores(instances, queries, k, "expected", metric, prune, buckets, digits=digits, kept=kept), k)


def median_rank_knn(instances: DataFrame, queries: DataFrame, k: int, prune: bool = True, metric: str = "l2", strategy: str = "ranks", buckets: int | None = None, phi: tuple[int, int] = (1, 2), kept: DataFrame | None = None) -> DataFrame:
    """The k objects of least median (or phi-quantile) rank for each query.

    ``strategy="median_distance"`` first finds each object's median distance and then the mass of others nearer than that:
    one probe for each object instead of one for each instance.  Under independence both give the same.
    """
    if strategy == "ranks":
        return rank_topk(scores(instances, queries, k, "median", metric, prune, buckets, phi, kept=kept), k)
    rows, buckets = prepared(instances, queries, k, metric, prune, buckets, kept, None)
    rows = materialised(rows)
    middle = ranks.weighted_quantile(rows.where("is_candidate"), ["query_id", "object_id"], "d", "w", "w_total", phi)
    probes = middle.select("query_id", "object_id", F.col("quantile").alias("d"), F.lit(0.0).alias("p_"), F.lit(True).alias("probe"))
    masses = rows.select("query_id", "object_id", "d", ranks.share().alias("p_"), F.lit(False).alias("probe"))
    ranked = ranks.strictly_nearer(masses.unionByName(probes), buckets, F.col("p_")).where("probe")
    return rank_topk(ranked.select("query_id", "object_id", F.round("r", DECIMALS + 3).alias("score")), k)
