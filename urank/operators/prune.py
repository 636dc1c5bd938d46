"""Region filter: objects that cannot be among the k nearest, and objects that cannot matter to those that can."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from urank.functions.geometry import box_box_distance
from urank.model import dimension
from urank.operators.ranks import few
from urank.sources.io import materialised


def build_regions(instances: DataFrame) -> DataFrame:
    """Bounding box of each object: object_id, mbr_lo, mbr_hi, w_total, n_inst."""
    dim = dimension(instances)
    ends = [F.min(F.col("coords")[i]).alias(f"lo{i}") for i in range(dim)] + [F.max(F.col("coords")[i]).alias(f"hi{i}") for i in range(dim)]
    per = instances.groupBy("object_id").agg(*ends, F.max("w_total").alias("w_total"), F.count("*").alias("n_inst"))
    return per.select("object_id", F.array(*(f"lo{i}" for i in range(dim))).alias("mbr_lo"), F.array(*(f"hi{i}" for i in range(dim))).alias("mbr_hi"), "w_total", "n_inst")


def as_boxes(queries: DataFrame) -> DataFrame:
    """Query points as boxes without extent; boxes stay."""
    return queries if "q_lo" in queries.columns else queries.select("query_id", F.col("coords").alias("q_lo"), F.col("coords").alias("q_hi"))


def region_intervals(regions: DataFrame, queries: DataFrame, metric: str = "l2") -> DataFrame:
    """Least and greatest distance of every region to every query: query_id, object_id, n_inst, d_lo, d_hi.

    Every region meets every query; ``region_index.region_filter`` looks at few of them.
    """
    dim = dimension(regions, "mbr_lo")
    lo, hi = box_box_distance(F.col("mbr_lo"), F.col("mbr_hi"), F.col("q_lo"), F.col("q_hi"), dim, metric)
    return regions.crossJoin(few(as_boxes(queries))).select("query_id", "object_id", "n_inst", lo.alias("d_lo"), hi.alias("d_hi"))


def filter_intervals(found: DataFrame, k: int) -> DataFrame:
    """Contributors among region intervals, with is_candidate and the intervals' other columns.

    The k-th smallest greatest distance bounds the candidates; the greatest distance of a candidate bounds the objects that
    can be nearer than one.  Both thresholds are a row per query; the ranking keeps k rows of each partition and query
    before it shuffles.
    """
    kth = found.withColumn("n_", F.row_number().over(Window.partitionBy("query_id").orderBy("d_hi", "object_id"))).where(F.col("n_") <= k)
    with_k = found.join(kth.groupBy("query_id").agg(F.max("d_hi").alias("d_k")), "query_id")
    d_f = with_k.where("d_lo <= d_k").groupBy("query_id").agg(F.max("d_hi").alias("d_f"))
    kept = with_k.join(d_f, "query_id").where("d_lo <= d_f")
    return kept.withColumn("is_candidate", F.col("d_lo") <= F.col("d_k")).drop("d_k", "d_f")


def region_filter(regions: DataFrame, queries: DataFrame, k: int, metric: str = "l2") -> DataFrame:
    """Contributors of every query, stored: query_id, object_id, n_inst, d_lo, d_hi, is_candidate."""
    return materialised(filter_intervals(materialised(region_intervals(regions, queries, metric)), k))


def rows_of_a_query(kept: DataFrame) -> int:
    """Instances that the contributors of one query have, for the query with most."""
    return kept.groupBy("query_id").agg(F.sum("n_inst").alias("n")).agg(F.max("n")).head()[0] or 0
