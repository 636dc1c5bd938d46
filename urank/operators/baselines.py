"""Methods to compare with: plain forms of the same answers, and other meanings of "nearest"."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from urank.model import DECIMALS
from urank.operators import exact, index, prune, ranks, worlds
from urank.sources.io import materialised


def full_scan_knn(instances: DataFrame, queries: DataFrame, k: int, score: str = "expected", metric: str = "l2", phi: tuple[int, int] = (1, 2), kept: DataFrame | None = None) -> DataFrame:
    """The plain exact technique on the objects that the region filter leaves: every instance of every one is read, all
    of them are scored, and nothing else is pruned.

    Masses are gathered by distance into one table of distinct values, summed up along it, and looked up by every instance;
    the own object's nearer mass is taken off.
    """
    kept = (exact.contributors(instances, queries, k, metric) if metric != "cosine" else None) if kept is None else kept
    rows = materialised(exact.contributor_rows(instances, queries, kept, metric).withColumn("p_", ranks.share()))
    n = rows.count() if kept is None else prune.rows_of_a_query(kept)
    masses = rows.groupBy("query_id", "d").agg(F.sum("p_").alias("here_"))
    table = ranks.prefix_sum(masses, ["query_id"], ["d"], {"upto_": F.col("here_")}, ranks.buckets_for(n))
    table = table.select("query_id", "d", (F.col("upto_") - F.col("here_")).alias("before_"))
    own = Window.partitionBy("query_id", "object_id").orderBy("d").rangeBetween(Window.unboundedPreceding, Window.currentRow)
    own_before = F.sum("p_").over(own) - F.sum("p_").over(Window.partitionBy("query_id", "object_id", "d"))
    ranked = rows.withColumn("own_", own_before).join(table, ["query_id", "d"]).withColumn("r", F.greatest(F.col("before_") - F.col("own_"), F.lit(0.0)))
    return exact.rank_topk(ranks.expected_rank(ranked) if score == "expected" else ranks.median_rank(ranked, phi), k)


def full_scan_accesses(kept: DataFrame, fanout: int = index.FANOUT) -> DataFrame:
    """Leaves that the full scan reads for each query, from its contributors: query_id, probed."""
    return kept.groupBy("query_id").agg(F.sum(F.ceil(F.col("n_inst") / fanout)).cast("long").alias("probed"))


def enumerate_knn(instances: DataFrame, queries: DataFrame, k: int, score: str = "expected", metric: str = "l2", phi: tuple[int, int] = (1, 2)) -> DataFrame:
    """By all possible worlds: ground truth for tiny data."""
    every, prob = worlds.enumerate_worlds(instances)
    ranked = ranks.world_ranks(every, queries, metric)
    found = ranks.expected_rank_from_worlds(ranked, prob) if score == "expected" else ranks.median_rank_from_worlds(ranked, prob, phi=phi)
    return exact.rank_topk(found, k)


def instance_ranks_bruteforce(rows: DataFrame) -> DataFrame:
    """Ranks by comparing every pair of placed instances (query_id, object_id, instance_id, d, w, w_total)."""
    other = rows.select(F.col("query_id").alias("q_"), F.col("object_id").alias("o_"), F.col("d").alias("d_"), ranks.share().alias("p_"))
    nearer = (F.col("q_") == F.col("query_id")) & (F.col("d_") < F.col("d")) & (F.col("o_") != F.col("object_id"))
    joined = rows.join(other, nearer, "left")
    return joined.groupBy("query_id", "object_id", "instance_id", "w", "w_total").agg(F.coalesce(F.sum("p_"), F.lit(0.0)).alias("r"))


def selfjoin_knn(instances: DataFrame, queries: DataFrame, k: int, score: str = "expected", metric: str = "l2", phi: tuple[int, int] = (1, 2)) -> DataFrame:
    """By the definition: a range self-join over the contributors."""
    rows = exact.prepared(instances, queries, k, metric, True, 0, None, None)[0]
    ranked = instance_ranks_bruteforce(rows).join(rows.where("is_candidate").select("query_id", "object_id").distinct(), ["query_id", "object_id"], "left_semi")
    return exact.rank_topk(ranks.expected_rank(ranked) if score == "expected" else ranks.median_rank(ranked, phi), k)


def nn_probability_from_worlds(drawn: DataFrame, queries: DataFrame, k: int, metric: str = "l2") -> DataFrame:
    """The k objects that are most often nearest: query_id, object_id, prob."""
    total = drawn.select("world_id").distinct().count()
    first = ranks.world_ranks(drawn, queries, metric).where("rank_ = 0").groupBy("query_id", "object_id").agg((F.count("*") / F.lit(float(total))).alias("prob"))
    number = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("prob"), "object_id"))
    return first.withColumn("n_", number).where(F.col("n_") <= k).select("query_id", "object_id", F.round("prob", DECIMALS).alias("prob"))


def nn_probability_knn(instances: DataFrame, queries: DataFrame, k: int, metric: str = "l2") -> DataFrame:
    """The same under independence and without ties: sum over instances of p times the product over other objects of their
    mass farther away.

    The product runs as a sum of logarithms of factors that change when an instance is passed; objects that are wholly
    nearer are counted, because their factor is zero.
    """
    rows = ranks.placed(instances, queries, metric).withColumn("p_", ranks.share())
    passed = F.least(F.sum("p_").over(Window.partitionBy("query_id", "object_id").orderBy("d").rangeBetween(Window.unboundedPreceding, 0)), F.lit(1.0))
    rows = rows.withColumn("after_", F.round(1 - passed, 12)).withColumn("before_", F.round(1 - passed + F.sum("p_").over(Window.partitionBy("query_id", "object_id", "d")), 12))
    gone = (F.col("after_") <= 0).cast("int")
    step = F.when(F.col("after_") > 0, F.log(F.col("after_")) - F.log("before_")).otherwise(-F.log("before_"))
    # one step for each object and distance
    first = F.row_number().over(Window.partitionBy("query_id", "object_id", "d").orderBy("instance_id")) == 1
    rows = rows.withColumn("step_", F.when(first, step).otherwise(F.lit(0.0))).withColumn("gone_", F.when(first, gone).otherwise(F.lit(0)))
    nearer = Window.partitionBy("query_id").orderBy("d").rangeBetween(Window.unboundedPreceding, 0)
    peers = Window.partitionBy("query_id", "d")
    own = Window.partitionBy("query_id", "object_id").orderBy("d").rangeBetween(Window.unboundedPreceding, 0)
    own_peers = Window.partitionBy("query_id", "object_id", "d")
    others = lambda c: F.sum(c).over(nearer) - F.sum(c).over(peers) - (F.sum(c).over(own) - F.sum(c).over(own_peers))
    alive = F.when(others("gone_") > 0, F.lit(0.0)).otherwise(F.exp(others("step_")))
    prob = rows.withColumn("alive_", alive).groupBy("query_id", "object_id").agg(F.sum(F.col("p_") * F.col("alive_")).alias("prob"))
    number = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc(F.round("prob", DECIMALS)), "object_id"))
    return prob.withColumn("n_", number).where(F.col("n_") <= k).select("query_id", "object_id", F.round("prob", DECIMALS).alias("prob"))


def expected_distance_knn(instances: DataFrame, queries: DataFrame, k: int, metric: str = "l1") -> DataFrame:
    """The k objects of least mean distance: query_id, rank_no, object_id, score."""
    mean = ranks.placed(instances, queries, metric).groupBy("query_id", "object_id").agg(F.sum(F.col("d") * ranks.share()).alias("score"))
    return exact.rank_topk(mean, k)


def set_probability_knn(drawn: DataFrame, queries: DataFrame, k: int, tau: float = 0.0, metric: str = "l2") -> DataFrame:
    """Sets of k nearest and how often each occurs, at least ``tau``: query_id, members, prob."""
    total = drawn.select("world_id").distinct().count()
    rows = ranks.placed(drawn, queries, metric)
    near = rows.withColumn("n_", F.row_number().over(Window.partitionBy("query_id", "world_id").orderBy("d", "object_id"))).where(F.col("n_") <= k)
    sets = near.groupBy("query_id", "world_id").agg(F.array_join(F.array_sort(F.collect_list("object_id")), ",").alias("members"))  # k ids
    return sets.groupBy("query_id", "members").agg(F.round(F.count("*") / F.lit(float(total)), DECIMALS).alias("prob")).where(F.col("prob") >= tau)
