"""Ranks of instances and objects: by possible worlds, and by masses of nearer instances under independence."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from urank.functions.geometry import distance
from urank.model import DECIMALS, dimension
from urank.sources.io import materialised

#: A table of so many rows may be broadcast; a larger one is joined by a shuffle.
MAX_BROADCAST_ROWS = 200_000
#: Rows of one query that a task orders; a query of more is cut into buckets.
BUCKET_ROWS = 200_000


def few(rows: DataFrame) -> DataFrame:
    """The table, marked for broadcast if its size allows that; else as it is, for a shuffled join."""
    return F.broadcast(rows) if rows.limit(MAX_BROADCAST_ROWS + 1).count() <= MAX_BROADCAST_ROWS else rows


def buckets_for(rows: int | None) -> int:
    """Buckets for a query of so many rows; none if one task can order them."""
    return 0 if not rows or rows <= BUCKET_ROWS else -(-rows // BUCKET_ROWS)


def placed(instances: DataFrame, queries: DataFrame, metric: str = "l2", digits: int | None = None) -> DataFrame:
    """Distances d of all instances to all query points; other columns of both sides stay."""
    dim = dimension(instances)
    q = few(queries.withColumnRenamed("coords", "q_coords"))
    d = distance(F.col("coords"), F.col("q_coords"), dim, metric)
    return instances.crossJoin(q).withColumn("d", d if digits is None else F.round(d, digits)).drop("coords", "q_coords")


def share() -> Column:
    """Probability of an instance."""
    return F.col("w") / F.col("w_total")


def with_buckets(df: DataFrame, keys: list[str], column: str, buckets: int) -> DataFrame:
    """Add bucket_: the place of a value among approximate quantiles of its key, so that equal values share a bucket.

    The cuts decide where rows go, never what comes out.
    """
    parts = [k / buckets for k in range(1, buckets)]
    cuts = df.groupBy(*keys).agg(F.percentile_approx(column, F.array(*map(F.lit, parts)), 1000).alias("cuts_"))
    cut = df.join(few(cuts), keys) if keys else df.crossJoin(F.broadcast(cuts))  # one row
    return cut.withColumn("bucket_", F.size(F.filter("cuts_", lambda c: c < F.col(column)))).drop("cuts_")


def _up_to(keys: list[str], order: list[str]) -> Window:
    """All rows of the key up to this one and its equals (RANGE frames with unbounded ends treat equal rows as peers)."""
    return Window.partitionBy(*keys).orderBy(*order).rangeBetween(Window.unboundedPreceding, Window.currentRow)


def _offsets(cut: DataFrame, keys: list[str], values: dict[str, Column], largest: bool = False) -> DataFrame:
    """Per key and bucket the sums (or maxima) of the buckets before it (o_*)."""
    over = F.max if largest else F.sum
    sums = cut.groupBy(*keys, "bucket_").agg(*(over(v).alias(f"s_{n}") for n, v in values.items()))
    before = (Window.partitionBy(*keys) if keys else Window.partitionBy(F.lit(0))).orderBy("bucket_").rowsBetween(Window.unboundedPreceding, -1)
    found = {n: over(f"s_{n}").over(before) for n in values}
    return sums.select(*keys, "bucket_", *((c if largest else F.coalesce(c, F.lit(0))).alias(f"o_{n}") for n, c in found.items()))


def prefix_sum(df: DataFrame, keys: list[str], order: list[str], values: dict[str, Column], buckets: int = 0) -> DataFrame:
    """Running sums per key over rows ordered by ``order``; rows that are equal in the order are all included.

    With ``buckets`` sums of whole buckets come from a small table and only the rest from a window inside a bucket.  A
    single key then spreads over as many tasks as there are buckets.
    """
    if buckets < 2:
        return df.withColumns({n: F.sum(v).over(_up_to(keys, order)) for n, v in values.items()})
    cut = with_buckets(df, keys, order[0], buckets)
    by = [*keys, "bucket_"]
    local = cut.withColumns({n: F.sum(v).over(_up_to(by, order)) for n, v in values.items()})
    joined = local.join(few(_offsets(cut, keys, values)), by)
    return joined.withColumns({n: F.col(n) + F.col(f"o_{n}") for n in values}).drop("bucket_", *(f"o_{n}" for n in values))


def strictly_nearer(rows: DataFrame, buckets: int = 0, value: Column | None = None) -> DataFrame:
    """Add ``r``: the mass of other objects' instances strictly nearer to the query (columns query_id, object_id, d, w).

    All mass up to and including the row's distance, less the mass at exactly that distance, less the same of the own
    object.  With buckets the sums over a query and those over one of its objects are both cut, so neither a query nor an
    object is one task's work.
    """
    rows = rows.withColumn("p_", share() if value is None else value)
    cut, inside, offsets = rows, [], []
    if buckets > 1:
        cut, inside = materialised(with_buckets(rows, ["query_id"], "d", buckets)), ["bucket_"]
        for keys, name in ((["query_id"], "all_"), (["query_id", "object_id"], "own_")):
            offsets.append((keys, name, _offsets(cut, keys, {name: F.col("p_")})))
    query, own = ["query_id", *inside], ["query_id", "object_id", *inside]
    cut = cut.withColumns({
        "all_": F.sum("p_").over(_up_to(query, ["d"])) - F.sum("p_").over(Window.partitionBy(*query, "d")),
        "own_": F.sum("p_").over(_up_to(own, ["d"])) - F.sum("p_").over(Window.partitionBy(*own, "d")),
    })
    for keys, name, table in offsets:
        cut = cut.join(few(table) if keys == ["query_id"] else table, [*keys, "bucket_"]).withColumn(name, F.col(name) + F.col(f"o_{name}")).drop(f"o_{name}")
    return cut.withColumn("r", F.greatest(F.col("all_") - F.col("own_"), F.lit(0.0))).drop("all_", "own_", "p_", *inside)


def instance_ranks(instances: DataFrame, queries: DataFrame, metric: str = "l2", buckets: int | None = None, digits: int | None = None) -> DataFrame:
    """Ranks r of all instances under independence.  Without a number of buckets the instances are counted for one."""
    buckets = buckets_for(instances.count()) if buckets is None else buckets
    return strictly_nearer(placed(instances, queries, metric, digits), buckets)


def weighted_quantile(df: DataFrame, keys: list[str], value: str, w: str = "w", total: str | None = None, phi: tuple[int, int] = (1, 2)) -> DataFrame:
    """Lower weighted quantile: the least value whose running weight reaches num/den of the total (exact integers).

    ``total`` names a column with the total where rows may have been left out; otherwise it is the rows' sum.
    """
    num, den = phi
    running = F.sum(w).over(_up_to(keys, [value]))
    whole = F.col(total) if total else F.sum(w).over(Window.partitionBy(*keys))
    reached = df.withColumn("cum_", running).withColumn("whole_", whole).where(F.col("cum_") * den >= F.col("whole_") * num)
    return reached.groupBy(*keys).agg(F.min(value).alias("quantile"))


def expected_rank(ranked: DataFrame) -> DataFrame:
    """Weighted mean rank of each object: query_id, object_id, score."""
    return ranked.groupBy("query_id", "object_id").agg(F.sum(F.col("r") * share()).alias("score"))


def median_rank(ranked: DataFrame, phi: tuple[int, int] = (1, 2)) -> DataFrame:
    """Weighted lower median rank of each object: query_id, object_id, score."""
    steady = ranked.withColumn("r", F.round("r", DECIMALS + 3))  # equal ranks must be equal despite summation order
    return weighted_quantile(steady, ["query_id", "object_id"], "r", "w", "w_total", phi).withColumnRenamed("quantile", "score")


def median_distance(instances: DataFrame, queries: DataFrame, metric: str = "l2", phi: tuple[int, int] = (1, 2)) -> DataFrame:
    """Weighted lower median distance of each object: query_id, object_id, md."""
    return weighted_quantile(placed(instances, queries, metric), ["query_id", "object_id"], "d", "w", "w_total", phi).withColumnRenamed("quantile", "md")


# ranks from possible worlds


def world_ranks(worlds: DataFrame, queries: DataFrame, metric: str = "l2") -> DataFrame:
    """In each world, the number of objects strictly nearer: query_id, world_id, object_id, instance_id, rank_."""
    rows = placed(worlds, queries, metric)
    return rows.withColumn("rank_", (F.rank().over(Window.partitionBy("query_id", "world_id").orderBy("d")) - 1).cast("double"))


def _weighted(ranks: DataFrame, prob: DataFrame | None) -> DataFrame:
    if prob is None:
        return ranks.withColumn("prob", F.lit(1.0))
    return ranks.join(prob.select("world_id", "prob"), "world_id")


def instance_rank_from_worlds(ranks: DataFrame, prob: DataFrame | None = None) -> DataFrame:
    """Mean rank of an object over the worlds in which it is at an instance; holds for correlated objects too."""
    per = _weighted(ranks, prob).groupBy("query_id", "object_id", "instance_id")
    return per.agg((F.sum(F.col("rank_") * F.col("prob")) / F.sum("prob")).alias("r"), F.sum("prob").alias("p"), F.count("*").alias("copies"))


def expected_rank_from_worlds(ranks: DataFrame, prob: DataFrame | None = None) -> DataFrame:
    """Mean rank of an object over the worlds."""
    return _weighted(ranks, prob).groupBy("query_id", "object_id").agg((F.sum(F.col("rank_") * F.col("prob")) / F.sum("prob")).alias("score"))


def median_rank_from_worlds(ranks: DataFrame, prob: DataFrame | None = None, weight: str = "copies", phi: tuple[int, int] = (1, 2)) -> DataFrame:
    """Median over an object's instances of their mean ranks.

    Weights: the worlds' probabilities where given, else ``copies`` (times an instance was drawn) or ``distinct``.
    """
    per = instance_rank_from_worlds(ranks, prob).withColumn("r", F.round("r", DECIMALS + 3))
    if prob is not None:
        per = per.withColumn("w", F.round(F.col("p") * F.lit(1e12)).cast("long"))
    else:
        per = per.withColumn("w", F.col("copies") if weight == "copies" else F.lit(1).cast("long"))
    return weighted_quantile(per, ["query_id", "object_id"], "r", "w", phi=phi).withColumnRenamed("quantile", "score")
