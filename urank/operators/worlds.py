"""Possible worlds: enumerated, sampled in advance, or given from outside (where objects may be correlated)."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from urank.functions.geometry import hash_uniform
from urank.model import WORLDS


#: Objects of a data set whose worlds are enumerated.
MAX_OBJECTS = 200
#: Draws that a task makes.
TASK_DRAWS = 1_000_000


def enumerate_worlds(instances: DataFrame, max_worlds: int = 1_000_000) -> tuple[DataFrame, DataFrame]:
    """All worlds of a tiny data set, and their probabilities: ground truth only.

    The number of worlds is checked before any is made.
    """
    # an object of one instance adds no world; enough others, of two or more, make too many
    several = instances.groupBy("object_id").count().where("count > 1").select("count").limit(64).collect()
    total = math.prod(r[0] for r in several)
    if total > max_worlds:
        raise ValueError(f"over {max_worlds} worlds")
    if instances.groupBy("object_id").count().limit(MAX_OBJECTS + 1).count() > MAX_OBJECTS:
        raise ValueError(f"over {MAX_OBJECTS} objects: a world is one row while worlds are made")
    objects = sorted(r[0] for r in instances.select("object_id").distinct().collect())
    combined = None
    for o in objects:
        own = instances.where(F.col("object_id") == o).select(F.struct("object_id", "instance_id", "coords", (F.col("w") / F.col("w_total")).alias("p")).alias("one"))
        combined = own.select(F.array("one").alias("all")) if combined is None else combined.crossJoin(F.broadcast(own)).select(F.concat("all", F.array("one")).alias("all"))
    order = Window.orderBy(F.transform("all", lambda x: x["instance_id"]))
    numbered = combined.withColumn("world_id", F.row_number().over(order) - 1)
    prob = numbered.select("world_id", F.aggregate("all", F.lit(1.0), lambda s, x: s * x["p"]).alias("prob"))
    return numbered.select("world_id", F.explode("all").alias("x")).select("world_id", "x.object_id", "x.instance_id", "x.coords"), prob


def draw(seed: int, world: Column, owner: Column) -> Column:
    """The uniform number by which an owner's instance is drawn in a world: the same however data are partitioned."""
    return hash_uniform(F.lit(seed), world, owner)


def sample_worlds(instances: DataFrame, s: int, seed: int = 1) -> DataFrame:
    """``s`` independent worlds: world_id, object_id, instance_id, coords.

    Equal weights: the drawn number points to an instance's place.  Other weights: the draw falls into one range of running
    weights; draws and ranges meet in one ordered pass per object, so nothing is multiplied out.

    There are ``s`` draws for an object, which estimates of sizes do not see: a table of draws would look small enough to be
    sent to the driver for a broadcast, and its objects to be one task's work.  So the join names its method, and objects
    are dealt to as many tasks as their draws ask for.
    """
    own = Window.partitionBy("object_id")
    running = F.sum("w").over(own.orderBy("instance_id").rowsBetween(Window.unboundedPreceding, 0))
    ranges = instances.select("object_id", "instance_id", "coords", (running - F.col("w")).alias("from_"), F.max("w").over(own).alias("most_"), F.min("w").over(own).alias("least_"))
    objects = instances.groupBy("object_id").agg(F.max("w_total").alias("w_total"), F.max("w").alias("most_"), F.min("w").alias("least_"))
    n = instances.agg(F.approx_count_distinct("object_id")).head()[0]
    draws = objects.repartition(max(1, -(-n * s // TASK_DRAWS)), "object_id")
    draws = draws.select("object_id", "w_total", "most_", "least_", F.explode(F.sequence(F.lit(0), F.lit(s - 1))).alias("world_id"))
    target = F.floor(draw(seed, F.col("world_id"), F.col("object_id")) * F.col("w_total")).cast("long")
    draws = draws.withColumn("target_", target)
    is_even, is_uneven = "most_ = 1 and least_ = 1", "most_ > 1 or least_ > 1"
    even = draws.where(is_even).select("world_id", "object_id", F.col("target_").alias("from_"))
    by_place = even.join(ranges.where(is_even).select("object_id", "from_", "instance_id", "coords").hint("merge"), ["object_id", "from_"]).select(*WORLDS.names)
    # draws take the last range that begins at or before them
    uneven = draws.where(is_uneven).select("object_id", F.col("target_").alias("at_"), F.lit(1).alias("kind_"), "world_id")
    starts = ranges.where(is_uneven).select("object_id", F.col("from_").alias("at_"), F.lit(0).alias("kind_"), F.struct("instance_id", "coords").alias("one_"))
    both = uneven.unionByName(starts, allowMissingColumns=True)
    last = F.last("one_", ignorenulls=True).over(own.orderBy("at_", "kind_").rowsBetween(Window.unboundedPreceding, 0))
    by_range = both.withColumn("one_", last).where("kind_ = 1").select("world_id", "object_id", "one_.instance_id", "one_.coords")
    return by_place.unionByName(by_range.select(*WORLDS.names))


def from_table(df: DataFrame, world: str = "world_id", obj: str = "object_id", coords: str = "coords", prob: str | None = None) -> tuple[DataFrame, DataFrame | None]:
    """Worlds given from outside, each with one position for an object; checked for that."""
    rows = df.select(F.col(world).cast("int").alias("world_id"), F.col(obj).cast("long").alias("object_id"), F.col(world).cast("long").alias("instance_id"), F.col(coords).alias("coords"))
    twice = rows.groupBy("world_id", "object_id").count().where("count > 1").limit(1).count()
    if twice:
        raise ValueError("an object has several positions in one world")
    worlds, objects = rows.select("world_id").distinct().count(), rows.select("object_id").distinct().count()
    if rows.count() != worlds * objects:
        raise ValueError("an object has no position in some world")
    chances = None if prob is None else df.groupBy(F.col(world).cast("int").alias("world_id")).agg(F.max(prob).alias("prob"))
    return rows, chances
