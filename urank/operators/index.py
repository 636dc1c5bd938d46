"""Summary pyramid: for every object a tree of bounding boxes with aggregated weights, as rows by level.

Level 0 is an object's region, the last level its instances; ``fanout`` instances (or nodes) that are neighbours in Morton
order share a node of the level above.  All trees have the height of the tallest; a shorter one has single-child nodes.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from urank.functions.geometry import morton
from urank.model import NODES, dimension
from urank.operators.prune import build_regions
from urank.sources.io import materialised

FANOUT = 32


def height(instances: DataFrame, fanout: int = FANOUT) -> int:
    """Number of the last level: that of instances."""
    return levels_for(instances.groupBy("object_id").agg(F.count("*").alias("n")).agg(F.max("n")).head()[0] or 1, fanout)


def levels_for(most: int, fanout: int) -> int:
    """The same for an object of ``most`` instances."""
    levels, size = 1, fanout
    while size < most:
        levels, size = levels + 1, size * fanout
    return levels


def build_pyramid(instances: DataFrame, fanout: int = FANOUT, max_level: int | None = None) -> DataFrame:
    """Nodes of all objects: object_id, level, node_id, parent_id, mbr_lo, mbr_hi, w, w_total, n_inst.

    Inside an object instances are numbered along the Morton curve, so a node is a range of numbers.
    """
    return pyramid(instances, fanout, build_regions(instances), max_level)[0]


def pyramid(instances: DataFrame, fanout: int, regions: DataFrame, max_level: int | None = None) -> tuple[DataFrame, int]:
    """The nodes over given regions, and the number of the last level."""
    dim = dimension(instances)
    if max_level is None:
        most = regions.agg(F.max("n_inst")).head()[0] or 1
        max_level = levels_for(most, fanout)
    last = max_level
    regions = regions.select("object_id", "mbr_lo", "mbr_hi")
    key = morton(F.col("coords"), F.col("mbr_lo"), F.col("mbr_hi"), dim)
    near = Window.partitionBy("object_id").orderBy("key_", "instance_id")
    numbered = instances.join(regions.hint("merge"), "object_id").withColumn("key_", key).withColumn("node_id", F.row_number().over(near).cast("long") - 1)
    numbered = materialised(numbered.select("object_id", "node_id", "coords", "w", "w_total"))  # every level is made from these
    level = numbered.select("object_id", "node_id", F.col("coords").alias("mbr_lo"), F.col("coords").alias("mbr_hi"), "w", "w_total", F.lit(1).cast("long").alias("n_inst"))
    out = _placed(level, last, fanout)
    for depth in range(last - 1, -1, -1):
        ends = [F.min(F.col("mbr_lo")[i]).alias(f"lo{i}") for i in range(dim)] + [F.max(F.col("mbr_hi")[i]).alias(f"hi{i}") for i in range(dim)]
        up = level.withColumn("node_id", F.expr(f"node_id div {fanout}") if depth else F.lit(0).cast("long"))
        level = (
            up.groupBy("object_id", "node_id")
            .agg(*ends, F.sum("w").alias("w"), F.max("w_total").alias("w_total"), F.sum("n_inst").alias("n_inst"))
            .select("object_id", "node_id", F.array(*(f"lo{i}" for i in range(dim))).alias("mbr_lo"), F.array(*(f"hi{i}" for i in range(dim))).alias("mbr_hi"), "w", "w_total", "n_inst")
        )
        out = out.unionByName(_placed(level, depth, fanout))
    return out, last


def _placed(level: DataFrame, depth: int, fanout: int) -> DataFrame:
    parent = F.expr(f"node_id div {fanout}") if depth > 1 else F.lit(0).cast("long")
    return level.withColumn("level", F.lit(depth)).withColumn("parent_id", parent).select(*NODES.names)
