"""A global index over object regions: regions packed along the Morton curve, and tiers of boxes above them.

Regions are sorted by the Morton number of their centres and numbered; ``FANOUT`` neighbours share a cell, as many cells a
cell of the tier above, until few are left.  A query meets the cells of the top tier and goes down only into those that can
hold a contributor, so of n regions it looks at about as many as it keeps.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from urank.functions.geometry import box_box_distance, morton
from urank.model import dimension
from urank.operators import prune
from urank.operators.ranks import few
from urank.sources.io import materialised

FANOUT = 64
#: Cells of the top tier, which every query meets, and regions that a task places.
TOP_CELLS, TASK_REGIONS, MAX_TASKS = 1024, 2048, 64
#: Tasks' ranges in a slab (a range of places that files are kept by).  Slabs are few: up to 32 folders the driver lists itself,
#: for more it starts a job with a task for each, and keeps a record of every task.
SLAB_TASKS = 8
_TASK_BITS = 33


@dataclass
class RegionIndex:
    """regions: region columns, pos (place on the curve), cell and slab; tiers: cells from the top down, each with parent."""

    regions: DataFrame
    tiers: list[DataFrame]


def place(regions: DataFrame) -> DataFrame:
    """Regions with pos, cell and slab, stored in that order; a slab is one range of the curve."""
    dim = dimension(regions, "mbr_lo")
    centre = F.transform(F.arrays_zip("mbr_lo", "mbr_hi"), lambda b: (b["mbr_lo"] + b["mbr_hi"]) / 2)
    rows = regions.withColumn("centre_", centre)
    ends = rows.agg(*(F.min(F.col("centre_")[i]).alias(f"lo{i}") for i in range(dim)), *(F.max(F.col("centre_")[i]).alias(f"hi{i}") for i in range(dim)))
    box = ends.select(F.array(*(f"lo{i}" for i in range(dim))).alias("lo_"), F.array(*(f"hi{i}" for i in range(dim))).alias("hi_"))
    key = morton(F.col("centre_"), F.col("lo_"), F.col("hi_"), dim, 16)
    rows = rows.crossJoin(F.broadcast(box)).withColumn("z_", key).drop("centre_", "lo_", "hi_")  # one row
    tasks = max(1, min(MAX_TASKS, regions.count() // TASK_REGIONS))
    placed = rows.repartitionByRange(tasks, "z_", "object_id").sortWithinPartitions("z_", "object_id").withColumn("pos", F.monotonically_increasing_id())
    return placed.select(*regions.columns, "pos", F.expr(f"pos div {FANOUT}").alias("cell"), F.shiftright("pos", _TASK_BITS).cast("int").alias("task_")).withColumn("slab", F.expr(f"task_ div {SLAB_TASKS}").cast("int")).drop("task_")


def tiers_over(regions: DataFrame) -> list[DataFrame]:
    """Tiers of cells over placed regions, from the top down: cell, parent, mbr_lo, mbr_hi, n_obj."""
    dim = dimension(regions, "mbr_lo")
    below = regions.select("cell", "mbr_lo", "mbr_hi", F.lit(1).cast("long").alias("n_obj"))
    out: list[DataFrame] = []
    while True:
        ends = [F.min(F.col("mbr_lo")[i]).alias(f"lo{i}") for i in range(dim)] + [F.max(F.col("mbr_hi")[i]).alias(f"hi{i}") for i in range(dim)]
        per = below.groupBy("cell").agg(*ends, F.sum("n_obj").alias("n_obj"))
        boxes = [F.array(*(f"{e}{i}" for i in range(dim))).alias(f"mbr_{e}") for e in ("lo", "hi")]
        tier = materialised(per.select("cell", F.expr(f"cell div {FANOUT}").alias("parent"), *boxes, "n_obj"))
        out.insert(0, tier)
        if tier.count() <= TOP_CELLS or len(out) == 6:
            return out
        below = tier.select(F.col("parent").alias("cell"), "mbr_lo", "mbr_hi", "n_obj")


def build(regions: DataFrame) -> RegionIndex:
    """An index over a table of regions."""
    placed = materialised(place(regions))
    return RegionIndex(placed, tiers_over(placed))


def near_cells(met: DataFrame, k: int) -> DataFrame:
    """The cells (query_id, cell, d_lo, d_hi, n_obj) that can hold a contributor.

    The least distance within which whole cells hold k objects bounds the k-th smallest greatest distance; the greatest
    distance of a cell that begins within that bounds the contributors.
    """
    whole = Window.partitionBy("query_id")
    held = F.sum("n_obj").over(whole.orderBy("d_hi").rangeBetween(Window.unboundedPreceding, Window.currentRow))
    far = F.lit(float("inf"))
    d_k = F.coalesce(F.min(F.when(F.col("held_") >= k, F.col("d_hi"))).over(whole), far)
    d_f = F.max(F.when(F.col("d_lo") <= F.col("d_k_"), F.col("d_hi"))).over(whole)
    told = met.withColumn("held_", held).withColumn("d_k_", d_k).withColumn("d_f_", d_f)
    return told.where("d_lo <= d_f_").select("query_id", "cell")


def region_filter(index: RegionIndex, queries: DataFrame, k: int, metric: str = "l2") -> DataFrame:
    """Contributors of every query (points or boxes), stored: query_id, object_id, n_inst, pos, slab, d_lo, d_hi, is_candidate."""
    boxes = few(prune.as_boxes(queries).select("query_id", "q_lo", "q_hi"))
    dim = dimension(index.regions, "mbr_lo")
    lo, hi = box_box_distance(F.col("mbr_lo"), F.col("mbr_hi"), F.col("q_lo"), F.col("q_hi"), dim, metric)
    kept = None
    for tier in index.tiers:
        met = tier.crossJoin(boxes) if kept is None else tier.join(kept, tier["parent"] == kept["up_"]).join(boxes, "query_id")
        kept = near_cells(met.select("query_id", "cell", lo.alias("d_lo"), hi.alias("d_hi"), "n_obj"), k).withColumnRenamed("cell", "up_")
    met = index.regions.join(kept, index.regions["cell"] == kept["up_"]).join(boxes, "query_id")
    found = met.select("query_id", "object_id", "n_inst", "pos", "slab", lo.alias("d_lo"), hi.alias("d_hi"))
    return materialised(prune.filter_intervals(materialised(found), k))
