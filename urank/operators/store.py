"""Stored indexes: regions with their tiers, the pyramid, and sampled worlds, made once and used by every query.

All files are ordered by the objects' places on the Morton curve and kept by slab (a range of places), so the contributors
of a query, which are neighbours, lie in few folders, and there in one range of places; the pyramid is kept by level too,
and worlds by blocks of numbers.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field
from functools import reduce
from operator import or_

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from urank.operators import index, prune, refine, region_index, worlds
from urank.sources.io import materialised, release

#: A read names its slabs if it needs at most so many; else it reads all.
MAX_NAMED_SLABS = 256
#: Worlds in a block, and places of a file.
BLOCK_WORLDS, FILE_PLACES = 50, 16_384


@dataclass
class RankIndex:
    """A stored index.  ``contributors`` come first; the other tables are read for their slabs alone."""

    spark: SparkSession
    path: str
    last: int
    samples: int
    n_tiers: int
    _tables: dict[str, DataFrame] = field(default_factory=dict)
    #: Tables that are not written yet, and what writes them.
    _waiting: dict[str, Callable[[], None]] = field(default_factory=dict)

    def table(self, name: str) -> DataFrame:
        """One of its tables; its folders are listed once, and a table that still waits is written first."""
        if name not in self._tables:
            self.write(name)
            self._tables[name] = self.spark.read.parquet(f"{self.path}/{name}")
        return self._tables[name]

    def write(self, *names: str) -> None:
        """Write tables that wait."""
        for name in names:
            if name in self._waiting:
                self._waiting[name]()
                del self._waiting[name]

    def regions(self) -> region_index.RegionIndex:
        """The global index."""
        return region_index.RegionIndex(self.table("regions"), [self.table(f"tier{t}") for t in range(self.n_tiers)])

    def contributors(self, queries: DataFrame, k: int, metric: str = "l2") -> DataFrame:
        """The region filter's rows for points or boxes."""
        return region_index.region_filter(self.regions(), queries, k, metric)

    def _of(self, table: str, kept: DataFrame | None) -> DataFrame:
        rows = self.table(table)
        if kept is None:
            return rows
        places = kept.groupBy("slab").agg(F.min("pos").alias("first"), F.max("pos").alias("last")).limit(MAX_NAMED_SLABS + 1).collect()
        if len(places) > MAX_NAMED_SLABS:
            return rows
        near = ((F.col("slab") == r["slab"]) & F.col("pos").between(r["first"], r["last"]) for r in places)
        return rows.where(F.col("slab").isin([r["slab"] for r in places])).where(reduce(or_, near, F.lit(False)))

    def nodes(self, kept: DataFrame | None = None) -> DataFrame:
        """The pyramid; of the contributors' slabs if ``kept`` is given."""
        return self._of("nodes", kept)

    def instances(self, kept: DataFrame | None = None) -> DataFrame:
        """The instances: the pyramid's last level."""
        rows = self.nodes(kept).where(F.col("level") == self.last)
        return rows.select("object_id", F.col("node_id").alias("instance_id"), F.col("mbr_lo").alias("coords"), "w", "w_total")

    def worlds(self, kept: DataFrame | None = None, s: int | None = None) -> DataFrame:
        """The first ``s`` sampled worlds (all without a number)."""
        if not self.samples:
            raise ValueError("the index was built without worlds")
        rows = self._of("worlds", kept)
        if s is not None:
            rows = rows.where((F.col("block") <= (s - 1) // BLOCK_WORLDS) & (F.col("world_id") < s))
        return rows.drop("block")

    def refined(self, queries: DataFrame, k: int, score: str = "expected", metric: str = "l2", phi: tuple[int, int] = (1, 2), log: refine.RoundLog | None = None) -> DataFrame:
        """The k nearest of point queries by refinement down the stored pyramid."""
        kept = self.contributors(queries, k, metric)
        return refine.refine_knn(self.nodes(kept), queries, k, score, metric, phi, log, kept, self.last)


def build(instances: DataFrame, path: str, fanout: int = index.FANOUT, samples: int = 0, seed: int = 1, whole: bool = True) -> RankIndex:
    """Make and store an index.

    Without ``whole`` the pyramid and the worlds wait until something reads them; such an index is for its session alone.
    """
    spark = instances.sparkSession
    instances = materialised(instances)  # every table is made from these
    region_index.place(materialised(prune.build_regions(instances))).write.parquet(f"{path}/regions")
    regions = spark.read.parquet(f"{path}/regions")
    tiers = region_index.tiers_over(regions)
    for t, tier in enumerate(tiers):
        tier.write.parquet(f"{path}/tier{t}")
    places = regions.select("object_id", "pos", "slab")
    most, n, slabs = regions.agg(F.max("n_inst"), F.count("*"), F.count_distinct("slab")).head()
    last = index.levels_for(most or 1, fanout)
    # one file for a folder, or for a range of places in it; such keys are known, so nothing is sampled for their ranges
    ranges = [F.expr(f"pos div {FILE_PLACES}")] if n > slabs * FILE_PLACES else []

    def write(rows: DataFrame, name: str, folders: list[str], order: list[str]) -> None:
        # places grow with the data, so they are never sent to the driver for a broadcast, whatever the session allows
        placed = rows.join(places.hint("merge"), "object_id").repartition(*folders, *ranges)
        placed.sortWithinPartitions(*folders, *order).write.partitionBy(*folders).parquet(f"{path}/{name}")

    def write_nodes() -> None:
        write(index.pyramid(instances, fanout, regions, last)[0], "nodes", ["level", "slab"], ["pos", "node_id"])

    def write_worlds() -> None:
        drawn = worlds.sample_worlds(instances, samples, seed).withColumn("block", F.floor(F.col("world_id") / BLOCK_WORLDS).cast("int"))
        write(drawn, "worlds", ["slab", "block"], ["pos", "world_id"])

    found = RankIndex(spark, path, last, samples, len(tiers), _waiting={"nodes": write_nodes} | ({"worlds": write_worlds} if samples else {}))
    if whole:
        found.write("nodes", "worlds")
        release(instances)
    spark.createDataFrame([(last, samples, len(tiers))], "last int, samples int, n_tiers int").coalesce(1).write.parquet(f"{path}/meta")
    return found


def open_index(spark: SparkSession, path: str) -> RankIndex:
    """An index that ``build`` has stored."""
    meta = spark.read.parquet(f"{path}/meta").head()
    return RankIndex(spark, path, meta["last"], meta["samples"], meta["n_tiers"])
