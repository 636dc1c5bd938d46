"""Exact k nearest neighbours by refinement down the pyramid, for point queries and for uncertain ones.

The state is a table of intervals keyed by query node: a point query is one query node; an uncertain query has a node for
each of its instances (shared refinement) or the nodes of its own pyramid, descended together with the objects'
(synchronised traversal).  A round bounds all objects' scores, decides what the bounds allow, and replaces the intervals
that overlap the still active ones by their children.  The driver sees a count per round for the whole batch of queries.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from urank.functions.geometry import box_box_distance
from urank.model import dimension
from urank.operators import exact, prune, ranks, selection, sweep
from urank.sources.io import materialised, release

_QUERY = ["query_id", "qn"]


@dataclass
class RoundLog:
    """What a run did: a row (query_id, round, level, contributors, candidates, active, probed) for each query and round.

    contributors: objects with intervals in the round; candidates: in or open; active: objects that are refined on; probed:
    nodes that the round opens, each a page.
    """

    rounds: list[DataFrame] = field(default_factory=list)

    def table(self) -> DataFrame:
        """All rounds."""
        out = self.rounds[0]
        for r in self.rounds[1:]:
            out = out.unionByName(r)
        return out

    def accesses(self) -> DataFrame:
        """Nodes expanded per query: query_id, probed."""
        return self.table().groupBy("query_id").agg(F.sum("probed").alias("probed"))


def active_cover(intervals: DataFrame, keys: list[str], buckets: int = 0) -> DataFrame:
    """Disjoint cover of intervals: keys, cover_lo, cover_hi.

    Intervals in the order of their least distance; a part of the cover begins where none before reaches.  With buckets the
    order is cut, and what earlier buckets reach, and how many parts they begin, come from a table of a row for each.
    """
    cut, inside = intervals, list(keys)
    if buckets > 1:
        cut, inside = materialised(ranks.with_buckets(intervals, keys, "d_lo", buckets)), [*keys, "bucket_"]
    order = Window.partitionBy(*inside).orderBy("d_lo", "d_hi")
    reached = F.max("d_hi").over(order.rowsBetween(Window.unboundedPreceding, -1))
    if buckets > 1:
        cut = cut.join(ranks.few(ranks._offsets(cut, keys, {"reach": F.col("d_hi")}, largest=True)), inside)
        reached = F.greatest(reached, F.col("o_reach"))  # of those that are not null
    begins = cut.withColumn("begins_", (reached.isNull() | (F.col("d_lo") > reached)).cast("int")).drop("o_reach")
    island = F.sum("begins_").over(order.rowsBetween(Window.unboundedPreceding, 0))
    if buckets > 1:
        begins = materialised(begins)
        begins = begins.join(ranks.few(ranks._offsets(begins, keys, {"n": F.col("begins_")})), inside)
        island = island + F.col("o_n")
    return begins.withColumn("island_", island).groupBy(*keys, "island_").agg(F.min("d_lo").alias("cover_lo"), F.max("d_hi").alias("cover_hi")).drop("island_")


def overlapped(intervals: DataFrame, cover: DataFrame, keys: list[str], buckets: int = 0) -> DataFrame:
    """Intervals that begin no later than the cover's end, with ``hit``: whether they meet the cover.

    A disjoint cover in order: the last part that begins at or before an interval's end meets it or none does.  That part is
    found by a running maximum over both tables, an as-of join without a range product.
    """
    horizon = cover.groupBy(*keys).agg(F.max("cover_hi").alias("horizon_"))
    near = intervals.join(horizon, keys).where("d_lo <= horizon_").drop("horizon_")
    parts = cover.select(*keys, F.col("cover_lo").alias("at_"), F.col("cover_hi").alias("reach_"), F.lit(0).alias("kind_"))
    asked = near.select("*", F.col("d_hi").alias("at_"), F.lit(None).cast("double").alias("reach_"), F.lit(1).alias("kind_"))
    both, inside = asked.unionByName(parts, allowMissingColumns=True), list(keys)
    if buckets > 1:
        both, inside = materialised(ranks.with_buckets(both, keys, "at_", buckets)), [*keys, "bucket_"]
    latest = F.max("reach_").over(Window.partitionBy(*inside).orderBy("at_", "kind_").rowsBetween(Window.unboundedPreceding, 0))
    if buckets > 1:
        both = both.join(ranks.few(ranks._offsets(both, keys, {"reach": F.col("reach_")}, largest=True)), inside)
        latest = F.greatest(latest, F.col("o_reach"))
    told = both.withColumn("latest_", latest).where("kind_ = 1").withColumn("hit", F.coalesce(F.col("latest_") >= F.col("d_lo"), F.lit(False)))
    return told.drop("at_", "reach_", "kind_", "latest_", "bucket_", "o_reach")


def _distances(state: DataFrame, dim: int, metric: str) -> DataFrame:
    lo, hi = box_box_distance(F.col("mbr_lo"), F.col("mbr_hi"), F.col("q_lo"), F.col("q_hi"), dim, metric)
    return state.withColumn("d_lo", lo).withColumn("d_hi", hi)


def point_nodes(queries: DataFrame) -> DataFrame:
    """Point queries as a query pyramid of one level."""
    one = F.lit(1).cast("long")
    return queries.select("query_id", F.lit(0).alias("level"), F.lit(0).cast("long").alias("qn"), F.lit(0).cast("long").alias("q_parent"), F.col("coords").alias("q_lo"), F.col("coords").alias("q_hi"), one.alias("qw"), one.alias("qw_total"))


def refine(nodes: DataFrame, query_nodes: DataFrame, k: int, score: str = "expected", metric: str = "l2", phi: tuple[int, int] = (1, 2), log: RoundLog | None = None, kept: DataFrame | None = None, to_scores: bool = False, last: int | None = None) -> DataFrame:
    """Bounds of all candidates after refinement: query_id, object_id, rmin, rmax, status.

    ``kept`` are contributors that an index has found.  With ``to_scores`` rounds go on for objects that are in, until
    rmin is the exact score of all that are in or open; they still read only what overlaps those objects.  Those of status
    ``open`` have met their exact scores (rmin) or tie within rounding.
    """
    dim = dimension(nodes, "mbr_lo")
    last = (nodes.agg(F.max("level")).head()[0] or 0) if last is None else last
    q_last = query_nodes.agg(F.max("level")).head()[0] or 0
    roots = nodes.where("level = 0")
    if kept is None:
        # the filter sees each query's whole extent, so it holds for every query node
        kept = prune.region_filter(roots, extents(query_nodes, dim), k, metric)
    bounds = kept.select("query_id", "object_id", F.when(F.col("is_candidate"), F.lit("open")).otherwise(F.lit("out")).alias("status"))
    if log is not None:  # queries that the filter alone settles are in the log too
        is_open = F.sum((F.col("status") == "open").cast("long"))
        log.rounds.append(bounds.groupBy("query_id").agg(is_open.alias("active"), is_open.alias("candidates"), F.count("*").alias("contributors")).select("query_id", F.lit(0).alias("round"), F.lit(0).alias("level"), "contributors", "candidates", "active", F.lit(0).cast("long").alias("probed")))
    state = roots.join(kept.select("query_id", "object_id"), "object_id").select("query_id", "object_id", "node_id", "level", "mbr_lo", "mbr_hi", "w", "w_total")
    state = state.join(query_nodes.where("level = 0").drop("level"), "query_id")
    n_kept = kept.count()
    done: list[DataFrame] = []
    for depth in range(max(last, q_last) + 1):
        state = materialised(_distances(state, dim, metric))
        buckets = ranks.buckets_for(_most(state))
        key = state.withColumn("key_", F.struct(*_QUERY)).drop("query_id")
        per_node = sweep.sweep(key, score, "key_", buckets, phi).select("key_.*", "object_id", "rmin", "rmax")
        share = query_nodes.where(F.col("level") == min(depth, q_last)).select("query_id", "qn", (F.col("qw") / F.col("qw_total")).alias("share_"))
        total = per_node.join(share, _QUERY).groupBy("query_id", "object_id").agg(F.sum(F.col("rmin") * F.col("share_")).alias("rmin"), F.sum(F.col("rmax") * F.col("share_")).alias("rmax"))
        bounds = bounds.select("query_id", "object_id", "status").join(total, ["query_id", "object_id"], "left")
        exact = depth >= last and depth >= q_last
        if exact:  # only rounding and ties are left between the bounds
            bounds = bounds.withColumn("rmax", F.when(F.col("status") == "open", F.col("rmin")).otherwise(F.col("rmax")))
        bounds = materialised(selection.decide_topk(bounds, ["query_id"], k, rows=n_kept))
        wanted = "status = 'open' or status = 'in' and rmax > rmin" if to_scores else "status = 'open'"
        still = bounds.where(wanted).select("query_id", "object_id")
        if exact or still.isEmpty():
            break
        live = state.join(still.select("query_id").distinct(), "query_id", "left_semi")
        active = live.join(still, ["query_id", "object_id"], "left_semi")
        if score != "expected":  # only intervals that can hold the quantile matter
            active = selection.quantile_candidates(active, [*_QUERY, "object_id"], phi, total="w_total")
        told = overlapped(live, active_cover(active, _QUERY, buckets), _QUERY, buckets)
        told = told.withColumn("split_", F.col("hit") & (F.col("level") == depth) & F.lit(depth < last)).drop("hit", "d_lo", "d_hi")
        if log is not None:
            told = materialised(told)
            done.append(told)
            counted = told.where("split_").groupBy("query_id").agg(F.count_distinct("object_id", "node_id").alias("probed"))
            alive = still.groupBy("query_id").agg(F.count("*").alias("active"))
            seen = told.groupBy("query_id").agg(F.count_distinct("object_id").alias("contributors"))
            open_ = bounds.where("status <> 'out'").groupBy("query_id").agg(F.count("*").alias("candidates"))
            row = alive.join(counted, "query_id", "left").join(seen, "query_id").join(open_, "query_id")
            log.rounds.append(materialised(row.select("query_id", F.lit(depth + 1).alias("round"), F.lit(depth + 1).alias("level"), "contributors", "candidates", "active", F.coalesce("probed", F.lit(0)).alias("probed"))))
        done.append(state)
        state = _children(told, nodes.where(F.col("level") == depth + 1), depth < last)
        if depth < q_last:  # the query's own tree goes down one level too
            below = query_nodes.where(F.col("level") == depth + 1).drop("level")
            state = state.drop("q_lo", "q_hi", "qw", "qw_total", "q_parent").withColumnRenamed("qn", "q_parent").join(below, ["query_id", "q_parent"])
    release(*done)
    return bounds


_NODE = ("node_id", "level", "mbr_lo", "mbr_hi", "w", "w_total")


def _children(told: DataFrame, below: DataFrame, any_below: bool) -> DataFrame:
    """Intervals that are to be split replaced by their children, the others as they are, in one pass."""
    if not any_below:
        return told.drop("split_")
    children = below.select(F.col("object_id").alias("o_"), F.col("parent_id").alias("up_"), F.struct(*_NODE).alias("child_"))
    met = told.join(children, (F.col("object_id") == F.col("o_")) & (F.col("node_id") == F.col("up_")) & F.col("split_"), "left")
    rest = [c for c in told.columns if c not in (*_NODE, "split_")]
    return met.select(*rest, *(F.coalesce(F.col(f"child_.{c}"), F.col(c)).alias(c) for c in _NODE))


def _most(state: DataFrame) -> int:
    """Intervals of the query node that has most; exact only where it matters."""
    n = state.count()
    return n if n <= ranks.BUCKET_ROWS else state.groupBy(*_QUERY).count().agg(F.max("count")).head()[0]


def extents(query_nodes: DataFrame, dim: int) -> DataFrame:
    """The box of each query: query_id, q_lo, q_hi."""
    per = [F.min(F.col("q_lo")[i]).alias(f"lo{i}") for i in range(dim)] + [F.max(F.col("q_hi")[i]).alias(f"hi{i}") for i in range(dim)]
    return query_nodes.groupBy("query_id").agg(*per).select("query_id", F.array(*(f"lo{i}" for i in range(dim))).alias("q_lo"), F.array(*(f"hi{i}" for i in range(dim))).alias("q_hi"))


def answered(bounds: DataFrame, k: int) -> DataFrame:
    """The k nearest from bounds that were refined to scores: query_id, rank_no, object_id, score."""
    return exact.rank_topk(bounds.where("status <> 'out'").select("query_id", "object_id", F.col("rmin").alias("score")), k)


def refine_knn(nodes: DataFrame, queries: DataFrame, k: int, score: str = "expected", metric: str = "l2", phi: tuple[int, int] = (1, 2), log: RoundLog | None = None, kept: DataFrame | None = None, last: int | None = None) -> DataFrame:
    """The k nearest for point queries by refinement: query_id, rank_no, object_id, score.

    Membership and scores both come from the pyramid's nodes near the answer; other instances are not read.
    """
    return answered(refine(nodes, point_nodes(queries), k, score, metric, phi, log, kept, True, last), k)
