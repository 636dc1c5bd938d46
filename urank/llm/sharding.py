"""Sharding by proportional stratified interleaving.

Rows of each source are put in a seeded random order and given a fractional rank, (rank - phase) / rows of the source,
with a seeded phase for each source; all rows are sorted by fractional rank, and the sorted sequence is cut into
``shards`` runs whose counts differ by one at most (law ``rows``).  Every run then holds each source in its proportion, to
within a row or two.

Neither ranking needs one task: ranks come from counts in hash-range (or rank-range) buckets, running sums in two levels
over the small table of counts, and a window inside a bucket.  Buckets grow in number with the rows, so a bucket stays small even if one
source holds most rows; the phase spreads sources of few rows.

Edge cases: a null text has size 1 and the checksum of no bytes; rows with a null source form one stratum; repeated rows
are placed each; rows of equal text are placed by their own ids, so a group of them spreads over shards like any rows; an
empty table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from urank.llm.common import checkpointed, pick

SHARDS = 16
SEED = 20_240_501
#: Rows in a bucket, on average: a source gets as many buckets as its rows ask for.
BUCKET_ROWS = 1_000
#: Buckets in a run.
RUN = 1_000
#: Row counts of so many sources are broadcast; those of more are joined by source.
MAX_BROADCAST_SOURCES = 100_000
_UNIT = float(1 << 53)


def _uniform(*of: Column) -> Column:
    """A hash of the columns in [0, 1)."""
    return F.shiftrightunsigned(F.xxhash64(F.lit(SEED), *of), 11) / F.lit(_UNIT)


def _ranked(df: DataFrame, strata: list[str], place: str, ties: list[str], rows: Column) -> DataFrame:
    """Add rank_ (from 0) by ``place`` (in [0, 1]) inside each stratum of so many ``rows``, without gathering one in a task."""
    buckets = F.floor(rows / BUCKET_ROWS) + 1
    df = df.withColumn("bucket_", F.least(F.floor(F.col(place) * buckets), buckets - 1))
    offsets = _before(df.groupBy(*strata, "bucket_").agg(F.count("*").alias("n_")), strata)
    if strata:  # else rows may stay dealt by stratum alone, and one stratum can hold most of them
        df = df.repartition(*strata, "bucket_")
    inside = Window.partitionBy(*strata, "bucket_").orderBy(place, *ties)
    local = df.withColumn("local_", F.row_number().over(inside) - 1)
    return local.join(offsets, [*strata, "bucket_"]).withColumn("rank_", F.col("before_") + F.col("local_")).drop("bucket_", "local_", "before_")


def _before(counts: DataFrame, strata: list[str]) -> DataFrame:
    """Per bucket the rows of the buckets before it (before_), in two levels: runs of buckets, then buckets of a run.

    One task then sees a run's buckets, or one stratum's runs, which are a thousandth of a thousandth of its rows.
    """
    counts = counts.withColumn("run_", F.floor(F.col("bucket_") / RUN))
    earlier = lambda by, order: Window.partitionBy(*by).orderBy(order).rowsBetween(Window.unboundedPreceding, -1)
    runs = counts.groupBy(*strata, "run_").agg(F.sum("n_").alias("all_"))
    runs = runs.withColumn("runs_before_", F.coalesce(F.sum("all_").over(earlier(strata or [F.lit(0)], "run_")), F.lit(0)))
    inside = counts.withColumn("in_run_", F.coalesce(F.sum("n_").over(earlier([*strata, "run_"], "bucket_")), F.lit(0)))
    joined = inside.join(runs.drop("all_"), [*strata, "run_"])
    return joined.select(*strata, "bucket_", (F.col("runs_before_") + F.col("in_run_")).alias("before_"))


def shard(documents: DataFrame, shards: int = SHARDS) -> DataFrame:
    """Per document: doc_id, size, text_crc32, law, shard, slot, grown_shard, source_."""
    rows = pick(documents, "doc_id", "text", "source").select(
        "doc_id",
        (F.coalesce(F.octet_length("text"), F.lit(0)) + 1).cast("long").alias("size"),
        F.crc32(F.coalesce("text", F.lit("")).cast("binary")).alias("text_crc32"),
        # a key of its own for null, so that joins on the stratum keep it
        F.when(F.col("source").isNull(), F.lit("0")).otherwise(F.concat(F.lit("1"), "source")).alias("source_"),
    )
    rows = checkpointed(rows.withColumn("place_", _uniform(F.col("doc_id"), F.col("text_crc32"))))
    total = rows.count()
    ties = ["doc_id", "text_crc32", "size"]
    sizes = rows.groupBy("source_").agg(F.count("*").alias("of_source_"))
    if sizes.count() <= MAX_BROADCAST_SOURCES:
        sizes = F.broadcast(sizes)
    ranked = _ranked(rows.join(sizes, "source_"), ["source_"], "place_", ties, F.col("of_source_"))
    phase = _uniform(F.col("source_"))
    spread = checkpointed(ranked.withColumn("share_", (F.col("rank_") + phase) / F.col("of_source_")).drop("rank_", "of_source_"))
    last = _ranked(spread, [], "share_", ["place_", "source_", *ties], F.lit(total))
    place, per = F.col("rank_").cast("long"), f"{max(total, 1)}L"
    shard_no = F.expr(f"(rank_ * {shards}L) div {per}")
    start = F.expr(f"(({per} * shard_) + {shards - 1}L) div {shards}L")
    last = last.withColumn("shard_", shard_no)
    return last.select("doc_id", "size", "text_crc32", F.lit("rows").alias("law"), F.col("shard_").cast("int").alias("shard"), (place - start).cast("long").alias("slot"), F.lit(None).cast("int").alias("grown_shard"), "source_")


def mixture(sharded: DataFrame) -> DataFrame:
    """Rows of each source in each shard, and the share that an exact mixture would have: shard, source_, n, wanted."""
    per = sharded.groupBy("shard", "source_").agg(F.count("*").alias("n"))
    of_source = sharded.groupBy("source_").agg((F.count("*") / F.lit(float(SHARDS))).alias("wanted"))
    return per.join(of_source, "source_").select("shard", "source_", "n", "wanted")
