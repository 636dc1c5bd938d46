"""Chat formatting with cumulative-snapshot collapse.

Logged conversations often appear many times, each snapshot a prefix of a later one.  Every turn gets its position in the
conversation and a prefix hash: the running sum, modulo 2^64 and for two seeds, of the hash of (position, role, text).
The hash at a conversation's last turn identifies its whole content; one that equals a proper prefix of another, longer
conversation is a snapshot and goes by an anti-join.  Of conversations with equal content the smallest id stays.

Texts are hashed where they are read.  Positions, sums and joins move hashes only; texts move once, at the end, those of
the conversations that are left.  Positions and running sums come in two levels (ranges of turn numbers, then turns
inside a range), so one very long conversation is spread over tasks.

A conversation is rendered as one row.  Only one of more than ``part_bytes`` goes on in further rows (parts 1, 2, ...),
since a row of a table is bounded.

Edge cases: a null role is rendered as ``user`` and a null text as empty, but both differ from the values that they are
rendered as when contents are compared; turns with equal numbers are ordered by role and text; rows that are wholly equal
count as separate turns; a null conversation id is a conversation; an empty table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from urank.llm.common import checkpointed, pick, release, small

#: Turn numbers in a range.
RANGE = 1024
#: Bytes of text in one row of a rendered conversation.
PART_BYTES = 64 << 20
#: Rows that are broadcast at most.
MAX_BROADCAST = 500_000
OPEN, CLOSE = "<|im_start|>", "<|im_end|>"


def _running(turns: DataFrame, values: dict[str, Column], shown: dict[str, str]) -> DataFrame:
    """Add running sums of ``values`` over a conversation in the order of its turns, a range at a time."""
    inside = Window.partitionBy("conv_id", "range_").orderBy("turn", "tie_").rowsBetween(Window.unboundedPreceding, 0)
    local = turns.select("*", *(F.sum(v).over(inside).alias(shown[k]) for k, v in values.items()))
    sums = turns.groupBy("conv_id", "range_").agg(*(F.sum(v).alias(f"all_{k}") for k, v in values.items()))
    before = Window.partitionBy("conv_id").orderBy("range_").rowsBetween(Window.unboundedPreceding, -1)
    offsets = sums.select(F.col("conv_id").alias("c_"), F.col("range_").alias("r_"), *(F.coalesce(F.sum(f"all_{k}").over(before), F.lit(0)).alias(f"off_{k}") for k in values))
    joined = local.join(offsets, F.col("conv_id").eqNullSafe(F.col("c_")) & F.col("range_").eqNullSafe(F.col("r_")))
    for k in values:
        joined = joined.withColumn(shown[k], F.col(shown[k]) + F.col(f"off_{k}"))
    return joined.drop("c_", "r_", *(f"off_{k}" for k in values))


def _marked(value: Column) -> Column:
    return F.coalesce(F.concat(F.lit("="), value), F.lit("-"))


def _hashed(conversations: DataFrame) -> DataFrame:
    """Per turn without its text: conv_id, turn, tie_ (its place among turns of one number), t1_ and t2_ (hashes), bytes_."""
    turns = pick(conversations, "conv_id", "turn", "role", "text")
    content = [_marked(F.col("role")), _marked(F.col("text"))]
    made = {"t1_": F.xxhash64(*content), "t2_": F.xxhash64(F.lit(77), *content), "bytes_": F.coalesce(F.octet_length("text"), F.lit(0)).cast("long")}
    kept = ["conv_id", "turn", "tie_", *made]
    repeated = checkpointed(turns.groupBy("conv_id", "turn").agg(F.count("*").alias("n")).where("n > 1").select(F.col("conv_id").alias("c_"), F.col("turn").alias("n_")))
    if repeated.isEmpty():
        return turns.select("*", F.lit(1).alias("tie_"), *(c.alias(k) for k, c in made.items())).select(*kept)
    # only turns of one number need their texts to be put in order
    repeated = small(repeated, MAX_BROADCAST)
    same = F.col("conv_id").eqNullSafe(F.col("c_")) & F.col("turn").eqNullSafe(F.col("n_"))
    place = F.row_number().over(Window.partitionBy("conv_id", "turn").orderBy("role", "text"))
    apart = turns.join(repeated, same, "left_anti").withColumn("tie_", F.lit(1))
    tied = turns.join(repeated, same, "left_semi").withColumn("tie_", place)
    return apart.unionByName(tied).select("*", *(c.alias(k) for k, c in made.items())).select(*kept)


def prefix_hashes(conversations: DataFrame) -> DataFrame:
    """Per turn: conv_id, turn, tie_, bytes_, position (from 1) and prefix_ (a pair of sums) up to that turn."""
    turns = checkpointed(_hashed(conversations))
    turns = turns.withColumn("range_", F.coalesce(F.floor(F.col("turn") / RANGE), F.lit(-1)).cast("long"))
    placed = _running(turns, {"n": F.lit(1)}, {"n": "position"})
    exact = lambda h: h.cast("decimal(20,0)")  # sums do not overflow
    placed = placed.withColumn("h1_", exact(F.xxhash64("position", "t1_"))).withColumn("h2_", exact(F.xxhash64("position", "t2_")))
    summed = _running(placed, {"a": F.col("h1_"), "b": F.col("h2_")}, {"a": "sum_a", "b": "sum_b"})
    return summed.select("conv_id", "turn", "tie_", "bytes_", "position", F.struct("sum_a", "sum_b").alias("prefix_"))


def maximal(conversations: DataFrame) -> DataFrame:
    """The conversations that are no proper prefix of another and the first of their equals: conv_id, n_turns, n_equal, bytes_."""
    turns = checkpointed(prefix_hashes(conversations))
    sizes = checkpointed(turns.groupBy("conv_id").agg(F.max("position").alias("n_turns"), F.max_by("prefix_", "position").alias("whole_"), F.sum("bytes_").alias("bytes_")))
    ends = turns.join(sizes.select(F.col("conv_id").alias("c_"), "n_turns"), F.col("conv_id").eqNullSafe(F.col("c_")))
    # proper prefixes of all conversations, once each: a first turn that is common to very many is one row here
    proper = ends.where(F.col("position") < F.col("n_turns")).select(F.col("position").alias("n_turns"), F.col("prefix_").alias("whole_")).distinct()
    firsts = sizes.groupBy("n_turns", "whole_").agg(F.min("conv_id").alias("conv_id"), F.count("*").alias("n_equal"), F.max("bytes_").alias("bytes_"))
    kept = checkpointed(firsts.join(proper, ["n_turns", "whole_"], "left_anti").select("conv_id", "n_turns", "n_equal", "bytes_"))
    release(turns, sizes)
    return kept


def rendered(conversations: DataFrame, part_bytes: int = PART_BYTES) -> DataFrame:
    """Per maximal conversation: conv_id, part (0, unless it is larger than ``part_bytes``), n_turns, n_equal, text."""
    kept = maximal(conversations)
    turns = pick(conversations, "conv_id", "turn", "role", "text")
    ids = small(kept.select(F.col("conv_id").alias("c_"), F.col("n_turns").cast("long").alias("n_turns"), "n_equal", (F.col("bytes_") > part_bytes).alias("large_")), MAX_BROADCAST)
    own = turns.join(ids, F.col("conv_id").eqNullSafe(F.col("c_"))).drop("c_")
    parts = own.where(~F.col("large_")).withColumn("part", F.lit(0).cast("long"))
    if not kept.where(F.col("bytes_") > part_bytes).isEmpty():
        before = Window.partitionBy("conv_id").orderBy("turn", "role", "text").rowsBetween(Window.unboundedPreceding, -1)
        running = F.coalesce(F.sum(F.coalesce(F.octet_length("text"), F.lit(0)).cast("long")).over(before), F.lit(0))
        parts = parts.unionByName(own.where("large_").withColumn("part", F.floor(running / part_bytes).cast("long")))
    line = lambda x: F.concat(F.lit(OPEN), F.coalesce(x["role"], F.lit("user")), F.lit("\n"), F.coalesce(x["text"], F.lit("")), F.lit(f"{CLOSE}\n"))
    gathered = parts.groupBy("conv_id", "part", "n_turns", "n_equal").agg(F.sort_array(F.collect_list(F.struct("turn", "role", "text"))).alias("lines_"))
    return gathered.select("conv_id", "part", "n_turns", "n_equal", F.array_join(F.transform("lines_", line), "").alias("text"))


ORACLE = f"""
with turns as (
  select conv_id, turn, role, text, row_number() over (partition by conv_id order by turn nulls first, role nulls first, text nulls first) as position,
         coalesce('=' || role, '-') || chr(30) || coalesce('=' || text, '-') as content
  from conversations),
whole as (select conv_id, count(*) as n_turns, list(content order by position) as contents from turns group by conv_id),
firsts as (select min(conv_id) as conv_id, n_turns, contents, count(*) as n_equal from whole group by n_turns, contents),
kept as (
  select * from firsts a where not exists (
    select 1 from firsts b where b.n_turns > a.n_turns and b.contents[1] = a.contents[1] and b.contents[1:a.n_turns] = a.contents))
select t.conv_id, 0::bigint as part, k.n_turns, k.n_equal,
       string_agg('{OPEN}' || coalesce(role, 'user') || chr(10) || coalesce(text, '') || '{CLOSE}' || chr(10), '' order by position) as text
from turns t join kept k on t.conv_id = k.conv_id
group by t.conv_id, k.n_turns, k.n_equal
"""
