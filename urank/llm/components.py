"""Connected components of a link table by repeated contraction."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from urank.llm.common import checkpointed, release


def components(links: DataFrame) -> DataFrame:
    """From links (a, b) between long ids: (node, root), the root being one id per component.

    Each round gives every node its smallest neighbour (or itself) as parent, follows parents to their ends and replaces
    all ends of links by those; links inside one vanish.  A node's root is the composition of the rounds.  Only local
    minima are left after a round, at most half of the nodes that still had links, so rounds grow with the logarithm of
    the nodes, and jumps within a round with that of the longest descending path.  Null ends and self-links
    carry no information and are dropped, yet a self-linked node is still returned.  No task holds a component: the
    parent is an aggregate with partial sums, and the joins are equi-joins that skew handling can split.
    """
    links = links.toDF("a", "b").where("a is not null and b is not null")
    nodes = links.select(F.col("a").alias("node")).union(links.select("b")).distinct()
    roots = checkpointed(nodes.select("node", F.col("node").alias("root")))
    live = checkpointed(links.where("a <> b").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct())
    while not live.isEmpty():
        both = live.union(live.select("b", "a"))
        parents = checkpointed(both.groupBy("a").agg(F.min("b").alias("low")).select(F.col("a").alias("root"), F.least("a", "low").alias("parent")))
        # follow parents to the end, twice as far each time: a sorted chain folds up in one round
        while True:
            onward = parents.select(F.col("root").alias("parent"), F.col("parent").alias("next"))
            jumped = checkpointed(parents.join(onward, "parent").select("root", F.col("next").alias("parent"), (F.col("next") != F.col("parent")).alias("moved")))
            release(parents)
            parents = jumped
            if jumped.where("moved").isEmpty():
                break
        parents = jumped.select("root", "parent")
        before, roots = roots, checkpointed(roots.join(parents, "root", "left").select("node", F.coalesce("parent", "root").alias("root")))
        left, right = parents.toDF("a", "pa"), parents.toDF("b", "pb")
        moved = live.join(left, "a").select("b", "pa").join(right, "b").where("pa <> pb")
        done, live = live, checkpointed(moved.select(F.least("pa", "pb").alias("a"), F.greatest("pa", "pb").alias("b")).distinct())
        release(before, done, jumped)
    release(live)
    return roots
