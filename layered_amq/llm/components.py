"""Connected components of a link table, by contraction: no links or labels on the driver.

Defined results: links with a null end, and of a node to itself, are no links; repeated links
count once; without links the result is empty.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialise


def connected_components(links: DataFrame) -> DataFrame:
    """(node, label): the least node of each node's component; links is (a, b), longs.

    Each round every node points to the least of itself and its neighbours, and links are redrawn
    between what their ends point to, until none is left. The first round goes by id, as links
    mostly lead to the least of a group; the others go by a hash that differs from round to
    round, so a share of the nodes that are left goes in each, whatever order the ids of a chain
    have. Labels follow the pointers; the least node is found at the end.
    """
    edges = materialise(links.select("a", "b").where("a <> b").distinct(), "edges")
    labels, turn = None, 0
    while not edges.isEmpty():
        order = lambda c, t=turn: F.struct((F.xxhash64(F.col(c), F.lit(t)) if t else F.lit(0).cast("long")).alias("h"), F.col(c).alias("id"))
        both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.min(order("b")).alias("p")).select(F.col("a").alias("node"), F.least(F.col("p"), order("a"))["id"].alias("to"))
        least = materialise(least, "least")
        if labels is None:
            labels = least.select("node", F.col("to").alias("label"))
        else:
            step = least.select(F.col("node").alias("label"), "to")
            labels = labels.join(step, "label", "left").select("node", F.coalesce("to", "label").alias("label"))
        labels = materialise(labels, "labels")
        left = least.select(F.col("node").alias("a"), F.col("to").alias("x"))
        right = least.select(F.col("node").alias("b"), F.col("to").alias("y"))
        moved = edges.join(left, "a").join(right, "b").where("x <> y")
        edges = materialise(moved.select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b")).distinct(), "edges")
        turn += 1
    if labels is None:
        return edges.select(F.col("a").alias("node"), F.col("b").alias("label"))
    lowest = labels.groupBy("label").agg(F.min("node").alias("low"))
    return labels.join(lowest, "label").select("node", F.col("low").alias("label"))
