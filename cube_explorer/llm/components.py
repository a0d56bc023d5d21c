"""Connected components by distributed contraction."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import discard, materialise


def components(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """``edges(u, v)`` to ``(node, component)``: the smallest node reachable, for each node that has an edge.

    Every round lets each node point at its smallest neighbour (or itself), follows the pointers twice, and
    rewrites the edges between the nodes pointed at; edges inside one node go. The smallest node of a component
    always points at itself, so that it's the one left when no edge is. Null ends and loops are ignored; an empty
    input gives an empty result. Rounds grow with the logarithm of the longest path; only counts reach the driver.
    """
    pairs = edges.select(F.col("u").cast("long"), F.col("v").cast("long")).where("u <> v")
    now = materialise(pairs.select(F.least("u", "v").alias("u"), F.greatest("u", "v").alias("v")).distinct(), "edges")
    labels: DataFrame | None = None
    for _ in range(max_rounds):
        if now.isEmpty():
            break
        both = now.unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        step = both.groupBy(F.col("u").alias("node")).agg(F.min("v").alias("m")).select("node", F.least("node", "m").alias("to"))
        step = materialise(step, "pointers")
        follow = step.select(F.col("node").alias("to"), F.col("to").alias("next"))
        jumped = step.join(follow, "to", "left").select("node", F.coalesce("next", "to").alias("to"))
        jumped = materialise(jumped.join(follow, "to", "left").select("node", F.coalesce("next", "to").alias("to")), "jumps")
        old_labels, old = labels, now
        if labels is None:
            labels = materialise(jumped.select("node", F.col("to").alias("component")), "labels")
        else:
            moved = jumped.select(F.col("node").alias("component"), "to")
            labels = materialise(labels.join(moved, "component", "left").select("node", F.coalesce("to", "component").alias("component")), "labels")
        a, b = jumped.select(F.col("node").alias("u"), F.col("to").alias("tu")), jumped.select(F.col("node").alias("v"), F.col("to").alias("tv"))
        moved = now.join(a, "u").join(b, "v").select(F.least("tu", "tv").alias("u"), F.greatest("tu", "tv").alias("v")).where("u <> v").distinct()
        now = materialise(moved, "edges")
        discard(step, jumped, old, old_labels)
    else:
        raise RuntimeError(f"components: edges are left after {max_rounds} rounds")
    if labels is None:
        labels = now.select(F.col("u").alias("node"), F.col("v").alias("component"))
    return labels
