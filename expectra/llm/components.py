"""Connected components of a large edge table by repeated contraction.

Every round each node hooks to its smallest neighbour if that is smaller than itself, chains are shortened by pointer
jumping, and the edges are rewritten to the new roots. Edges between one root vanish, so the edge table shrinks by a
constant factor per round at least on average; what a round needs is written to the shared folder. Nothing but counts
reaches the driver.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import discard, materialize


def connected_components(edges: DataFrame, src: str = "src", dst: str = "dst", max_rounds: int = 60) -> DataFrame:
    """(node, component): the smallest node id reachable, for every node of an edge. No edges: no rows."""
    live = edges.select(F.least(src, dst).alias("a"), F.greatest(src, dst).alias("b")).where("a < b").distinct()
    live = materialize(live, "cc-edges")
    known: DataFrame | None = None
    rounds = 0
    while not live.isEmpty():
        rounds += 1
        if rounds > max_rounds:
            raise RuntimeError(f"no end after {max_rounds} rounds of contraction")
        # b > a, so the smallest neighbour below a node is found from its b side alone.
        hook = live.groupBy(F.col("b").alias("node")).agg(F.min("a").alias("up"))
        parent = materialize(hook, "cc-parent")
        while True:
            nxt = parent.select(F.col("node").alias("up"), F.col("up").alias("up2"))
            jumped = materialize(
                parent.join(nxt, "up", "left").select("node", F.coalesce("up2", "up").alias("up"), F.col("up2").isNotNull().alias("moved")), "cc-jump"
            )
            discard(parent)
            parent = jumped.select("node", "up")
            if not jumped.where("moved").limit(1).count():
                break
        pa_, pb = parent.select(F.col("node").alias("a"), F.col("up").alias("ra")), parent.select(F.col("node").alias("b"), F.col("up").alias("rb"))
        moved = live.join(pa_, "a", "left").join(pb, "b", "left").select(F.coalesce("ra", "a").alias("x"), F.coalesce("rb", "b").alias("y"))
        before, live = live, materialize(moved.where("x <> y").select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b")).distinct(), "cc-edges")
        discard(before)
        if known is None:
            known = parent
        else:
            step = parent.select(F.col("node").alias("up"), F.col("up").alias("top"))
            older = known.join(step, "up", "left").select("node", F.coalesce("top", "up").alias("up"))
            merged = materialize(older.unionByName(parent), "cc-known")
            discard(known, parent)
            known = merged
    if known is None:
        return live.select(F.col("a").alias("node"), F.col("b").alias("component"))
    roots = known.select(F.col("up").alias("node"), F.col("up")).distinct()
    return known.unionByName(roots).select("node", F.col("up").alias("component"))
