"""Connected components by contraction, in joins and aggregates only.

Each round every node of the remaining graph takes the smallest of its own and its neighbours' ids, two steps of that
forest are followed, and edges are rewritten to the nodes reached; edges inside a node go. The graph shrinks each
round, so there are O(log n) rounds in practice, each written to the shared folder. A hub's edges meet in a
pre-aggregated minimum; joins on it are ordinary equi-joins, which Spark may split. Nothing comes to the driver but
whether edges are left.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialize


def components(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """edges (a, b) of one orderable type -> (node, component): the smallest node reachable, for every node with an
    edge to another. Nulls, loops and repeated edges are ignored; no edges give no rows."""
    rest = edges.select("a", "b").where("a is not null and b is not null and a <> b")
    rest = materialize(rest.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct(), "edges")
    steps = []
    for _ in range(max_rounds):
        if rest.isEmpty():
            break
        both = rest.select("a", "b").union(rest.select(F.col("b").alias("a"), F.col("a").alias("b")))
        up = both.groupBy("a").agg(F.min("b").alias("m")).select(F.col("a").alias("node"), F.least("a", "m").alias("up"))
        up = materialize(up, "parents")
        twice = up.select(F.col("node").alias("up"), F.col("up").alias("up2"))
        step = materialize(up.join(twice, "up").select("node", F.col("up2").alias("to")), "steps")
        steps.append(step)
        left = step.select(F.col("node").alias("a"), F.col("to").alias("a2"))
        right = step.select(F.col("node").alias("b"), F.col("to").alias("b2"))
        moved = rest.join(left, "a").join(right, "b").where("a2 <> b2")
        rest = materialize(moved.select(F.least("a2", "b2").alias("a"), F.greatest("a2", "b2").alias("b")).distinct(), "edges")
    else:
        if not rest.isEmpty():
            raise RuntimeError(f"not connected after {max_rounds} rounds")
    if not steps:
        return rest.select(F.col("a").alias("node"), F.col("b").alias("component"))
    out = steps[-1].select("node", F.col("to").alias("component"))
    for step in reversed(steps[:-1]):
        later = out.select(F.col("node").alias("to"), "component")
        out = step.join(later, "to", "left").select("node", F.coalesce("component", "to").alias("component"))
    return out
