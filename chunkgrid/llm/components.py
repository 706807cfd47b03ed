"""Connected components of an edge table by hooking and contraction; nothing reaches the driver."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common


def components(edges: DataFrame, max_rounds: int = 400) -> DataFrame:
    """edges: a, b (long). node, component (the smallest node reachable) of every node with an edge.

    Each round hooks every label to the least label beside it, follows four hooks at once and moves edges
    and nodes to the labels found; an edge within one label goes. It ends when no edge is left: the largest
    label with an edge goes in each round, and in practice their number falls by a factor. max_rounds only
    guards against a defect: what hasn't converged is never returned. Loops and repeated edges do no harm.
    """
    both = common.materialise(edges.select("a", "b").unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b"))).where("a <> b").distinct(), "edges")
    labels = common.materialise(both.groupBy(F.col("a").alias("node")).agg(F.least(F.min("b"), F.col("a")).alias("component")), "labels")
    rest = _moved(both, labels.select(F.col("node").alias("label"), F.col("component").alias("far")))
    common.drop_table(both)
    rounds = 0
    while not rest.isEmpty():
        rounds += 1
        if rounds > max_rounds:
            raise RuntimeError(f"components: edges are left after {max_rounds} rounds")
        hook = rest.groupBy(F.col("a").alias("label")).agg(F.least(F.min("b"), F.col("a")).alias("far"))
        far = common.materialise(_followed(_followed(hook)), "hooks")
        following = common.materialise(labels.join(far, F.col("component") == F.col("label"), "left").select("node", F.coalesce("far", "component").alias("component")), "labels")
        left = _moved(rest, far)
        for old in (labels, rest, far):
            common.drop_table(old)
        labels, rest = following, left
    common.drop_table(rest)
    return labels


def _followed(hook: DataFrame) -> DataFrame:
    """label, far with far's own far in its place."""
    again = hook.select(F.col("label").alias("of"), F.col("far").alias("farther"))
    return hook.join(again, F.col("far") == F.col("of")).select("label", F.col("farther").alias("far"))


def _moved(edges: DataFrame, far: DataFrame) -> DataFrame:
    """The edges between the labels that far (label, far) gives their ends; both directions stay."""
    ends = far.select(F.col("label").alias("other"), F.col("far").alias("other_far"))
    moved = edges.join(far, F.col("a") == F.col("label")).join(ends, F.col("b") == F.col("other"))
    return common.materialise(moved.select(F.col("far").alias("a"), F.col("other_far").alias("b")).where("a <> b").distinct(), "edges")
