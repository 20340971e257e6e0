"""Weakly connected components by alternating star contraction, or by spreading the least label (the baseline)."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from jobdag.storage import cut


def _linked(edges: DataFrame) -> DataFrame:
    """Pairs (u, v) with u > v, once each."""
    return edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).filter("u > v").distinct()


def _star(edges: DataFrame, large: bool) -> DataFrame:
    """Link neighbours to the least of them: all larger ones to the node's least neighbour (large), or the node and
    its smaller ones (small). A node's least neighbour is aggregated before it is joined back, so hubs combine
    map-side and the join can be split."""
    both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v"))) if large else edges
    least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
    linked = both.join(least, "u")
    if large:
        return _linked(linked.filter("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")))
    return _linked(linked.select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(least.select("u", F.col("m").alias("v"))))


def components(edges: DataFrame, *, method: str = "star", max_rounds: int = 60) -> DataFrame:
    """(u, v) pairs of longs -> (node, component): the least node that each node with an edge is linked to.

    ``star`` needs O(log n) rounds whatever the diameter, ``label`` as many as the longest shortest path.
    """
    now = cut(_linked(edges))
    if method == "label":
        return _spread(now, max_rounds)
    before = None
    for _ in range(max_rounds):
        size, total = now.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v") % 1_000_000_007)).collect()[0]
        if (size, total) == before or not size:
            break
        before = (size, total)
        now = cut(_star(_star(now, True), False))
    else:
        raise RuntimeError("components did not settle")
    roots = now.select(F.col("v").alias("node")).distinct().select("node", F.col("node").alias("component"))
    return now.select(F.col("u").alias("node"), F.col("v").alias("component")).unionByName(roots)


def _spread(edges: DataFrame, max_rounds: int) -> DataFrame:
    both = cut(edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v"))))
    labels = cut(both.groupBy("u").agg(F.min("v").alias("m")).select(F.col("u").alias("node"), F.least("u", "m").alias("component")))
    for _ in range(max_rounds):
        heard = both.join(labels, both["v"] == labels["node"]).groupBy("u").agg(F.min("component").alias("heard"))
        new = cut(labels.join(heard, labels["node"] == heard["u"]).select("node", F.least("component", "heard").alias("component"), (F.col("heard") < F.col("component")).alias("changed")))
        moved = not new.filter("changed").isEmpty()
        labels = new.drop("changed")
        if not moved:
            return labels
    raise RuntimeError("labels did not settle")
