"""Connected components by repeated contraction: every node joins its smallest neighbour, then edges shrink."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from deid_engine.session import materialize


def connected_components(edges: DataFrame, most_rounds: int = 60) -> DataFrame:
    """(node, label) for every node of edges(a, b): label is the smallest node of its component.

    A round contracts each node into the smallest of itself and its neighbours and keeps the distinct edges
    between what is left; the rounds' maps are then composed from the last to the first. Every round is
    checkpointed, so a lost executor costs one round at most. An empty input gives no rows.
    """
    left = materialize(edges.where(F.col("a") != F.col("b")).select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct())
    maps: list[DataFrame] = []
    while not left.isEmpty():
        if len(maps) >= most_rounds:
            raise RuntimeError("components did not settle")
        both = left.select(F.col("a").alias("node"), F.col("b").alias("other")).union(left.select("b", "a"))
        parent = both.groupBy("node").agg(F.min("other").alias("m")).select("node", F.least("node", "m").alias("parent"))
        if maps:  # what outlives the first round may be long chains: follow parents eight steps at once
            parent = materialize(parent)
            for _ in range(3):
                up = parent.select(F.col("node").alias("parent"), F.col("parent").alias("up"))
                parent = parent.join(up, "parent", "left").select("node", F.coalesce("up", "parent").alias("parent"))
        parent = materialize(parent)
        maps.append(parent)
        pa = parent.select(F.col("node").alias("a"), F.col("parent").alias("pa"))
        pb = parent.select(F.col("node").alias("b"), F.col("parent").alias("pb"))
        moved = left.join(pa, "a").join(pb, "b").where(F.col("pa") != F.col("pb"))
        left = materialize(moved.select(F.least("pa", "pb").alias("a"), F.greatest("pa", "pb").alias("b")).distinct())
    if not maps:
        return edges.select(F.col("a").alias("node"), F.col("a").alias("label")).limit(0)
    labels = maps[-1].select("node", F.col("parent").alias("label"))
    for parent in reversed(maps[:-1]):
        up = labels.select(F.col("node").alias("parent"), F.col("label").alias("top"))
        labels = parent.join(up, "parent", "left").select("node", F.coalesce("top", "parent").alias("label"))
    return materialize(labels)
