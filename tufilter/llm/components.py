"""Connected components by alternating star contractions, on DataFrames only.

A large star links every larger neighbour of a node to the node's smallest neighbour; a small star does the same with
smaller neighbours. Alternated, they turn every component into one star around its smallest node in a logarithmic number
of rounds. Each step is one partial aggregation and one equi join, so a hub with very many links is split by the
engine's skew handling; nothing but two numbers per round reaches the driver.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tufilter.llm.common import materialize


def _star(edges: DataFrame, large: bool, tag: str) -> DataFrame:
    if large:
        near = edges.select(F.col("a").alias("u"), F.col("b").alias("v")).unionByName(edges.select(F.col("b").alias("u"), F.col("a").alias("v")))
    else:
        near = edges.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v"))
    low = materialize(near.groupBy("u").agg(F.least(F.min("v"), F.first("u")).alias("m")), tag)
    linked = near.join(low, "u")
    if large:
        moved = linked.filter(F.col("v") > F.col("u")).select(F.col("v").alias("a"), F.col("m").alias("b"))
    else:
        moved = linked.select(F.col("v").alias("a"), F.col("m").alias("b")).filter(F.col("a") != F.col("b")).unionByName(low.select(F.col("u").alias("a"), F.col("m").alias("b")))
    return materialize(moved.filter(F.col("a") != F.col("b")).distinct(), tag)


def connected_components(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """(node, root) for every node of ``edges`` (columns a, b, equal integer types); root is the smallest node reachable.

    Self links and repeated links are harmless, null ends are ignored; no edges give no rows.
    """
    edges = edges.select("a", "b").filter(F.col("a").isNotNull() & F.col("b").isNotNull() & (F.col("a") != F.col("b")))
    state = materialize(edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), "links")
    mark = None
    for _ in range(max_rounds):
        seen = state.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        if seen == mark or seen[0] == 0:
            return state.select(F.col("a").alias("node"), F.col("b").alias("root")).unionByName(state.select(F.col("b").alias("node"), F.col("b").alias("root")).distinct())
        mark = seen
        state = _star(_star(state, True, "large-star"), False, "small-star")
    raise RuntimeError("components did not settle")
