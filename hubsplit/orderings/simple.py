"""Vertex orderings as permutations (old_id, new_id): initial, by degree, hubs first, traversal, community, random."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..algos.iterative import bfs_levels, label_propagation
from ..graph.model import Graph, degrees
from ..layout.builder import dense_numbers


def _numbered(df: DataFrame, *order: str) -> DataFrame:
    return dense_numbers(df, "new_id", *order).select("old_id", "new_id")


def order_initial(g: Graph) -> DataFrame:
    return _numbered(g.vertices.select(F.col("id").alias("old_id")), "old_id")


def order_by_degree(g: Graph, side: str = "in_deg") -> DataFrame:
    return _numbered(degrees(g).select(F.col("id").alias("old_id"), (-F.col(side)).alias("_k")), "_k", "old_id")


def order_hub_cluster(g: Graph, min_degree: int) -> DataFrame:
    """Vertices of at least this in-degree first, both parts in initial order."""
    return _numbered(degrees(g).select(F.col("id").alias("old_id"), F.when(F.col("in_deg") >= min_degree, 0).otherwise(1).alias("_k")), "_k", "old_id")


def order_by_traversal(g: Graph, source) -> DataFrame:
    """By breadth-first level, then degree; unreached vertices last."""
    level = bfs_levels(g, source)
    keyed = degrees(g).join(level, "id", "left").select(F.col("id").alias("old_id"), F.coalesce("level", F.lit(1 << 40)).alias("_l"), (-F.col("in_deg")).alias("_k"))
    return _numbered(keyed, "_l", "_k", "old_id")


def order_by_community(g: Graph, iterations: int = 2) -> DataFrame:
    keyed = label_propagation(g, iterations).join(degrees(g), "id").select(F.col("id").alias("old_id"), F.col("label").alias("_l"), (-F.col("in_deg")).alias("_k"))
    return _numbered(keyed, "_l", "_k", "old_id")


def order_random(g: Graph, seed: int = 0) -> DataFrame:
    return _numbered(g.vertices.select(F.col("id").alias("old_id"), F.md5(F.concat_ws(":", F.col("id").cast("string"), F.lit(str(seed)))).alias("_k")), "_k", "old_id")


def relabelled(g: Graph, order: DataFrame) -> Graph:
    a = order.select(F.col("old_id").alias("src"), F.col("new_id").alias("s"))
    b = order.select(F.col("old_id").alias("dst"), F.col("new_id").alias("d"))
    return Graph(g.edges.join(a, "src").join(b, "dst").select(F.col("s").alias("src"), F.col("d").alias("dst")))
