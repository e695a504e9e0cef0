"""Directed graph as a binary relation of vertex pairs, with degrees and their profile."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..plans.lineage import cut


@dataclass
class Graph:
    """edges (src, dst), distinct. Vertices without any edge don't exist."""

    edges: DataFrame
    settled: bool = False

    def settle(self) -> Graph:
        """Cuts the edges from their lineage once: layouts read them several times, and deriving them may be costly."""
        if not self.settled:
            self.edges, self.settled = cut(self.edges), True
        return self

    @classmethod
    def from_edges(cls, edges: DataFrame, *, dedupe: bool = True, drop_self_loops: bool = False) -> Graph:
        edges = edges.select("src", "dst").filter("src is not null and dst is not null")
        if drop_self_loops:
            edges = edges.filter("src <> dst")
        return cls(edges.distinct() if dedupe else edges)

    @property
    def vertices(self) -> DataFrame:
        return self.edges.select(F.explode(F.array("src", "dst")).alias("id")).distinct()


def degrees(g: Graph) -> DataFrame:
    """id, in_deg, out_deg, total_deg; one aggregation with map-side sums, no join."""
    ends = g.edges.select(F.explode(F.array(F.struct(F.col("src").alias("id"), F.lit(0).alias("i"), F.lit(1).alias("o")), F.struct(F.col("dst").alias("id"), F.lit(1).alias("i"), F.lit(0).alias("o")))).alias("e")).select("e.*")
    out = ends.groupBy("id").agg(F.sum("i").alias("in_deg"), F.sum("o").alias("out_deg"))
    return out.withColumn("total_deg", F.col("in_deg") + F.col("out_deg"))


def degree_histogram(g: Graph, side: str = "in_deg") -> DataFrame:
    """Vertices and edge ends by powers of two of the degree; bucket -1 holds degree 0."""
    bucket = F.when(F.col(side) > 0, F.length(F.bin(side)) - 1).otherwise(-1).cast("long")
    return degrees(g).groupBy(bucket.alias("bucket")).agg(F.count(F.lit(1)).alias("n_vertices"), F.sum(side).alias("n_edges"))


def top_share(g: Graph, permille: int) -> DataFrame:
    """(n_top, edges_top, share_permille): edges into the given share of vertices, those of highest in-degree (one vertex at least).

    The window runs over different degrees, of which E edges allow sqrt(2 E) at most.
    """
    by_degree = degrees(g).groupBy(F.col("in_deg").alias("deg")).agg(F.count(F.lit(1)).alias("n"))
    whole = by_degree.agg(F.greatest(F.lit(1), F.expr(f"sum(n) * {permille} div 1000")).alias("n_top"), F.sum(F.col("n") * F.col("deg")).alias("e"))
    order = Window.orderBy(F.desc("deg")).rowsBetween(Window.unboundedPreceding, -1)
    before = by_degree.withColumn("before", F.coalesce(F.sum("n").over(order), F.lit(0)))
    taken = F.greatest(F.lit(0), F.least(F.col("n"), F.col("n_top") - F.col("before")))
    out = before.crossJoin(F.broadcast(whole)).groupBy("n_top", "e").agg(F.sum(taken * F.col("deg")).cast("long").alias("edges_top"))  # whole is one row
    return out.select("n_top", "edges_top", F.expr("1000 * edges_top div e").alias("share_permille"))


def skew_summary(g: Graph) -> DataFrame:
    return degrees(g).agg(F.count(F.lit(1)).alias("v"), F.sum("in_deg").alias("e"), F.max("in_deg").alias("max_in"), F.max("out_deg").alias("max_out"), F.count_if(F.col("in_deg") == 0).alias("no_in"), F.count_if(F.col("out_deg") == 0).alias("no_out"))
