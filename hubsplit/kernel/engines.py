"""Sums over in-neighbours, by every direction: pull, push with three protections, segmented pull, and hub-split.

All give the same result; they differ in what crosses the network. vec: (id, val). Result: (id, val) for vertices with an in-edge.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..layout.builder import HubSplit


def _val(agg: str | Callable[[str], Column]) -> Column:
    """How values meet: sum, min, max, or (of booleans), or any aggregate of a column, such as operators.vectors.vector_sum."""
    return (agg if callable(agg) else {"sum": F.sum, "min": F.min, "max": F.max, "or": F.bool_or}[agg])("val").alias("val")


def _weighted(sent: DataFrame, weight: Column | None) -> DataFrame:
    return sent if weight is None else sent.withColumn("val", F.col("val") + weight)


def _sent(edges: DataFrame, vec: DataFrame, weight: Column | None = None) -> DataFrame:
    return _weighted(edges.join(vec.select(F.col("id").alias("src"), "val"), "src"), weight)


def parts_of(edges: DataFrame, partitions: int | None) -> int:
    """Partitions of destinations: as asked, else those of the session's shuffles, which the size of a job's data sets."""
    return partitions or int(edges.sparkSession.conf.get("spark.sql.shuffle.partitions"))


def pull(edges: DataFrame, vec: DataFrame, variant: str = "routed", agg: str = "sum", partitions: int | None = None, weight: Column | None = None) -> DataFrame:
    """naive ships each edge's value; routed ships one copy of a value to each partition of destinations that needs it."""
    if variant == "naive":
        return _sent(edges, vec, weight).repartition("dst").groupBy(F.col("dst").alias("id")).agg(_val(agg))
    placed = _placed(edges, parts_of(edges, partitions))
    shipped = placed.select("src", "part").distinct().join(vec.select(F.col("id").alias("src"), "val"), "src")
    return _weighted(placed.join(shipped, ["part", "src"]), weight).groupBy("part", F.col("dst").alias("id")).agg(_val(agg)).drop("part")


def _placed(edges: DataFrame, partitions: int) -> DataFrame:
    return edges.withColumn("part", F.pmod(F.xxhash64("dst"), F.lit(partitions)).cast("int"))


def push_owned(edges: DataFrame, vec: DataFrame, agg: str = "sum", partitions: int | None = None) -> DataFrame:
    """Push by owners of destinations: each partition of destinations holds its edges source-major, reads every source that points into it,
    and scatters into sums that nobody else writes, so nothing is merged."""
    rows = _placed(edges, parts_of(edges, partitions)).groupBy("part", "src").agg(F.collect_list("dst").alias("dsts"))
    shipped = rows.select("src", "part").join(vec.select(F.col("id").alias("src"), "val"), "src")
    return rows.join(shipped, ["part", "src"]).select("part", F.explode("dsts").alias("id"), "val").groupBy("part", "id").agg(_val(agg)).drop("part")


class Routed:
    """Pull with what doesn't change between iterations kept: edges placed by partition of their destination, and the routes of sources."""

    def __init__(self, edges: DataFrame, partitions: int | None = None):
        partitions = parts_of(edges, partitions)
        self.placed = _placed(edges, partitions).repartition(partitions, "part").persist()
        self.routes = self.placed.select("src", "part").distinct().repartition(partitions, "src").persist()

    def __call__(self, vec: DataFrame, agg: str = "sum") -> DataFrame:
        shipped = self.routes.join(vec.select(F.col("id").alias("src"), "val"), "src")
        return self.placed.join(shipped, ["part", "src"]).groupBy("part", F.col("dst").alias("id")).agg(_val(agg)).drop("part")

    def unpersist(self) -> None:
        self.placed.unpersist()
        self.routes.unpersist()


class PreparedHubSplit:
    """hub_split() for many iterations over one layout."""

    def __init__(self, layout: HubSplit, partitions: int | None = None):
        partitions = parts_of(layout.sparse, partitions)
        self.flipped = layout.flipped.select("src", "dst").repartition(partitions, "src").persist()
        self.pull = Routed(layout.sparse, partitions)

    def __call__(self, vec: DataFrame, agg: str = "sum") -> DataFrame:
        return push(self.flipped, vec, "buffer", agg).unionByName(self.pull(vec, agg))

    def unpersist(self) -> None:
        self.flipped.unpersist()
        self.pull.unpersist()


def push(edges: DataFrame, vec: DataFrame, protection: str = "buffer", agg: str = "sum", partitions: int | None = None, weight: Column | None = None) -> DataFrame:
    """atomic: each contribution travels alone; buffer: task-private sums are merged; dst_partition: values go to the owners of destinations."""
    if protection == "atomic":
        return _sent(edges, vec, weight).select("dst", "val").repartition("dst").groupBy(F.col("dst").alias("id")).agg(_val(agg))
    if protection == "dst_partition":
        if weight is not None:
            raise ValueError("owners of destinations take no weights")
        return push_owned(edges, vec, agg, partitions)
    return _sent(edges, vec, weight).groupBy(F.col("dst").alias("id")).agg(_val(agg))


def segmented(edges: DataFrame, vec: DataFrame, segments: int = 8, agg: str = "sum") -> DataFrame:
    """Pull by segments, ranges of source ids of about equal numbers of edges: a task reads the values of one range only and makes partial
    results for all destinations, which are merged afterwards."""
    return _sent(edges, vec).repartitionByRange(segments, "src").groupBy(F.col("dst").alias("id")).agg(_val(agg))


def hub_split(layout: HubSplit, vec: DataFrame, agg: str = "sum", partitions: int | None = None, weight: Column | None = None) -> DataFrame:
    """Push into the hubs, pull for all others; the two sets of destinations are disjoint. ``weight``, over src and dst, is added to each value sent."""
    return push(layout.flipped.select("src", "dst"), vec, "buffer", agg, weight=weight).unionByName(pull(layout.sparse, vec, "routed", agg, partitions, weight))


def planned(layout: HubSplit, vec: DataFrame, agg: str = "sum", partitions: int | None = None) -> DataFrame:
    """Each group of edges (into hubs, others) in the direction that sends fewer rows, counted beforehand for hashed ids."""
    n = parts_of(layout.sparse, partitions)
    way = {r["grp"]: r["choice"] for r in direction_costs(layout, lambda c, p: F.pmod(F.xxhash64(c), F.lit(p)), n).collect()}  # two rows
    parts = [push(e, vec, "buffer", agg) if way.get(name) == "push" else pull(e, vec, "routed", agg, n) for name, e in (("hub", layout.flipped.select("src", "dst")), ("sparse", layout.sparse))]
    return parts[0].unionByName(parts[1])


def direction_costs(layout: HubSplit, partition_of, partitions: int) -> DataFrame:
    """For the hub edges and the others: exchange rows of pull and push over ``partitions``, and the cheaper direction."""
    both = layout.flipped.select(F.lit("hub").alias("grp"), "src", "dst").unionByName(layout.sparse.select(F.lit("sparse").alias("grp"), "src", "dst"))
    p = both.withColumn("ps", partition_of("src", partitions)).withColumn("pd", partition_of("dst", partitions))
    out = p.groupBy("grp").agg(F.count(F.lit(1)).alias("edges"), F.count_distinct("src").alias("n_src"), F.count_distinct("dst").alias("n_dst"), F.count_distinct("src", "pd").alias("r_src"), F.count_distinct("dst", "ps").alias("r_dst"))
    return out.withColumn("choice", F.when(F.col("r_dst") < F.col("r_src"), "push").otherwise("pull"))


ENGINES = {
    "pull_naive": lambda e, lay, v: pull(e, v, "naive"),
    "pull_routed": lambda e, lay, v: pull(e, v, "routed"),
    "push_atomic": lambda e, lay, v: push(e, v, "atomic"),
    "push_buffer": lambda e, lay, v: push(e, v, "buffer"),
    "push_dstpart": lambda e, lay, v: push(e, v, "dst_partition"),
    "segmented": lambda e, lay, v: segmented(e, v),
    "hubsplit": lambda e, lay, v: hub_split(lay, v),
    "planned": lambda e, lay, v: planned(lay, v),
}
