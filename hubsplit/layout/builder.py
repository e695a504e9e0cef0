"""The hub-split layout: vertex classes, relabelling, flipped blocks, sparse block, and its storage."""

from __future__ import annotations

import json
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..graph.model import Graph
from ..plans.lineage import cut
from .hubs import THRESHOLD, admit_blocks, admit_whole, block_sources, limit_of, rank_hubs, sized

HUB, FEEDER, FRINGE = 0, 1, 2


def classify(g: Graph, hubs: DataFrame, n_hubs: int) -> DataFrame:
    """id, cls, hub_rank: hubs, feeders (an edge into a hub), fringe (none)."""
    hub = sized(hubs.select("id", "hub_rank"), n_hubs)
    feeders = g.edges.join(sized(hubs.select(F.col("id").alias("dst")), n_hubs), "dst", "left_semi").select(F.col("src").alias("id"), F.lit(FEEDER).alias("c"))
    seen = g.vertices.withColumn("c", F.lit(FRINGE)).unionByName(feeders).groupBy("id").agg(F.min("c").alias("c"))
    return seen.join(hub, "id", "left").select("id", F.when(F.col("hub_rank").isNotNull(), HUB).otherwise(F.col("c")).alias("cls"), "hub_rank")


def dense_numbers(df: DataFrame, name: str, *order: str) -> DataFrame:
    """Numbers rows from 0 in total order without a one-partition window: range partitions, their counts, local places."""
    ranged = cut(df.repartitionByRange(*order).sortWithinPartitions(*order).withColumn("_m", F.monotonically_increasing_id()))
    part = F.shiftright("_m", 33).alias("_part")
    counts = sorted(ranged.groupBy(part).count().collect())  # a row for each partition
    start, offsets = 0, []
    for p, n in counts:
        offsets.append((p, start))
        start += n
    if not offsets:
        return ranged.withColumn(name, F.col("_m")).drop("_m")
    table = df.sparkSession.createDataFrame(offsets, "_part long, _start long")
    return ranged.withColumn("_part", part).join(F.broadcast(table), "_part").withColumn(name, F.col("_start") + F.col("_m").bitwiseAND(F.lit((1 << 33) - 1))).drop("_m", "_part", "_start")


def relabel(classes: DataFrame, inner: DataFrame | None = None) -> DataFrame:
    """old_id, new_id, cls, hub_rank: hubs by rank, then feeders, then fringe, either in their initial order or in ``inner`` (old_id, new_id)."""
    keyed = classes.select(F.col("id").alias("old_id"), "cls", "hub_rank", F.coalesce("hub_rank", F.lit(-1)).alias("_r"))
    if inner is not None:
        keyed = keyed.join(inner.select("old_id", F.col("new_id").alias("_i")), "old_id", "left")
        return dense_numbers(keyed, "new_id", "cls", "_r", "_i", "old_id").select("old_id", "new_id", "cls", "hub_rank")
    return dense_numbers(keyed, "new_id", "cls", "_r", "old_id").select("old_id", "new_id", "cls", "hub_rank")


@dataclass
class HubSplit:
    """edges with the block they are in: flipped (block >= 1, pushed) or sparse (block 0, pulled)."""

    flipped: DataFrame  # block, src, dst, hub_rank
    sparse: DataFrame  # src, dst
    hubs: DataFrame  # id, deg, hub_rank
    h: int
    blocks: int
    facts: dict = field(default_factory=dict)

    @classmethod
    def build(cls, g: Graph, h: int, threshold: float = THRESHOLD, max_blocks: int | None = None, admit: bool = True) -> HubSplit:
        """max_blocks None: every vertex with an edge into it is a candidate."""
        g.settle()
        ranks = cut(rank_hubs(g, limit_of(h, max_blocks)))
        if not admit:
            blocks = -(-ranks.count() // h) if max_blocks is None else max_blocks
        elif max_blocks is None:
            blocks = admit_whole(cut(block_sources(g, ranks, h, None)), threshold)
        else:
            blocks = admit_blocks(block_sources(g, ranks, h, max_blocks), threshold)
        hubs = ranks.filter(F.col("hub_rank") < blocks * h)
        key = sized(hubs.select(F.col("id").alias("dst"), "hub_rank"), blocks * h)
        flipped = g.edges.join(key, "dst").select(F.expr(f"hub_rank div {h} + 1").alias("block"), "src", "dst", "hub_rank")
        return cls(flipped, g.edges.join(key.select("dst"), "dst", "left_anti").select("src", "dst"), hubs, h, blocks)

    def flipped_rows(self) -> DataFrame:
        """Source-major form: one row for each (block, source) with its hubs."""
        return self.flipped.groupBy("block", "src").agg(F.sort_array(F.collect_list("hub_rank")).alias("hubs"))

    def sparse_rows(self) -> DataFrame:
        """Destination-major form: the sources of each vertex that is no hub."""
        return self.sparse.groupBy("dst").agg(F.sort_array(F.collect_list("src")).alias("srcs"))

    def save(self, path: str) -> None:
        self.flipped.write.partitionBy("block").mode("overwrite").parquet(f"{path}/flipped")
        self.sparse.write.mode("overwrite").parquet(f"{path}/sparse")
        self.hubs.write.mode("overwrite").parquet(f"{path}/hubs")
        spark = self.sparse.sparkSession
        facts = {"h": self.h, "blocks": self.blocks, "print": self.fingerprint()}
        spark.createDataFrame([(json.dumps(facts),)], "manifest string").coalesce(1).write.mode("overwrite").text(f"{path}/manifest")

    @classmethod
    def load(cls, spark: SparkSession, path: str) -> HubSplit:
        facts = json.loads(spark.read.text(f"{path}/manifest").first()[0])
        flipped = spark.read.parquet(f"{path}/flipped").select(F.col("block").cast("long"), "src", "dst", "hub_rank")
        return cls(flipped, spark.read.parquet(f"{path}/sparse"), spark.read.parquet(f"{path}/hubs"), facts["h"], facts["blocks"], facts)

    def fingerprint(self) -> list[str]:
        """Counts and order-free hash sums of both blocks of edges."""
        sums = [F.count(F.lit(1)), F.sum(F.xxhash64("src", "dst").cast("decimal(38,0)"))]
        return [str(x) for part in (self.flipped, self.sparse) for x in part.agg(*sums).first()]

    def verify(self) -> None:
        """Raises ValueError where a loaded layout isn't the one that was saved."""
        if (found := self.fingerprint()) != self.facts.get("print"):
            raise ValueError(f"the stored layout has changed: {found}, not {self.facts.get('print')}")


def layout_stats(g: Graph, layout: HubSplit) -> DataFrame:
    """Counts of the layout, from one grouping of the ends of all edges by vertex."""
    hubs = layout.hubs.select(F.col("id").alias("dst"), "hub_rank")
    known = g.edges.join(sized(hubs, layout.h * layout.blocks), "dst", "left")
    hub = F.col("hub_rank").isNotNull()
    ends = F.array(F.struct(F.col("src").alias("id"), F.lit(0).alias("deg"), hub.alias("feeds"), F.lit(False).alias("hub")), F.struct(F.col("dst").alias("id"), F.lit(1).alias("deg"), F.lit(False).alias("feeds"), hub.alias("hub")))
    v = known.select(F.explode(ends).alias("x")).select("x.*").groupBy("id").agg(F.sum("deg").alias("deg"), F.bool_or("feeds").alias("feeds"), F.bool_or("hub").alias("hub"))
    none = F.lit(0).cast("long")
    return v.agg(
        F.lit(layout.blocks).cast("long").alias("n_blocks"),
        F.coalesce(F.sum("deg"), none).alias("e"),
        F.coalesce(F.sum(F.when(F.col("hub"), F.col("deg"))), none).alias("flipped_edges"),
        F.count_if("hub").alias("n_hubs"),
        F.min(F.when(F.col("hub"), F.col("deg"))).alias("min_hub_deg"),
        F.count(F.lit(1)).alias("v"),
        F.count_if(~F.col("hub") & F.col("feeds")).alias("feeders"),
        F.count_if(~F.col("hub") & ~F.col("feeds")).alias("fringe"),
        F.coalesce(F.max(F.when(~F.col("hub"), F.col("deg"))), none).alias("sparse_max_in"),
    )
