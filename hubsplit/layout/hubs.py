"""Which vertices are hubs: ranking by in-degree, blocks of hubs, admission of blocks."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..graph.model import Graph, degrees
from ..plans.lineage import cut

#: Fixed defaults: bytes of the private cache level that holds the hub values, bytes of a value, share of the first block's sources.
BUFFER_BYTES, VALUE_BYTES, THRESHOLD = 1 << 20, 8, 0.5
#: Hub tables are broadcast up to this size; an id that is no number counts as ID_BYTES.
MAX_BROADCAST_BYTES, ID_BYTES = 64 << 20, 1024
#: Up to so many rows the ranking is a top-k on the driver; beyond, a cut in the histogram of degrees and a sort in ranges.
MAX_TOP = 10_000
#: Block-by-block admission looks at so many blocks in a job at most.
MAX_RUN = 4096


def hubs_per_block(buffer_bytes: int = BUFFER_BYTES, value_bytes: int = VALUE_BYTES) -> int:
    return max(1, buffer_bytes // value_bytes)


def rank_hubs(g: Graph, limit: int | None, rank_by: str = "in") -> DataFrame:
    """id, deg, hub_rank of the ``limit`` vertices of highest degree (ties: smaller id); None ranks all.

    A small limit is a top-k. For others a histogram of degrees gives the least degree that can be among them, and those above it are sorted in ranges.
    """
    if rank_by == "in":
        deg = g.edges.groupBy(F.col("dst").alias("id")).agg(F.count(F.lit(1)).alias("deg"))
    else:
        deg = degrees(g).select("id", F.col({"out": "out_deg", "total": "total_deg"}[rank_by]).alias("deg")).filter("deg > 0")
    if limit is None or limit > MAX_TOP:
        from .builder import dense_numbers

        if limit is not None:
            deg, room, least = cut(deg), limit, 0
            level = F.floor(F.log2("deg") * 64).cast("int")
            for r in deg.groupBy(level.alias("level")).count().orderBy(F.desc("level")).collect():  # a few thousand levels at most
                least = r["level"]
                room -= r["count"]
                if room <= 0:
                    break
            deg = deg.filter(level >= least)
        ranked = dense_numbers(deg.withColumn("_d", -F.col("deg")), "hub_rank", "_d", "id").select("id", "deg", "hub_rank")
        return ranked if limit is None else ranked.filter(F.col("hub_rank") < limit)
    top = deg.orderBy(F.desc("deg"), "id").limit(limit)
    return top.select("id", "deg", (F.row_number().over(Window.orderBy(F.desc("deg"), "id")) - 1).cast("long").alias("hub_rank"))


def sized(hubs: DataFrame, rows: int | None) -> DataFrame:
    """A broadcast where ``rows`` rows of the table stay below the bound; else the join shuffles."""
    width = sum(8 if isinstance(f.dataType, T.NumericType) else ID_BYTES for f in hubs.schema.fields)
    return F.broadcast(hubs) if rows is not None and rows * width <= MAX_BROADCAST_BYTES else hubs


def limit_of(h: int, max_blocks: int | None) -> int | None:
    return None if max_blocks is None else h * max_blocks


def block_sources(g: Graph, ranks: DataFrame, h: int, max_blocks: int | None, method: str = "exact") -> DataFrame:
    """For each block of h hubs: hv (different sources), edges, min_deg, n_hubs; all blocks in one job."""
    hub_edges = g.edges.join(sized(ranks.select(F.col("id").alias("dst"), "deg", "hub_rank"), limit_of(h, max_blocks)), "dst")
    count = F.approx_count_distinct("src", 0.02) if method == "sketch" else F.count_distinct("src")
    block = F.expr(f"hub_rank div {h} + 1").alias("block")
    return hub_edges.groupBy(block).agg(count.alias("hv"), F.count(F.lit(1)).alias("edges"), F.min("deg").alias("min_deg"), F.count_distinct("hub_rank").alias("n_hubs"))


def block_sources_onepass(g: Graph, ranks: DataFrame, h: int, max_blocks: int | None) -> DataFrame:
    """Only sources of the first block are looked at: a lower bound of hv from one pass over their out-edges."""
    hub = sized(ranks.select(F.col("id").alias("dst"), "hub_rank"), limit_of(h, max_blocks))
    first = g.edges.join(hub.filter(F.col("hub_rank") < h), "dst").select("src").distinct()
    near = g.edges.join(hub, "dst").join(first, "src", "left_semi")
    return near.groupBy(F.expr(f"hub_rank div {h} + 1").alias("block")).agg(F.count_distinct("src").alias("hv"))


def union_base(g: Graph, ranks: DataFrame, h: int) -> int:
    """The other base of admission: hubs of the first block and their sources together."""
    hub = sized(ranks.filter(F.col("hub_rank") < h).select(F.col("id").alias("dst")), h)
    sources = g.edges.join(hub, "dst", "left_semi").select(F.col("src").alias("id"))
    return sources.unionByName(hub.withColumnRenamed("dst", "id")).distinct().count()


def admitted(table: DataFrame, threshold: float = THRESHOLD, base: int | None = None, strict: bool = True) -> DataFrame:
    """block_sources with the column admitted: the first block, and each next one while its sources stay above the threshold.

    base: what the threshold is a share of (None: sources of the first block); strict False also takes blocks that just reach it.
    """
    order = Window.orderBy("block")
    least = threshold * (F.first("hv").over(order) if base is None else F.lit(base))
    passes = (F.col("block") == 1) | (F.col("hv") > least if strict else F.col("hv") >= least)
    return table.withColumn("_p", passes.cast("int")).withColumn("admitted", F.min("_p").over(order.rowsBetween(Window.unboundedPreceding, 0)) == 1).drop("_p")


def admit_blocks(table: DataFrame, threshold: float = THRESHOLD) -> int:
    """Number of blocks; the table has one row for each candidate block."""
    return admitted(table, threshold).filter("admitted").count()


def admit_whole(table: DataFrame, threshold: float = THRESHOLD) -> int:
    """As admit_blocks, for a table of all blocks: up to the first that fails, without a window over them."""
    first = table.filter("block = 1").select("hv").first()
    if first is None:
        return 0
    stop = table.filter((F.col("block") > 1) & ~(F.col("hv") > threshold * first["hv"])).agg(F.min("block")).first()[0]
    return table.count() if stop is None else stop - 1


def admit_blocks_iterative(g: Graph, h: int, threshold: float = THRESHOLD, max_blocks: int | None = None) -> int:
    """Block after block, stopping at the first that fails; a job counts the next run of blocks, each run twice as long as the one before."""
    limit = limit_of(h, max_blocks)
    rows = cut(g.edges.join(sized(rank_hubs(g, limit).select(F.col("id").alias("dst"), "hub_rank"), limit), "dst").select("hub_rank", "src"))
    first, n, run = None, 0, 1
    while max_blocks is None or n < max_blocks:
        top = n + run if max_blocks is None else min(n + run, max_blocks)
        own = rows.filter((F.col("hub_rank") >= n * h) & (F.col("hub_rank") < top * h))
        found = dict(own.groupBy(F.expr(f"hub_rank div {h}").alias("block")).agg(F.count_distinct("src")).collect())  # a row for each block of the run
        for block in range(n, top):
            hv = found.get(block, 0)
            first = hv if first is None else first
            if not hv or (block and not hv > threshold * first):
                return block
        n, run = top, min(2 * run, MAX_RUN)
    return n
