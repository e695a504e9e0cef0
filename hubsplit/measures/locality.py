"""Locality and cost measures: access traces, exact cache simulators, access and exchange models, topology bytes."""

from __future__ import annotations

from collections import OrderedDict

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..graph.model import Graph
from ..layout.builder import HubSplit


def pull_trace(edges: DataFrame) -> DataFrame:
    """(thread, step, owner, key): sources read in the order of destinations; each destination's run is one thread's work."""
    order = Window.partitionBy("thread").orderBy("dst", "src")
    return edges.withColumn("thread", F.pmod(F.col("dst"), F.lit(8))).select("thread", (F.row_number().over(order) - 1).cast("long").alias("step"), F.col("dst").alias("owner"), F.col("src").alias("key"))


def push_trace(edges: DataFrame) -> DataFrame:
    """(thread, step, owner, key): destinations written in the order of sources."""
    order = Window.partitionBy("thread").orderBy("src", "dst")
    return edges.withColumn("thread", F.pmod(F.col("src"), F.lit(8))).select("thread", (F.row_number().over(order) - 1).cast("long").alias("step"), F.col("src").alias("owner"), F.col("dst").alias("key"))


def direct_mapped(trace: DataFrame, sets: int) -> DataFrame:
    """trace with hit: the last key of the same set was this one."""
    w = Window.partitionBy("thread", F.pmod("key", F.lit(sets))).orderBy("step")
    return trace.withColumn("hit", F.coalesce(F.lag("key").over(w) == F.col("key"), F.lit(False)))


def lru2(trace: DataFrame) -> DataFrame:
    """Exact LRU of two entries: same key as before, or as two runs of equal keys before."""
    w = Window.partitionBy("thread").orderBy("step")
    t = trace.withColumn("fresh", F.coalesce(F.lag("key").over(w) != F.col("key"), F.lit(True)))
    runs = t.filter("fresh").withColumn("hit", F.coalesce(F.lag("key", 2).over(w) == F.col("key"), F.lit(False)))
    return t.filter("not fresh").select("thread", "step", "owner", "key", F.lit(True).alias("hit")).unionByName(runs.select("thread", "step", "owner", "key", "hit"))


def simulate_lru(trace: DataFrame, capacity: int) -> DataFrame:
    """Exact LRU of any capacity, a thread at a time; (thread, accesses, hits)."""
    import pandas as pd

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        held: OrderedDict = OrderedDict()
        hits = 0
        for key in pdf.sort_values("step")["key"].tolist():
            if key in held:
                hits += 1
                held.move_to_end(key)
            else:
                held[key] = None
                if len(held) > capacity:
                    held.popitem(last=False)
        return pd.DataFrame({"thread": [pdf["thread"].iloc[0]], "accesses": [len(pdf)], "hits": [hits]})

    return trace.select(F.col("thread").cast("long").alias("thread"), "step", "key").groupBy("thread").applyInPandas(run, "thread long, accesses long, hits long")


def miss_rate_by_degree(simulated: DataFrame) -> DataFrame:
    """Accesses and misses by powers of two of the owner's number of accesses (its degree)."""
    deg = simulated.groupBy("owner").agg(F.count(F.lit(1)).alias("deg"), F.count_if(~F.col("hit")).alias("misses"))
    return deg.groupBy((F.length(F.bin("deg")) - 1).cast("long").alias("bucket")).agg(F.sum("deg").alias("accesses"), F.sum("misses").alias("misses"))


def topology_bytes(v: int, e: int, feeders_and_hubs: int, blocks: int, index_b: int = 8, id_b: int = 4) -> tuple[int, int]:
    """Bytes of the destination-major index, and of the layout with an index over hubs and feeders for each block."""
    plain = index_b * (v + 1) + id_b * e
    return plain, plain + index_b * (feeders_and_hubs + 1) * blocks


def access_model(v: int, e: int, flipped: int, hubs: int, blocks: int, threads: int, sources: int) -> dict[str, int]:
    """Loads and stores of one iteration: pull, and hub-split with its four extra kinds of access."""
    return {
        "pull": 2 * e + 2 * v,
        "topology": sources * blocks,
        "buffer": 2 * flipped,
        "merge": threads * hubs,
        "reset": threads * hubs,
        "split": 2 * e + 2 * v + sources * blocks + flipped + 2 * threads * hubs,
    }


def shuffle_model(layout: HubSplit, partitions: int = 8) -> DataFrame:
    """Exchange rows of pull, push and hub-split for numeric ids, partition = id mod P."""
    from ..kernel.engines import direction_costs

    costs = direction_costs(layout, lambda c, p: F.pmod(F.col(c), F.lit(p)), partitions)
    hub = F.col("grp") == "hub"
    return costs.agg(
        F.sum(F.when(hub, F.col("r_dst")).otherwise(F.col("r_src"))).alias("hubsplit_rows"), F.sum("r_src").alias("pull_rows_bound"), F.sum("r_dst").alias("push_rows_bound"), F.sum("edges").alias("atomic_rows")
    )


def engine_rows(g: Graph, hubs: int, partitions: int = 8) -> DataFrame:
    """(engine, exchanged): rows that cross the exchange of an iteration, for a graph of dense ids whose first ``hubs`` vertices are hubs."""
    ps, pd, hub = F.pmod("src", F.lit(partitions)), F.pmod("dst", F.lit(partitions)), F.col("dst") < hubs

    def different(group: Column | None, *of) -> Column:
        return F.count_distinct(*[F.when(group, c) for c in of]) if group is not None else F.count_distinct(*of)

    c = g.edges.agg(F.count(F.lit(1)).alias("e"), different(None, "src", pd).alias("r_src"), different(None, "dst", ps).alias("r_dst"), different(hub, F.col("dst"), ps).alias("h_dst"), different(~hub, F.col("src"), pd).alias("s_src"), different(~hub, F.col("dst"), ps).alias("s_dst"))
    made = {"pull_naive": "e", "pull_routed": "r_src", "push_buffer": "r_dst", "push_atomic": "e", "hubsplit": "h_dst + s_src", "dense": "h_dst + s_dst"}
    return c.select(F.explode(F.array(*[F.struct(F.lit(k).alias("engine"), F.expr(x).alias("exchanged")) for k, x in made.items()])).alias("x")).select("x.*")


def vec_diff(a: DataFrame, b: DataFrame) -> DataFrame:
    """(n, l1, largest): distance of two vectors (id, val); an id that one lacks counts as 0 there."""
    both = a.select("id", "val", F.lit(1).alias("sign")).unionByName(b.select("id", "val", F.lit(-1).alias("sign")))
    gap = F.abs("gap")
    each = both.groupBy("id").agg(F.sum(F.col("val") * F.col("sign")).alias("gap"))
    return each.agg(F.count(F.lit(1)).alias("n"), F.coalesce(F.sum(gap), F.lit(0)).alias("l1"), F.coalesce(F.max(gap), F.lit(0)).alias("largest"))
