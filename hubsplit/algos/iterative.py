"""Analytics on the traversal kernel. Integer arithmetic throughout, so every engine and any order of sums agree exactly."""

from __future__ import annotations

from collections.abc import Callable

import itertools

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..graph.model import Graph
from ..layout.hubs import MAX_TOP, rank_hubs, sized
from ..operators.vectors import vector_max, vector_sum
from ..plans.lineage import cut
from .triangles import at_core, core_rest, degrees_of, in_bytes, numbered, numbering, split_at, triangles_by_colours, triangles_by_core, undirected

Engine = Callable[[DataFrame], DataFrame]
#: Ranks are whole multiples of 1e-12.
UNIT = 10**12


def pagerank_fixed(g: Graph, engine: Engine, iterations: int = 10, cut_every: int = 4) -> DataFrame:
    """(id, rank): 0.15 / n plus 0.85 times the sum of rank / out-degree over in-neighbours; sinks pass nothing on."""
    vertices = cut(g.vertices.join(g.edges.groupBy(F.col("src").alias("id")).agg(F.count(F.lit(1)).alias("out_deg")), "id", "left"))
    n = vertices.count()
    base = 15 * UNIT // (100 * max(n, 1))
    state = vertices.withColumn("rank", F.lit(UNIT // max(n, 1)).cast("long"))
    for i in range(1, iterations + 1):
        vec = state.filter("out_deg is not null").select("id", F.expr("rank div out_deg").alias("val"))
        summed = engine(vec)
        state = vertices.join(summed, "id", "left").select("id", "out_deg", (F.lit(base) + F.expr("85 * coalesce(val, 0L) div 100")).alias("rank"))
        if i % cut_every == 0 and i < iterations:
            state = cut(state)
    return state.select("id", "rank")


def pagerank(g: Graph, engine: Engine, iterations: int = 20, damping: float = 0.85, tol: float | None = None, dangling: str = "drop") -> DataFrame:
    """In doubles; stops early when the ranks move by less than tol in sum. dangling 'uniform' spreads what sinks hold."""
    vertices = cut(g.vertices.join(g.edges.groupBy(F.col("src").alias("id")).agg(F.count(F.lit(1)).alias("out_deg")), "id", "left"))
    n = max(vertices.count(), 1)
    state = vertices.withColumn("rank", F.lit(1.0 / n))
    for i in range(iterations):
        lost = state.filter("out_deg is null").agg(F.sum("rank")).first()[0] or 0.0 if dangling == "uniform" else 0.0
        summed = engine(state.filter("out_deg is not null").select("id", (F.col("rank") / F.col("out_deg")).alias("val")))
        new = vertices.join(summed, "id", "left").select("id", "out_deg", (F.lit((1 - damping) / n) + damping * (F.coalesce("val", F.lit(0.0)) + lost / n)).alias("rank"))
        if tol is not None or i % 4 == 3:
            new = cut(new)
        if tol is not None and new.join(state.select("id", F.col("rank").alias("old")), "id").agg(F.sum(F.abs(F.col("rank") - F.col("old")))).first()[0] < tol:
            return new.select("id", "rank")
        state = new
    return state.select("id", "rank")


def spmv_power(engine: Engine, vec: DataFrame, k: int) -> DataFrame:
    for _ in range(k):
        vec = engine(vec)
    return vec


def hits_fixed(g: Graph, iterations: int = 2) -> DataFrame:
    """(id, hub, authority) in whole numbers, unnormalised sums from all ones."""
    hub = g.vertices.withColumn("val", F.lit(1).cast("long"))
    authority = hub
    for _ in range(iterations):
        authority = g.edges.join(hub.withColumnRenamed("id", "src"), "src").groupBy(F.col("dst").alias("id")).agg(F.sum("val").alias("val"))
        hub = g.edges.join(authority.withColumnRenamed("id", "dst"), "dst").groupBy(F.col("src").alias("id")).agg(F.sum("val").alias("val"))
    return g.vertices.join(hub.withColumnRenamed("val", "hub"), "id", "left").join(authority.withColumnRenamed("val", "authority"), "id", "left").select("id", F.coalesce("hub", F.lit(0)).alias("hub"), F.coalesce("authority", F.lit(0)).alias("authority"))


def label_propagation(g: Graph, iterations: int = 2) -> DataFrame:
    """(id, label): the most frequent label among neighbours in either direction, smallest on ties."""
    both = g.edges.unionByName(g.edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"))).distinct()
    labels = g.vertices.withColumn("label", F.col("id"))
    for _ in range(iterations):
        votes = both.join(labels.withColumnRenamed("id", "src"), "src").groupBy("dst", "label").agg(F.count(F.lit(1)).alias("n"))
        top = votes.groupBy("dst").agg(F.max("n").alias("n"))
        labels = votes.join(top, ["dst", "n"]).groupBy(F.col("dst").alias("id")).agg(F.min("label").alias("label"))
    return labels


def bfs_levels(g: Graph, source) -> DataFrame:
    """(id, level): least number of edges from the source; a frontier at a time."""
    kind = g.edges.schema["src"].dataType
    seen = cut(g.edges.sparkSession.createDataFrame([(source,)], ["id"]).select(F.col("id").cast(kind), F.lit(0).cast("long").alias("level")))
    frontier = seen
    for level in itertools.count(1):
        new = g.edges.join(frontier.select(F.col("id").alias("src")), "src").select(F.col("dst").alias("id")).distinct()
        frontier = cut(new.join(seen, "id", "left_anti").withColumn("level", F.lit(level).cast("long")))
        if frontier.isEmpty():
            break
        seen = cut(seen.unionByName(frontier))
    return seen


def sssp(weighted: DataFrame, source) -> DataFrame:
    """(id, dist) over edges (src, dst, w): relaxation of the vertices that changed, until none does; weights below 0 are refused."""
    if not weighted.filter("w < 0").isEmpty():
        raise ValueError("weights below 0")
    kind = weighted.schema["src"].dataType
    best = cut(weighted.sparkSession.createDataFrame([(source,)], ["id"]).select(F.col("id").cast(kind), F.lit(0).cast("long").alias("dist")))
    changed = best
    while True:
        offers = weighted.join(changed.withColumnRenamed("id", "src"), "src").groupBy(F.col("dst").alias("id")).agg(F.min(F.col("dist") + F.col("w")).alias("offer"))
        changed = cut(offers.join(best, "id", "left").filter("dist is null or offer < dist").select("id", F.col("offer").alias("dist")))
        if changed.isEmpty():
            return best
        best = cut(best.unionByName(changed).groupBy("id").agg(F.min("dist").alias("dist")))


def components(g: Graph) -> DataFrame:
    """(id, component): smallest id of the weakly connected component, by rounds of star contraction."""
    edges = cut(g.edges.filter("src <> dst").select(F.greatest("src", "dst").alias("u"), F.least("src", "dst").alias("v")).distinct())
    before = None
    while True:
        both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).withColumn("m", F.least("m", "u"))
        large = both.filter("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(least, "u").filter("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
        edges = cut(small.unionByName(least.select("u", F.col("m").alias("v"))).distinct())
        now = edges.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if now == before:
            break
        before = now
    return g.vertices.join(edges.select(F.col("u").alias("id"), F.col("v").alias("c")), "id", "left").select("id", F.coalesce("c", "id").alias("component"))


def triangle_count(g: Graph, pairs: DataFrame | None = None) -> DataFrame:
    """(triangles): undirected triangles; equal edges count once. pairs: the graph's undirected edges in stored bytes, where they are at hand."""
    return triangles_by_core(in_bytes(numbered(undirected(g.edges))) if pairs is None else pairs)


def triangle_count_hubs(g: Graph, n_hubs: int, pairs: DataFrame | None = None) -> DataFrame:
    """As triangle_count, split at the ``n_hubs`` vertices of highest undirected degree: triangles with two or three hubs (at_hubs) are closed by a look-up
    among the edges between hubs, as bits; the others have no such edge and are counted without them. With pairs, equal degrees go by number."""
    if n_hubs > MAX_TOP:
        return triangle_count_hubs_joined(g, n_hubs)
    if pairs is None:
        und = undirected(g.edges)
        number = numbering(und)
        pairs = in_bytes(und.select(number(F.col("a")).alias("a"), number(F.col("b")).alias("b")))
        deg = und.select(F.explode(F.array("a", "b")).alias("id")).groupBy("id").agg(F.count(F.lit(1)).alias("d"))
        top = deg.orderBy(F.desc("d"), "id").limit(n_hubs).select(number(F.col("id")).alias("id"))
    else:
        top = degrees_of(pairs).orderBy(F.desc("d"), "id").limit(n_hubs).select("id")
    hubs = [r["id"] for r in top.collect()]
    if not hubs:
        return triangles_by_core(pairs).withColumn("at_hubs", F.lit(0).cast("long"))
    blocks = split_at(pairs, hubs, 1)
    at_hubs = at_core(blocks.filter("block < 1"), len(hubs)).select(F.col("n").alias("triangles"), F.col("n").alias("at_hubs"))
    rest = triangles_by_core(core_rest(blocks, hubs)).withColumn("at_hubs", F.lit(0).cast("long"))
    return at_hubs.unionByName(rest).agg(F.sum("triangles").alias("triangles"), F.sum("at_hubs").alias("at_hubs"))


def triangle_count_hubs_joined(g: Graph, n_hubs: int) -> DataFrame:
    """triangle_count_hubs for more hubs than the driver ranks: edges between hubs are a table, broadcast where their number is small."""
    und = undirected(g.edges)
    deg = und.select(F.explode(F.array("a", "b")).alias("id")).groupBy("id").agg(F.count(F.lit(1)).alias("d"))
    hubs = cut(deg.orderBy(F.desc("d"), "id").limit(n_hubs)) if n_hubs <= MAX_TOP else rank_hubs(Graph(und.select(F.col("a").alias("src"), F.col("b").alias("dst")).union(und.select("b", "a"))), n_hubs).select("id", F.col("deg").alias("d"))
    known = lambda end, flag: sized(hubs.select(F.col("id").alias(end), F.lit(True).alias(flag)), n_hubs)
    e = und.join(known("a", "ha"), "a", "left").join(known("b", "hb"), "b", "left").select("a", "b", F.coalesce("ha", F.lit(False)).alias("ha"), F.coalesce("hb", F.lit(False)).alias("hb"))
    core = cut(e.filter("ha and hb").select("a", "b"))
    rest = triangles_by_colours(e.filter("not (ha and hb)").select("a", "b"))
    near = e.filter("ha <> hb").select(F.when(F.col("ha"), F.col("b")).otherwise(F.col("a")).alias("v"), F.when(F.col("ha"), F.col("a")).otherwise(F.col("b")).alias("hub"))
    wedges = near.alias("x").join(near.alias("y"), F.col("x.v") == F.col("y.v")).filter("x.hub < y.hub").select(F.col("x.hub").alias("a"), F.col("y.hub").alias("b"))
    two = wedges.join(sized(core, core.count()), ["a", "b"], "left_semi").agg(F.count(F.lit(1)).alias("triangles"))
    at_hubs = two.unionByName(triangles_by_colours(core)).withColumn("at_hubs", F.col("triangles"))
    return at_hubs.unionByName(rest.withColumn("at_hubs", F.lit(0).cast("long"))).agg(F.sum("triangles").alias("triangles"), F.sum("at_hubs").alias("at_hubs"))


def gnn_layer(g: Graph, features: DataFrame, dims: int, agg: str = "sum", weight: list[list[int]] | None = None, relu: bool = False) -> DataFrame:
    """(id, vec): one layer of neural aggregation: in-neighbours' vectors (id, vec) summed, averaged or maximised place by place, times a
    matrix (a row for each output), then cut off at 0 with ``relu``. Whole-number vectors keep whole numbers but for the mean."""
    total = vector_max("vec", dims) if agg == "max" else vector_sum("vec", dims)
    out = g.edges.join(features.withColumnRenamed("id", "src"), "src").groupBy(F.col("dst").alias("id")).agg(total.alias("vec"), F.count(F.lit(1)).alias("n"))
    at = [F.get("vec", F.lit(i)) / F.col("n") if agg == "mean" else F.get("vec", F.lit(i)) for i in range(dims)]
    if weight is not None:
        at = [sum((F.lit(w) * x for w, x in zip(row, at, strict=True)), F.lit(0)) for row in weight]
    return out.select("id", F.array(*[F.greatest(x, F.lit(0)) if relu else x for x in at]).alias("vec"))


def neighbour_mean(g: Graph, features: DataFrame, dims: int) -> DataFrame:
    """(id, pos, total, n): element-wise sums of in-neighbours' vectors (id, vec) - one layer of neural aggregation before its weights."""
    sums = [F.sum(F.get("vec", F.lit(i))).alias(f"s{i}") for i in range(dims)]
    agg = g.edges.join(features.withColumnRenamed("id", "src"), "src").groupBy(F.col("dst").alias("id")).agg(F.count(F.lit(1)).alias("n"), *sums)
    return agg.select("id", "n", F.posexplode(F.array(*[f"s{i}" for i in range(dims)])).alias("pos", "total"))


def belief_propagation(g: Graph, priors: DataFrame, coupling_permille: int = 100, iterations: int = 2) -> DataFrame:
    """(id, belief): linearised beliefs in whole units; priors (id, prior)."""
    both = g.edges.unionByName(g.edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"))).distinct()
    prior = g.vertices.join(priors, "id", "left").select("id", F.coalesce("prior", F.lit(0)).cast("long").alias("prior"))
    belief = prior.withColumnRenamed("prior", "val")
    for _ in range(iterations):
        inbox = both.join(belief.withColumnRenamed("id", "src"), "src").groupBy(F.col("dst").alias("id")).agg(F.sum("val").alias("got"))
        belief = prior.join(inbox, "id", "left").select("id", (F.col("prior") + F.expr(f"coalesce(got, 0L) * {coupling_permille}L div 1000")).alias("val"))
    return belief.withColumnRenamed("val", "belief")
