"""Queries of the method itself, its variants, baselines and measures, with their SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..algos import iterative
from ..graph import model
from ..graph.model import Graph
from ..kernel.dense import DenseHubSplit
from ..kernel.engines import ENGINES, direction_costs, push
from ..layout import builder, hubs
from ..layout.builder import HubSplit
from ..measures import locality
from ..orderings import simple
from ..plans.lineage import cut
from ..queries import REGISTRY, query
from ..sources import registry

#: Hubs per block and candidate blocks of each graph's workload: the given graphs are far smaller than a cache level.
HUBS = {"word_next": (256, 8), "conv_next": (256, 8), "doc_word": (256, 32), "page_link": (16, 8), "part_next": (256, 8), "part_supp": (16, 8), "user_next": (16, 12), "cust_part": (256, 8), "hierarchy": (4, 4), "doc_dup": (64, 8), "bench_doc": (4, 4)}
MAIN = ("word_next", "part_next", "page_link")
#: Before a graph's name: no cap, every vertex with an edge into it is a candidate. Kinds of queries held on these too.
WHOLE = "whole_"
WHOLE_KINDS = {"hv_sizes", "block_admission", "layout_stats", "spmv_hubsplit", "hub_rank", "hv_onepass", "admit_iterative", "vertex_classes", "class_counts", "relabel_map", "flipped_rows", "sparse_rows", "sparse_max_indegree", "zero_block", "push_phase", "pull_phase"}


def graph(spark: SparkSession, sf_dir: str, name: str) -> Graph:
    return Graph.from_edges(registry.edges(spark, sf_dir, name.removeprefix(WHOLE)))


def sizes(name: str) -> tuple[int, int | None]:
    return (HUBS[name.removeprefix(WHOLE)][0], None) if name.startswith(WHOLE) else HUBS[name]


def layout_of(g: Graph, name: str) -> HubSplit:
    h, most = sizes(name)
    return HubSplit.build(g, h, max_blocks=most)


def base_sql(name: str, threshold: float = 0.5, size: tuple[int, int | None] | None = None) -> str:
    """CTEs shared by the oracles: e, v, deg, ranks, he, hv, adm, fb, hubs, cls, vec."""
    h, most = size or sizes(name)
    cap = "" if most is None else f" QUALIFY hub_rank < {h * most}"
    return f"""WITH e AS ({registry.edges_sql(name.removeprefix(WHOLE))}),
v AS (SELECT src AS id FROM e UNION SELECT dst FROM e),
ind AS (SELECT dst AS id, count(*) AS d FROM e GROUP BY dst),
outd AS (SELECT src AS id, count(*) AS d FROM e GROUP BY src),
ranks AS (SELECT id, d AS deg, row_number() OVER (ORDER BY d DESC, id) - 1 AS hub_rank FROM ind{cap}),
he AS (SELECT hub_rank // {h} + 1 AS block, src, dst, hub_rank, deg FROM e JOIN ranks ON dst = id),
hv AS (SELECT block, count(DISTINCT src) AS hv, count(*) AS edges, min(deg) AS min_deg, count(DISTINCT hub_rank) AS n_hubs FROM he GROUP BY block),
adm AS (SELECT *, bool_and(block = 1 OR hv > {threshold} * hv1) OVER (ORDER BY block) AS admitted FROM (SELECT *, first_value(hv) OVER (ORDER BY block) AS hv1 FROM hv)),
fb AS (SELECT count(*) AS n FROM adm WHERE admitted),
hubs AS (SELECT * FROM ranks WHERE hub_rank < {h} * (SELECT n FROM fb)),
fl AS (SELECT he.* FROM he WHERE hub_rank < {h} * (SELECT n FROM fb)),
sp AS (SELECT src, dst FROM e WHERE dst NOT IN (SELECT id FROM hubs)),
cls AS (SELECT v.id, CASE WHEN hubs.id IS NOT NULL THEN 0 WHEN v.id IN (SELECT src FROM fl) THEN 1 ELSE 2 END AS cls, hubs.hub_rank FROM v LEFT JOIN hubs ON v.id = hubs.id),
map AS (SELECT id AS old_id, row_number() OVER (ORDER BY cls, coalesce(hub_rank, -1), id) - 1 AS new_id, cls, hub_rank FROM cls),
vec AS (SELECT id, d AS val FROM outd)
"""


def _vec(g: Graph) -> DataFrame:
    return g.edges.groupBy(F.col("src").alias("id")).agg(F.count(F.lit(1)).alias("val"))


def _pagerank_sql(name: str, k: int) -> str:
    unit = iterative.UNIT
    steps = ", n AS (SELECT count(*) AS n FROM v), r0 AS (SELECT v.id, d, (SELECT %d // n FROM n) AS rank FROM v LEFT JOIN outd USING (id))" % unit
    for i in range(1, k + 1):
        steps += f", s{i} AS (SELECT dst AS id, CAST(sum(rank // d) AS BIGINT) AS val FROM e JOIN r{i - 1} ON src = id GROUP BY dst), r{i} AS (SELECT v.id, d, CAST((SELECT {15 * unit} // (100 * n) FROM n) + 85 * coalesce(val, 0) // 100 AS BIGINT) AS rank FROM v LEFT JOIN s{i} USING (id) LEFT JOIN outd USING (id))"
    return base_sql(name) + steps + f" SELECT id, rank FROM r{k}"


def _admission(g: Graph, h: int, most: int | None) -> DataFrame:
    table = hubs.block_sources(g, hubs.rank_hubs(g, hubs.limit_of(h, most)), h, most)
    if most is not None:
        return hubs.admitted(table).select("block", "hv", "admitted")
    table = cut(table)
    return table.select("block", "hv", (F.col("block") <= hubs.admit_whole(table)).alias("admitted"))


SPMV = "SELECT dst AS id, CAST(sum(val) AS BIGINT) AS val FROM e JOIN vec ON src = vec.id GROUP BY dst"


#: Exchange rows of an iteration by engine, over 8 partitions of new ids.
_ENGINE_ROWS = """, x AS (SELECT a.new_id AS s, b.new_id AS d, b.cls = 0 AS hub FROM e JOIN map a ON a.old_id = src JOIN map b ON b.old_id = dst),
c AS (SELECT count(*) AS e, count(DISTINCT (s, d % 8)) AS r_src, count(DISTINCT (d, s % 8)) AS r_dst, count(DISTINCT (d, s % 8)) FILTER (hub) AS h_dst, count(DISTINCT (s, d % 8)) FILTER (NOT hub) AS s_src, count(DISTINCT (d, s % 8)) FILTER (NOT hub) AS s_dst FROM x)
SELECT unnest(['pull_naive', 'pull_routed', 'push_buffer', 'push_atomic', 'hubsplit', 'dense']) AS engine, unnest([e, r_src, r_dst, e, h_dst + s_src, h_dst + s_dst]) AS exchanged FROM c"""


def _class_order(g: Graph, lay: HubSplit) -> DataFrame:
    return builder.relabel(builder.classify(g, lay.hubs, lay.h * lay.blocks)).select("old_id", "new_id")


def len_hubs(g: Graph, name: str) -> int:
    return layout_of(g, name).hubs.count()


def _dense(g: Graph, name: str) -> DataFrame:
    engine = DenseHubSplit(g.settle(), layout_of(g, name))
    return engine.to_old(engine(engine.to_new(_vec(g))))


def _register(name: str) -> None:
    h, most = sizes(name)
    limit = hubs.limit_of(h, most)
    sql = base_sql(name)
    open_ = lambda spark, sf: graph(spark, sf, name)

    def add(kind: str, tail: str | None, f) -> None:
        if kind in WHOLE_KINDS or not name.startswith(WHOLE):
            query(f"{kind}_{name}", None if tail is None else sql + tail)(f)

    add("edges", "SELECT src, dst FROM e", lambda s, d: open_(s, d).edges)
    add("degrees", "SELECT v.id, CAST(coalesce(ind.d, 0) AS BIGINT) AS in_deg, CAST(coalesce(outd.d, 0) AS BIGINT) AS out_deg, CAST(coalesce(ind.d, 0) + coalesce(outd.d, 0) AS BIGINT) AS total_deg FROM v LEFT JOIN ind USING (id) LEFT JOIN outd USING (id)", lambda s, d: model.degrees(open_(s, d)))
    add("skew_summary", "SELECT count(*) AS v, (SELECT count(*) FROM e) AS e, CAST(max(ind.d) AS BIGINT) AS max_in, CAST(max(outd.d) AS BIGINT) AS max_out, count(*) FILTER (ind.d IS NULL) AS no_in, count(*) FILTER (outd.d IS NULL) AS no_out FROM v LEFT JOIN ind USING (id) LEFT JOIN outd USING (id)", lambda s, d: model.skew_summary(open_(s, d)))
    add("hv_sizes", "SELECT * FROM hv", lambda s, d: hubs.block_sources(g := open_(s, d), hubs.rank_hubs(g, limit), h, most))
    add("block_admission", "SELECT block, hv, admitted FROM adm", lambda s, d: _admission(open_(s, d), h, most))
    add("layout_stats", "SELECT (SELECT n FROM fb) AS n_blocks, (SELECT count(*) FROM e) AS e, (SELECT count(*) FROM fl) AS flipped_edges, (SELECT count(*) FROM hubs) AS n_hubs, (SELECT min(deg) FROM hubs) AS min_hub_deg, count(*) AS v, count(*) FILTER (cls = 1) AS feeders, count(*) FILTER (cls = 2) AS fringe, coalesce((SELECT max(c) FROM (SELECT count(*) AS c FROM sp GROUP BY dst)), 0) AS sparse_max_in FROM cls", lambda s, d: builder.layout_stats(g := open_(s, d), layout_of(g, name)))
    add("spmv_hubsplit", SPMV, lambda s, d: ENGINES["hubsplit"]((g := open_(s, d)).edges, layout_of(g, name), _vec(g)))
    if not name.startswith(WHOLE):
        add("spmv_dense", SPMV, lambda s, d: _dense(open_(s, d), name))
        add("engine_rows", _ENGINE_ROWS, lambda s, d: locality.engine_rows(simple.relabelled(g := open_(s, d), _class_order(g, layout_of(g, name))), len_hubs(g, name)))


for _name in registry.GRAPHS:
    _register(_name)
    _register(WHOLE + _name)

REGISTRY["spmv_hubsplit"] = REGISTRY["spmv_hubsplit_word_next"]


def _detail(name: str) -> None:
    h, most = sizes(name)
    limit = hubs.limit_of(h, most)
    sql = base_sql(name)
    open_ = lambda spark, sf: graph(spark, sf, name)

    def add(kind: str, tail: str | None, f) -> None:
        if kind in WHOLE_KINDS or not name.startswith(WHOLE):
            query(f"{kind}_{name}", None if tail is None else sql + tail)(f)

    add("degree_hist", "SELECT CAST(CASE WHEN coalesce(d, 0) > 0 THEN floor(log2(d)) ELSE -1 END AS BIGINT) AS bucket, count(*) AS n_vertices, CAST(sum(coalesce(d, 0)) AS BIGINT) AS n_edges FROM v LEFT JOIN ind USING (id) GROUP BY 1", lambda s, d: model.degree_histogram(open_(s, d)))
    add("hub_rank", "SELECT * FROM ranks", lambda s, d: hubs.rank_hubs(open_(s, d), limit))
    add("hv_onepass", f"SELECT block, count(DISTINCT src) AS hv FROM he WHERE src IN (SELECT src FROM he WHERE hub_rank < {h}) GROUP BY block", lambda s, d: hubs.block_sources_onepass(g := open_(s, d), hubs.rank_hubs(g, limit), h, most))
    add("hv_sketch", None, lambda s, d: hubs.block_sources(g := open_(s, d), hubs.rank_hubs(g, limit), h, most, "sketch"))
    add("admit_iterative", "SELECT n AS n_blocks FROM fb", lambda s, d: s.range(1).select(F.lit(hubs.admit_blocks_iterative(open_(s, d), h, max_blocks=most)).cast("long").alias("n_blocks")))
    add("vertex_classes", "SELECT id, cls, coalesce(hub_rank, -1) AS hub_rank FROM cls", lambda s, d: builder.classify(g := open_(s, d), (lay := layout_of(g, name)).hubs, lay.h * lay.blocks).fillna(-1, ["hub_rank"]))
    add("class_counts", "SELECT cls, count(*) AS n FROM cls GROUP BY cls", lambda s, d: builder.classify(g := open_(s, d), (lay := layout_of(g, name)).hubs, lay.h * lay.blocks).groupBy("cls").agg(F.count(F.lit(1)).alias("n")))
    add("relabel_map", "SELECT old_id, new_id, cls, coalesce(hub_rank, -1) AS hub_rank FROM map", lambda s, d: builder.relabel(builder.classify(g := open_(s, d), (lay := layout_of(g, name)).hubs, lay.h * lay.blocks)).fillna(-1, ["hub_rank"]))
    add("flipped_rows", "SELECT block, src, hub_rank FROM fl", lambda s, d: layout_of(open_(s, d), name).flipped_rows().select("block", "src", F.explode("hubs").alias("hub_rank")))
    add("sparse_rows", "SELECT src, dst FROM sp", lambda s, d: layout_of(open_(s, d), name).sparse_rows().select(F.explode("srcs").alias("src"), "dst"))
    add("zero_block", "SELECT count(*) AS violations FROM e JOIN cls a ON e.src = a.id JOIN cls b ON e.dst = b.id WHERE a.cls = 2 AND b.cls = 0", lambda s, d: _zero_block(open_(s, d), name))
    add("sparse_max_indegree", "SELECT coalesce(max(c), 0) AS max_in FROM (SELECT count(*) AS c FROM sp GROUP BY dst)", lambda s, d: layout_of(open_(s, d), name).sparse.groupBy("dst").count().agg(F.coalesce(F.max("count"), F.lit(0)).alias("max_in")))
    add("push_phase", "SELECT dst AS id, CAST(sum(val) AS BIGINT) AS val FROM fl JOIN vec ON src = vec.id GROUP BY dst", lambda s, d: push(layout_of(g := open_(s, d), name).flipped, _vec(g)))
    add("pull_phase", "SELECT dst AS id, CAST(sum(val) AS BIGINT) AS val FROM sp JOIN vec ON src = vec.id GROUP BY dst", lambda s, d: ENGINES["pull_routed"](layout_of(g := open_(s, d), name).sparse, None, _vec(g)))
    for engine in ENGINES:
        if engine != "hubsplit":
            add(f"spmv_{engine}", SPMV, lambda s, d, engine=engine: ENGINES[engine]((g := open_(s, d)).edges, layout_of(g, name) if engine == "planned" else None, _vec(g)))
    add("spmv_power3", ", p1 AS (SELECT dst AS id, CAST(count(*) AS BIGINT) AS val FROM e GROUP BY dst), p2 AS (SELECT dst AS id, CAST(sum(val) AS BIGINT) AS val FROM e JOIN p1 ON src = id GROUP BY dst), p3 AS (SELECT dst AS id, CAST(sum(val) AS BIGINT) AS val FROM e JOIN p2 ON src = id GROUP BY dst) SELECT * FROM p3", lambda s, d: _power(open_(s, d), name))
    for engine in ("hubsplit", "pull_naive", "pull_routed", "push_atomic", "segmented") if not name.startswith(WHOLE) else ():
        query(f"pagerank_fixed_{engine}_{name}", _pagerank_sql(name, 3))(lambda s, d, engine=engine: _pagerank(open_(s, d), name, engine))
    add("hits_fixed", ", a1 AS (SELECT dst AS id, count(*) AS x FROM e GROUP BY dst), h1 AS (SELECT src AS id, sum(x) AS x FROM e JOIN a1 ON dst = id GROUP BY src), a2 AS (SELECT dst AS id, sum(x) AS x FROM e JOIN h1 ON src = id GROUP BY dst), h2 AS (SELECT src AS id, sum(x) AS x FROM e JOIN a2 ON dst = id GROUP BY src) SELECT v.id, CAST(coalesce(h2.x, 0) AS BIGINT) AS hub, CAST(coalesce(a2.x, 0) AS BIGINT) AS authority FROM v LEFT JOIN h2 USING (id) LEFT JOIN a2 USING (id)", lambda s, d: iterative.hits_fixed(open_(s, d)))
    step = "SELECT dst AS id, min(label) AS label FROM (SELECT dst, label, rank() OVER (PARTITION BY dst ORDER BY count(*) DESC) AS r FROM u JOIN {0} ON u.src = {0}.id GROUP BY dst, label) WHERE r = 1 GROUP BY dst"
    add("lpa_2", f", u AS (SELECT src, dst FROM e UNION SELECT dst, src FROM e), l0 AS (SELECT id, id AS label FROM v), l1 AS ({step.format('l0')}), l2 AS ({step.format('l1')}) SELECT id, label FROM l2", lambda s, d: iterative.label_propagation(open_(s, d)))
    add("triangle_count", ", u AS (SELECT DISTINCT least(src, dst) AS a, greatest(src, dst) AS b FROM e WHERE src <> dst) SELECT count(*) AS triangles FROM u x JOIN u y ON x.b = y.a JOIN u z ON z.a = x.a AND z.b = y.b", lambda s, d: iterative.triangle_count(Graph.from_edges(registry.edges(s, d, name), dedupe=False), registry.pairs(s, d, name)))
    for kind, key, f in (
        ("initial", "v.id", lambda g: simple.order_initial(g)),
        ("degree", "-coalesce(ind.d, 0), v.id", lambda g: simple.order_by_degree(g)),
        ("hubcluster", "CASE WHEN coalesce(ind.d, 0) >= 8 THEN 0 ELSE 1 END, v.id", lambda g: simple.order_hub_cluster(g, 8)),
    ):
        add(f"order_{kind}", f"SELECT v.id AS old_id, row_number() OVER (ORDER BY {key}) - 1 AS new_id FROM v LEFT JOIN ind USING (id)", lambda s, d, f=f: f(open_(s, d)))
    add("order_random", None, lambda s, d: simple.order_random(open_(s, d)))
    add("order_community", None, lambda s, d: simple.order_by_community(open_(s, d)))


def _zero_block(g: Graph, name: str) -> DataFrame:
    lay = layout_of(g, name)
    fringe = builder.classify(g, lay.hubs, lay.h * lay.blocks).filter(F.col("cls") == builder.FRINGE).select(F.col("id").alias("src"))
    return lay.flipped.join(fringe, "src", "left_semi").agg(F.count(F.lit(1)).alias("violations"))


def _power(g: Graph, name: str) -> DataFrame:
    lay = layout_of(g, name)
    return iterative.spmv_power(lambda v: ENGINES["hubsplit"](g.edges, lay, v), g.vertices.withColumn("val", F.lit(1).cast("long")), 3)


def _pagerank(g: Graph, name: str, engine: str, iterations: int = 3) -> DataFrame:
    if engine == "hubsplit":
        dense = DenseHubSplit(g.settle(), layout_of(g, name))
        out = iterative.pagerank_fixed(simple.relabelled(g, dense.map), dense, iterations)
        return out.join(dense.map, out["id"] == dense.map["new_id"]).select(F.col("old_id").alias("id"), "rank")
    return iterative.pagerank_fixed(g.settle(), lambda v: ENGINES[engine](g.edges, None, v), iterations)


for _name in MAIN:
    _detail(_name)
    _detail(WHOLE + _name)


_COMPONENTS = """
WITH RECURSIVE e AS ({0}), u AS (SELECT src, dst FROM e UNION SELECT dst, src FROM e), v AS (SELECT DISTINCT src AS id FROM u),
r AS (SELECT id, id AS c FROM v UNION SELECT u.dst, r.c FROM r JOIN u ON u.src = r.id WHERE r.c < u.dst)
SELECT id, min(c) AS component FROM r GROUP BY id"""


@query("components_doc_dup", _COMPONENTS.format(registry.edges_sql("doc_dup")))
def components_doc_dup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return iterative.components(graph(spark, sf_dir, "doc_dup"))


@query("components_page_link")
def components_page_link(spark: SparkSession, sf_dir: str) -> DataFrame:
    return iterative.components(graph(spark, sf_dir, "page_link"))


_BFS = """
WITH RECURSIVE e AS ({0}), r AS (SELECT 1::BIGINT AS id, 0::BIGINT AS level UNION SELECT e.dst, r.level + 1 FROM r JOIN e ON e.src = r.id WHERE r.level < 12)
SELECT id, min(level) AS level FROM r GROUP BY id"""


@query("bfs_levels_part_next", _BFS.format(registry.edges_sql("part_next")))
def bfs_levels_part_next(spark: SparkSession, sf_dir: str) -> DataFrame:
    return iterative.bfs_levels(graph(spark, sf_dir, "part_next"), 1)


@query("sssp_part_next")
def sssp_part_next(spark: SparkSession, sf_dir: str) -> DataFrame:
    return iterative.sssp(graph(spark, sf_dir, "part_next").edges.withColumn("w", F.col("dst") % 7 + 1), 1)


@query("order_traversal_part_next")
def order_traversal(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simple.order_by_traversal(graph(spark, sf_dir, "part_next"), 1)


@query("belief_doc_dup")
def belief_doc_dup(spark: SparkSession, sf_dir: str) -> DataFrame:
    priors = registry.load(spark, sf_dir, "labels", "doc_id", "quality").select(F.col("doc_id").alias("id"), F.when(F.col("quality") == 1, 1000).otherwise(-1000).alias("prior"))
    return iterative.belief_propagation(graph(spark, sf_dir, "doc_dup"), priors)


@query(
    "gnn_sum_part_next",
    f"WITH e AS ({registry.edges_sql('part_next')}), x AS (SELECT dst AS id, count(*) AS n, sum(p_size) AS s0, sum(p_partkey % 11) AS s1 FROM e JOIN part ON src = p_partkey GROUP BY dst) SELECT id, n, 0 AS pos, CAST(s0 AS BIGINT) AS total FROM x UNION ALL SELECT id, n, 1, CAST(s1 AS BIGINT) FROM x",
)
def gnn_sum(spark: SparkSession, sf_dir: str) -> DataFrame:
    features = registry.load(spark, sf_dir, "part", "p_partkey", "p_size").select(F.col("p_partkey").alias("id"), F.array(F.col("p_size").cast("long"), F.col("p_partkey") % 11).alias("vec"))
    return iterative.neighbour_mean(graph(spark, sf_dir, "part_next"), features, 2)


# --- measures, on the graph with numeric ids -------------------------------------------------------------------------
_NUM = "part_next"
_PULL = base_sql(_NUM) + ", t AS (SELECT dst % 8 AS thread, dst AS owner, src AS key, row_number() OVER (PARTITION BY dst % 8 ORDER BY dst, src) - 1 AS step FROM e)"
_PUSH = base_sql(_NUM) + ", t AS (SELECT src % 8 AS thread, src AS owner, dst AS key, row_number() OVER (PARTITION BY src % 8 ORDER BY src, dst) - 1 AS step FROM {0})"
_DM = ", s AS (SELECT *, coalesce(lag(key) OVER (PARTITION BY thread, key % {0} ORDER BY step) = key, false) AS hit FROM t)"
_SUM = " SELECT thread, count(*) AS accesses, count(*) FILTER (hit) AS hits FROM s GROUP BY thread"


def _summed(simulated: DataFrame) -> DataFrame:
    return simulated.groupBy("thread").agg(F.count(F.lit(1)).alias("accesses"), F.count_if("hit").alias("hits"))


for _sets in (64, 256, 1024):
    query(f"cache_direct_mapped_pull_{_sets}", _PULL + _DM.format(_sets) + _SUM)(lambda s, d, n=_sets: _summed(locality.direct_mapped(locality.pull_trace(graph(s, d, _NUM).edges), n)))
    query(f"cache_direct_mapped_push_{_sets}", _PUSH.format("fl") + _DM.format(_sets) + _SUM)(lambda s, d, n=_sets: _summed(locality.direct_mapped(locality.push_trace(layout_of(graph(s, d, _NUM), _NUM).flipped), n)))
    query(f"missrate_by_degree_{_sets}", _PULL + _DM.format(_sets) + ", o AS (SELECT owner, count(*) AS deg, count(*) FILTER (NOT hit) AS misses FROM s GROUP BY owner) SELECT CAST(floor(log2(deg)) AS BIGINT) AS bucket, CAST(sum(deg) AS BIGINT) AS accesses, CAST(sum(misses) AS BIGINT) AS misses FROM o GROUP BY 1")(
        lambda s, d, n=_sets: locality.miss_rate_by_degree(locality.direct_mapped(locality.pull_trace(graph(s, d, _NUM).edges), n))
    )
_LRU2 = ", f AS (SELECT *, coalesce(lag(key) OVER (PARTITION BY thread ORDER BY step) <> key, true) AS fresh FROM t), s AS (SELECT thread, true AS hit FROM f WHERE NOT fresh UNION ALL SELECT thread, coalesce(lag(key, 2) OVER (PARTITION BY thread ORDER BY step) = key, false) FROM f WHERE fresh)"
query("cache_lru2_pull", _PULL + _LRU2 + _SUM)(lambda s, d: _summed(locality.lru2(locality.pull_trace(graph(s, d, _NUM).edges))))
query("cache_lru2_push", _PUSH.format("fl") + _LRU2 + _SUM)(lambda s, d: _summed(locality.lru2(locality.push_trace(layout_of(graph(s, d, _NUM), _NUM).flipped))))
for _cap in (64, 1024):
    query(f"cache_lru_pull_{_cap}")(lambda s, d, n=_cap: locality.simulate_lru(locality.pull_trace(graph(s, d, _NUM).edges), n))
for _p, _of in ((8, _NUM), (64, _NUM), (8, WHOLE + _NUM), (64, WHOLE + _NUM)):
    query(
        f"direction_costs_{_of.removesuffix(_NUM)}p{_p}",
        base_sql(_of) + f", g AS (SELECT 'hub' AS grp, src, dst FROM fl UNION ALL SELECT 'sparse', src, dst FROM sp), c AS (SELECT grp, count(*) AS edges, count(DISTINCT src) AS n_src, count(DISTINCT dst) AS n_dst, count(DISTINCT (src, dst % {_p})) AS r_src, count(DISTINCT (dst, src % {_p})) AS r_dst FROM g GROUP BY grp) SELECT *, CASE WHEN r_dst < r_src THEN 'push' ELSE 'pull' END AS choice FROM c",
    )(lambda s, d, p=_p, of=_of: direction_costs(layout_of(graph(s, d, of), of), lambda c, n: F.pmod(F.col(c), F.lit(n)), p))
for _of in (_NUM, WHOLE + _NUM):
    query(f"shuffle_model_{_of}", base_sql(_of) + ", g AS (SELECT 'hub' AS grp, src, dst FROM fl UNION ALL SELECT 'sparse', src, dst FROM sp), c AS (SELECT grp, count(*) AS edges, count(DISTINCT (src, dst % 8)) AS r_src, count(DISTINCT (dst, src % 8)) AS r_dst FROM g GROUP BY grp) SELECT CAST(sum(CASE WHEN grp = 'hub' THEN r_dst ELSE r_src END) AS BIGINT) AS hubsplit_rows, CAST(sum(r_src) AS BIGINT) AS pull_rows_bound, CAST(sum(r_dst) AS BIGINT) AS push_rows_bound, CAST(sum(edges) AS BIGINT) AS atomic_rows FROM c")(
        lambda s, d, of=_of: locality.shuffle_model(layout_of(graph(s, d, of), of))
    )


@query("topology_bytes", base_sql("word_next") + ", x AS (SELECT count(*) AS v, count(*) FILTER (cls < 2) AS f, (SELECT count(*) FROM e) AS e, (SELECT n FROM fb) AS n FROM cls) SELECT 8 * (v + 1) + 4 * e AS plain_bytes, 8 * (v + 1) + 4 * e + 8 * (f + 1) * n AS split_bytes FROM x")
def topology_bytes(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = graph(spark, sf_dir, "word_next")
    x = builder.layout_stats(g, layout_of(g, "word_next"))
    plain = 8 * (F.col("v") + 1) + 4 * F.col("e")
    return x.select(plain.alias("plain_bytes"), (plain + 8 * (F.col("n_hubs") + F.col("feeders") + 1) * F.col("n_blocks")).alias("split_bytes"))


@query("access_model", base_sql("word_next") + ", x AS (SELECT count(*) AS v, count(*) FILTER (cls < 2) AS f, count(*) FILTER (cls = 0) AS h, (SELECT count(*) FROM e) AS e, (SELECT count(*) FROM fl) AS l, (SELECT n FROM fb) AS n FROM cls) SELECT 'pull' AS kind, 2 * e + 2 * v AS accesses FROM x UNION ALL SELECT 'topology', f * n FROM x UNION ALL SELECT 'buffer', 2 * l FROM x UNION ALL SELECT 'merge', 8 * h FROM x UNION ALL SELECT 'reset', 8 * h FROM x UNION ALL SELECT 'split', 2 * e + 2 * v + f * n + l + 16 * h FROM x")
def access_model(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = graph(spark, sf_dir, "word_next")
    r = builder.layout_stats(g, layout_of(g, "word_next")).first()
    found = locality.access_model(r["v"], r["e"], r["flipped_edges"], r["n_hubs"], r["n_blocks"], 8, r["n_hubs"] + r["feeders"])
    return spark.createDataFrame(list(found.items()), "kind string, accesses long")


for _h in (8, 128, 256, 512):  # the published ratios of buffer sizes, around 256

    def _sweep(spark: SparkSession, sf_dir: str, h: int = _h) -> DataFrame:
        g = graph(spark, sf_dir, "word_next")
        return builder.layout_stats(g, HubSplit.build(g, h, max_blocks=8))

    query(f"buffer_sweep_{_h}", base_sql("word_next", size=(_h, 8)) + "SELECT (SELECT n FROM fb) AS n_blocks, (SELECT count(*) FROM e) AS e, (SELECT count(*) FROM fl) AS flipped_edges, (SELECT count(*) FROM hubs) AS n_hubs, (SELECT min(deg) FROM hubs) AS min_hub_deg, count(*) AS v, count(*) FILTER (cls = 1) AS feeders, count(*) FILTER (cls = 2) AS fringe, coalesce((SELECT max(c) FROM (SELECT count(*) AS c FROM sp GROUP BY dst)), 0) AS sparse_max_in FROM cls")(_sweep)
for _t in (25, 50, 75):

    def _threshold(spark: SparkSession, sf_dir: str, t: int = _t) -> DataFrame:
        g = graph(spark, sf_dir, "page_link")
        return hubs.admitted(hubs.block_sources(g, hubs.rank_hubs(g, 128), 16, 8), t / 100).select("block", "hv", "admitted")

    query(f"threshold_{_t}_page_link", base_sql("page_link", _t / 100) + "SELECT block, hv, admitted FROM adm")(_threshold)
