"""Queries of the remaining methods and measures: inner orders, the second admission base, further semirings, exact SQL for traversals."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..algos import iterative
from ..graph import model
from ..graph.model import Graph
from ..kernel.engines import hub_split
from ..layout import builder, hubs
from ..measures import locality
from ..operators import codecs
from ..operators.vectors import vector_sum
from ..orderings import simple
from ..queries import REGISTRY, query
from ..sources import registry
from . import graphs as base
from .extended import _MAPPED, _ORDERED_DM
from .graphs import HUBS, MAIN, base_sql, graph, layout_of

_NUM = "part_next"


def _with_sql(name: str, sql: str) -> None:
    """SQL for a query that was registered without."""
    f, known = REGISTRY[name]
    if known:
        raise ValueError(f"{name} has SQL")
    REGISTRY[name] = (f, sql)


# --- degrees, admission, layout ------------------------------------------------------------------------------------------
def _top_share_sql(name: str, permille: int) -> str:
    return base_sql(name) + (
        f", n AS (SELECT greatest(1, {permille} * (SELECT count(*) FROM v) // 1000) AS n_top, (SELECT count(*) FROM e) AS e), "
        "t AS (SELECT coalesce(d, 0) AS d, row_number() OVER (ORDER BY coalesce(d, 0) DESC) AS r FROM v LEFT JOIN ind USING (id)) "
        "SELECT n_top, CAST(sum(d) AS BIGINT) AS edges_top, CAST(1000 * sum(d) // any_value(e) AS BIGINT) AS share_permille FROM t, n WHERE r <= n_top GROUP BY n_top"
    )


def _union_admission(spark: SparkSession, sf_dir: str, name: str, strict: bool) -> DataFrame:
    g, (h, most) = graph(spark, sf_dir, name).settle(), HUBS[name]
    ranks = hubs.rank_hubs(g, hubs.limit_of(h, most))
    return hubs.admitted(hubs.block_sources(g, ranks, h, most), 0.5, hubs.union_base(g, ranks, h), strict).select("block", "hv", "admitted")


def _union_sql(name: str, compare: str) -> str:
    first = f"(SELECT count(*) FROM (SELECT src FROM he WHERE block = 1 UNION SELECT id FROM ranks WHERE hub_rank < {HUBS[name][0]}))"
    return base_sql(name) + f"SELECT block, hv, bool_and(block = 1 OR hv {compare} 0.5 * {first}) OVER (ORDER BY block) AS admitted FROM hv"


for _name in registry.GRAPHS:
    query(f"top_share_{_name}", _top_share_sql(_name, 10))(lambda s, d, n=_name: model.top_share(graph(s, d, n), 10))
    query(f"block_admission_union_{_name}", _union_sql(_name, ">="))(lambda s, d, n=_name: _union_admission(s, d, n, False))
    query(f"hv_sketch_within_{_name}", base_sql(_name) + "SELECT block, true AS within FROM hv")(lambda s, d, n=_name: _sketch_error(s, d, n))


def _sketch_error(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """Whether the sketched number of sources, of standard error 2 %, lies within 8 % of the exact one."""
    g, (h, most) = graph(spark, sf_dir, name).settle(), HUBS[name]
    ranks = hubs.rank_hubs(g, hubs.limit_of(h, most))
    exact, sketch = [hubs.block_sources(g, ranks, h, most, m).select("block", F.col("hv").alias(m)) for m in ("exact", "sketch")]
    return exact.join(sketch, "block").select("block", (F.abs(F.col("sketch") - F.col("exact")) * 100 <= F.col("exact") * 8).alias("within"))


def _class_order(g: Graph, name: str, inner=None, lay=None) -> DataFrame:
    lay = lay or layout_of(g, name)
    return builder.relabel(builder.classify(g, lay.hubs, lay.h * lay.blocks), None if inner is None else inner(g))


#: Orders: key in SQL over v, ind, lvl (levels from vertex 1) and l2 (labels), and the function.
_BFS_LEVELS = ", walk AS (SELECT 1::BIGINT AS id, 0::BIGINT AS level UNION SELECT e.dst, walk.level + 1 FROM walk JOIN e ON e.src = walk.id WHERE walk.level < 12), lvl AS (SELECT id, min(level) AS level FROM walk GROUP BY id)"
_STEP = "SELECT dst AS id, min(label) AS label FROM (SELECT dst, label, rank() OVER (PARTITION BY dst ORDER BY count(*) DESC) AS r FROM u JOIN {0} ON u.src = {0}.id GROUP BY dst, label) WHERE r = 1 GROUP BY dst"
_LABELS = f", u AS (SELECT src, dst FROM e UNION SELECT dst, src FROM e), l0 AS (SELECT id, id AS label FROM v), l1 AS ({_STEP.format('l0')}), l2 AS ({_STEP.format('l1')})"
ORDERS = {
    "initial": ("", "v.id", simple.order_initial),
    "degree": ("", "-coalesce(ind.d, 0), v.id", simple.order_by_degree),
    "random": ("", "md5(v.id || ':0'), v.id", simple.order_random),
    "community": (_LABELS, "l2.label, -coalesce(ind.d, 0), v.id", simple.order_by_community),
    "traversal": (_BFS_LEVELS, f"coalesce(lvl.level, {1 << 40}), -coalesce(ind.d, 0), v.id", lambda g: simple.order_by_traversal(g, 1)),
}


def _joined(kind: str) -> str:
    return "v LEFT JOIN ind USING (id)" + {"community": " LEFT JOIN l2 USING (id)", "traversal": " LEFT JOIN lvl USING (id)"}.get(kind, "")


def _sql(name: str, kind: str) -> str:
    return base_sql(name).replace("WITH e AS", "WITH RECURSIVE e AS", 1) + ORDERS[kind][0]


for _name in MAIN:
    query(f"adjacency_relabelled_{_name}", base_sql(_name) + "SELECT a.new_id AS src, b.new_id AS dst FROM e JOIN map a ON a.old_id = src JOIN map b ON b.old_id = dst")(lambda s, d, n=_name: simple.relabelled(g := graph(s, d, n), _class_order(g, n)).edges)
    for _kind in ("random", "community"):
        for _of in (_name, base.WHOLE + _name):
            if not _of.startswith(base.WHOLE) or f"order_{_kind}_{_of}" in REGISTRY:
                _with_sql(f"order_{_kind}_{_of}", _sql(_of, _kind) + f" SELECT v.id AS old_id, row_number() OVER (ORDER BY {ORDERS[_kind][1]}) - 1 AS new_id FROM {_joined(_kind)}")
    for _kind, (_, _key, _f) in ORDERS.items():
        if _kind in ("initial", "traversal") and _name != _NUM:
            continue
        query(f"relabel_inner_{_kind}_{_name}", _sql(_name, _kind) + f" SELECT v.id AS old_id, row_number() OVER (ORDER BY cls, coalesce(cls.hub_rank, -1), {_key}) - 1 AS new_id FROM {_joined(_kind)} JOIN cls USING (id)")(
            lambda s, d, n=_name, f=_f: _class_order(graph(s, d, n).settle(), n, f).select("old_id", "new_id")
        )
        query(
            f"inner_rows_{_kind}_{_name}",
            _sql(_name, _kind) + f", m AS (SELECT v.id AS old_id, row_number() OVER (ORDER BY cls, coalesce(cls.hub_rank, -1), {_key}) - 1 AS new_id FROM {_joined(_kind)} JOIN cls USING (id)), n AS (SELECT count(*) AS n FROM v) "
            "SELECT count(*) AS edges, count(DISTINCT (src, 8 * b.new_id // n)) AS r_src, count(DISTINCT (dst, 8 * a.new_id // n)) AS r_dst FROM sp JOIN m a ON a.old_id = src JOIN m b ON b.old_id = dst, n",
        )(lambda s, d, n=_name, f=_f: _inner_rows(s, d, n, f))


def _inner_rows(spark: SparkSession, sf_dir: str, name: str, order) -> DataFrame:
    """Exchange rows of the sparse block, pulled and pushed, over eight ranges of new ids, with this order inside feeders and fringe."""
    g = graph(spark, sf_dir, name).settle()
    lay = layout_of(g, name)
    ids = _class_order(g, name, order, lay)
    n = max(1, ids.count())
    new = simple.relabelled(Graph(lay.sparse), ids).edges
    at = lambda c: F.expr(f"8 * {c} div {n}")
    return new.agg(F.count(F.lit(1)).alias("edges"), F.count_distinct("src", at("dst")).alias("r_src"), F.count_distinct("dst", at("src")).alias("r_dst"))


_with_sql("order_traversal_part_next", _sql(_NUM, "traversal") + f" SELECT v.id AS old_id, row_number() OVER (ORDER BY {ORDERS['traversal'][1]}) - 1 AS new_id FROM {_joined('traversal')}")

query("vertex_balanced_parts_part_next", base_sql(_NUM) + ", m AS (SELECT id, row_number() OVER (ORDER BY id) - 1 AS k FROM v), n AS (SELECT count(*) AS n FROM v) SELECT 8 * k // n AS part, count(DISTINCT id) AS vertices, CAST(sum(coalesce(d, 0)) AS BIGINT) AS edges FROM m LEFT JOIN ind USING (id), n GROUP BY 1")(
    lambda s, d: _vertex_balanced(graph(s, d, _NUM).settle(), 8)
)


def _vertex_balanced(g: Graph, parts: int) -> DataFrame:
    """Parts of equal numbers of destinations, with the edges that fall into each."""
    order = simple.order_initial(g)
    n = max(1, order.count())
    known = order.join(model.degrees(g).select(F.col("id").alias("old_id"), "in_deg"), "old_id")
    return known.groupBy(F.expr(f"{parts} * new_id div {n}").alias("part")).agg(F.count(F.lit(1)).alias("vertices"), F.sum("in_deg").alias("edges"))


# --- semirings and layers ------------------------------------------------------------------------------------------------
for _name in MAIN:
    query(f"spmv_hubsplit_or_{_name}", base_sql(_name) + "SELECT dst AS id, bool_or(val % 5 = 0) AS val FROM e JOIN vec ON src = vec.id GROUP BY dst")(
        lambda s, d, n=_name: hub_split(layout_of(g := graph(s, d, n), n), base._vec(g).withColumn("val", F.col("val") % 5 == 0), "or")
    )
    query(f"spmv_hubsplit_vecsum_{_name}", base_sql(_name) + "SELECT dst AS id, CAST(sum(val) AS BIGINT) AS v0, CAST(sum(val % 7) AS BIGINT) AS v1 FROM e JOIN vec ON src = vec.id GROUP BY dst")(
        lambda s, d, n=_name: hub_split(layout_of(g := graph(s, d, n), n), base._vec(g).withColumn("val", F.array("val", F.col("val") % 7)), lambda c: vector_sum(c, 2)).select("id", F.get("val", F.lit(0)).alias("v0"), F.get("val", F.lit(1)).alias("v1"))
    )
query("spmv_hubsplit_minplus_part_next", base_sql(_NUM) + "SELECT dst AS id, min(val + dst % 7 + 1) AS val FROM e JOIN vec ON src = vec.id GROUP BY dst")(
    lambda s, d: hub_split(layout_of(g := graph(s, d, _NUM), _NUM), base._vec(g), "min", weight=F.col("dst") % 7 + 1)
)
query("vector_sum_by_label", "SELECT label, pos, CAST(sum(x) AS BIGINT) AS total FROM (SELECT label, generate_subscripts(embedding, 1) - 1 AS pos, round_even(CAST(unnest(embedding) AS DOUBLE) * 1000, 0) AS x FROM embeddings) WHERE pos < 16 GROUP BY label, pos")(lambda s, d: _vector_sums(s, d))


def _vector_sums(spark: SparkSession, sf_dir: str) -> DataFrame:
    """First 16 places of the embeddings' sums by label, in thousandths."""
    rows = registry.load(spark, sf_dir, "embeddings", "label", "embedding").withColumn("v", F.transform("embedding", lambda x: F.rint(x.cast("double") * 1000).cast("long")))
    return rows.groupBy("label").agg(vector_sum("v", 16).alias("v")).select("label", F.posexplode("v").alias("pos", "total"))


_FEATURES = "SELECT dst AS id, {0}(p_size) AS a, {0}(p_partkey % 11) AS b FROM e JOIN part ON src = p_partkey GROUP BY dst"
for _agg in ("sum", "max"):
    query(f"gnn_layer_{_agg}_part_next", f"WITH e AS ({registry.edges_sql(_NUM)}), x AS ({_FEATURES.format(_agg)}) SELECT id, CAST(greatest(0, 2 * a - 3 * b) AS BIGINT) AS y0, CAST(greatest(0, b - a) AS BIGINT) AS y1 FROM x")(lambda s, d, agg=_agg: _layer(s, d, agg))


def _layer(spark: SparkSession, sf_dir: str, agg: str) -> DataFrame:
    features = registry.load(spark, sf_dir, "part", "p_partkey", "p_size").select(F.col("p_partkey").alias("id"), F.array(F.col("p_size").cast("long"), F.col("p_partkey") % 11).alias("vec"))
    out = iterative.gnn_layer(graph(spark, sf_dir, _NUM), features, 2, agg, [[2, -3], [-1, 1]], relu=True)
    return out.select("id", F.get("vec", F.lit(0)).alias("y0"), F.get("vec", F.lit(1)).alias("y1"))


# --- triangles, codecs ---------------------------------------------------------------------------------------------------
_TRIANGLES = ", u AS (SELECT DISTINCT least(src, dst) AS a, greatest(src, dst) AS b FROM e WHERE src <> dst) SELECT count(*) AS triangles FROM u x JOIN u y ON x.b = y.a JOIN u z ON z.a = x.a AND z.b = y.b"
for _name in (*MAIN, "user_next", "doc_dup"):
    query(f"triangles_hub_{_name}", base_sql(_name) + _TRIANGLES)(lambda s, d, n=_name: iterative.triangle_count_hubs(Graph.from_edges(registry.edges(s, d, n), dedupe=False), HUBS[n][0], registry.pairs(s, d, n)).select("triangles"))
for _name in (_NUM, "user_next"):
    query(f"bitmap_round_trip_{_name}", base_sql(_name) + "SELECT dst, src FROM e")(lambda s, d, n=_name: codecs.bitmap_edges(codecs.bitmaps(graph(s, d, n).edges)))

# --- exact SQL for traversals --------------------------------------------------------------------------------------------
_with_sql("sssp_part_next", f"WITH RECURSIVE e AS ({registry.edges_sql(_NUM)}), r AS (SELECT 1::BIGINT AS id, 0::BIGINT AS dist UNION SELECT e.dst, r.dist + e.dst % 7 + 1 FROM r JOIN e ON e.src = r.id WHERE r.dist < 40) SELECT id, min(dist) AS dist FROM r GROUP BY id")
_IN = "SELECT p.id, p.prior + coalesce(x.got, 0) * 100 // 1000 AS val FROM p LEFT JOIN (SELECT dst AS id, CAST(sum(val) AS BIGINT) AS got FROM u JOIN {0} ON u.src = {0}.id GROUP BY dst) x USING (id)"
_with_sql(
    "belief_doc_dup",
    f"WITH e AS ({registry.edges_sql('doc_dup')}), u AS (SELECT src, dst FROM e UNION SELECT dst, src FROM e), p AS (SELECT v.id, CAST(CASE WHEN quality IS NULL AND doc_id IS NULL THEN 0 WHEN quality = 1 THEN 1000 ELSE -1000 END AS BIGINT) AS prior FROM (SELECT DISTINCT src AS id FROM u) v LEFT JOIN labels ON doc_id = id), "
    f"b0 AS (SELECT id, prior AS val FROM p), b1 AS ({_IN.format('b0')}), b2 AS ({_IN.format('b1')}) SELECT id, val AS belief FROM b2",
)
_with_sql("components_page_link", base._COMPONENTS.format(registry.edges_sql("page_link")))
for _cap in (64, 1024):
    _with_sql(
        f"cache_lru_pull_{_cap}",
        base._PULL + f", a AS (SELECT thread, step, lag(step) OVER (PARTITION BY thread, key ORDER BY step) AS prev FROM t), "
        "k AS (SELECT a.thread, a.step, count(b.step) AS between_ FROM a LEFT JOIN a b ON b.thread = a.thread AND b.step > a.prev AND b.step < a.step AND (b.prev IS NULL OR b.prev <= a.prev) WHERE a.prev IS NOT NULL GROUP BY a.thread, a.step) "
        f"SELECT a.thread, count(*) AS accesses, count(*) FILTER (between_ < {_cap}) AS hits FROM a LEFT JOIN k USING (thread, step) GROUP BY a.thread",
    )

# --- miss rates on further graphs, under each order ----------------------------------------------------------------------
for _name in ("word_next", "conv_next", "user_next", "page_link", "cust_part"):
    for _kind in ("initial", "degree", "community"):
        query(f"missrate_by_degree_{_kind}_{_name}", _sql(_name, _kind) + f", m AS (SELECT v.id AS old_id, row_number() OVER (ORDER BY {ORDERS[_kind][1]}) - 1 AS new_id FROM {_joined(_kind)}), e2 AS (SELECT a.new_id AS src, b.new_id AS dst FROM e JOIN m a ON a.old_id = src JOIN m b ON b.old_id = dst)" + _ORDERED_DM[len(_MAPPED) :])(
            lambda s, d, n=_name, f=ORDERS[_kind][2]: locality.miss_rate_by_degree(locality.direct_mapped(locality.pull_trace(simple.relabelled(g := graph(s, d, n).settle(), f(g)).edges), 256))
        )
