"""Sources, codecs, variants, orderings, table functions and clock measures, against brute force on small inputs."""

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from hubsplit.functions import sql as sql_functions
from hubsplit.graph.model import Graph
from hubsplit.kernel import variants
from hubsplit.kernel.engines import ENGINES
from hubsplit.layout.builder import HubSplit
from hubsplit.measures import locality, timing
from hubsplit.operators import codecs
from hubsplit.orderings.window import order_by_window
from hubsplit.sources import csr, edge_list, nearest
from hubsplit.workloads import REGISTRY


def frame(spark, edges):
    return spark.createDataFrame(edges, "src long, dst long")


@pytest.fixture(scope="module")
def some(spark):
    rng = random.Random(3)
    return Graph.from_edges(frame(spark, [(rng.randrange(40), min(rng.randrange(40), rng.randrange(40))) for _ in range(300)]))


def pairs(df):
    return sorted((r["src"], r["dst"]) for r in df.collect())


def values(df):
    return {r["id"]: r["val"] for r in df.collect()}


def vec(g):
    return g.vertices.withColumn("val", (F.col("id") * 3 + 1).cast("long"))


def test_index_arrays_round_trip(spark, some, tmp_path):
    path = str(tmp_path / "csr")
    csr.write_csr(some.edges, path, 3)
    assert pairs(csr.read_csr(spark, path)) == pairs(some.edges)
    csr.write_csr(some.edges.limit(0), path)
    assert csr.read_csr(spark, path).isEmpty()
    for a, b in (([], []), ([5], [0]), ([1, 2, (1 << 32) - 1], [0, 7, 7])):
        src, dst = csr.unpacked(csr.packed(np.array(a, "int64"), np.array(b, "int64")))
        assert src.tolist() == a and dst.tolist() == b
    with pytest.raises(ValueError):
        csr.packed(np.array([1 << 32]), np.array([0]))


def test_edge_list_round_trip(spark, some, tmp_path):
    edge_list.write_edge_list(some.edges, str(tmp_path / "list"))
    (tmp_path / "list" / "extra.csv").write_text("# comment\n90\t91\n")
    assert pairs(edge_list.read_edge_list(spark, str(tmp_path / "list"))) == sorted([*pairs(some.edges), (90, 91)])


@pytest.mark.parametrize("codec", ["delta", "plain"])
def test_codecs_round_trip(spark, codec):
    rows = [(0, []), (1, [0]), (2, [127, 128, 16384, 1 << 40, (1 << 62) + 5]), (3, list(range(300)))]
    df = spark.createDataFrame(rows, "dst long, srcs array<long>")
    packed = codecs.encode_block(df, "srcs", codec)
    assert {r["dst"]: r["srcs"] for r in codecs.decode_block(packed, "srcs", codec).collect()} == dict(rows)
    if codec == "delta":
        assert packed.select("dst", F.length("srcs").cast("long").alias("n")).exceptAll(df.select("dst", codecs.gap_bytes(F.col("srcs")).alias("n"))).isEmpty()


def test_variants_agree(some):
    lay = HubSplit.build(some, 3, max_blocks=4)
    want = values(ENGINES["pull_naive"](some.edges, None, vec(some)))
    hub_ids = {r["id"] for r in lay.hubs.collect()}
    into_hubs = {k: v for k, v in want.items() if k in hub_ids}
    assert lay.blocks and into_hubs
    assert values(variants.push_arrow(lay, vec(some))) == into_hubs == values(variants.push_by_block(lay, vec(some)))
    assert values(variants.pull_edge_balanced(some.edges, vec(some), 3)) == want


def test_edge_balanced_pull_aggregates_in_place(some):
    plan = variants.pull_edge_balanced(some.edges, vec(some), 3)._jdf.queryExecution().executedPlan().toString()
    after = plan.split("rangepartitioning")[0]
    assert "hashpartitioning(dst" not in after


@pytest.mark.parametrize("alpha", [1, 10**6])
def test_frontiers_of_either_direction(some, alpha):
    edges = pairs(some.edges)
    level, at = {0: 0}, {0}
    while at:
        at = {d for s, d in edges if s in at} - set(level)
        level |= dict.fromkeys(at, max(level.values()) + 1)
    assert {r["id"]: r["level"] for r in variants.bfs_two_ways(some, 0, alpha).collect()} == level


def test_window_order_is_a_permutation(some):
    rows = order_by_window(some).collect()
    assert sorted(r["new_id"] for r in rows) == list(range(some.vertices.count())) and len({r["old_id"] for r in rows}) == len(rows)
    with pytest.raises(ValueError):
        order_by_window(some, max_vertices=1)


def test_nearest_against_brute_force(spark, monkeypatch):
    rng = np.random.default_rng(4)
    data = rng.normal(size=(90, 6)).round(1)
    data[5] = data[6]
    rows = [(i, [float(x) for x in v]) for i, v in enumerate(data)] + [(100, None)]
    monkeypatch.setattr(nearest, "ROWS", 16)
    monkeypatch.setattr(nearest, "QUERIES", 3)
    got = nearest.knn_edges(spark.createDataFrame(rows, "vec_id long, embedding array<double>"), 4, 10)
    whole = np.rint(data * 1000).astype("int64")
    want = set()
    for q in range(0, 90, 10):
        best = sorted((-int(whole[q] @ whole[i]), i) for i in range(90) if i != q)[:4]
        want |= {(q, i, -s) for s, i in best}
    assert {(r["src"], r["dst"], r["score"]) for r in got.collect()} == want
    assert nearest.knn_edges(spark.createDataFrame([], "vec_id long, embedding array<double>")).isEmpty()


def test_sql_surface(spark, some):
    lay = HubSplit.build(some, 3, max_blocks=4)
    sql_functions.register(spark, some, lay)
    assert spark.sql("SELECT hub_block(7L, 3L), fixed_div(7L, 0L)").first()[:] == (3, 0)
    assert spark.sql("SELECT count(*) FROM hs_flipped").first()[0] + spark.sql("SELECT count(*) FROM hs_sparse").first()[0] == some.edges.count()
    assert spark.sql("SELECT count(DISTINCT new_id) FROM hs_vertex_map").first()[0] == some.vertices.count()
    trace = locality.pull_trace(some.edges).selectExpr("thread", "step", "key")
    trace.createOrReplaceTempView("hs_trace")
    by_table_function = spark.sql("SELECT * FROM simulate_lru(TABLE(hs_trace) PARTITION BY thread ORDER BY (step), 5)")
    assert by_table_function.exceptAll(locality.simulate_lru(trace, 5)).isEmpty()


def test_clock_measures(some):
    lay, took = timing.build_time(some, 3, max_blocks=4)
    phases = timing.phase_breakdown(lay, vec(some), 4)
    assert took > 0 and 0 < phases["push_share"] < 1
    assert timing.speedup([2.0, 8.0], [1.0, 2.0]) == 3 and abs(timing.speedup([2.0, 8.0], [1.0, 2.0], "geo") - 8**0.5) < 1e-9
    assert timing.overhead_iterations(6, 2) == 3 and timing.fb_speed(0.4, 0.2) == 2


#: The worked example's edges into its two hubs, 3 and 7, by old ids.
EXAMPLE_HUB_EDGES = ((2, 3), (5, 3), (6, 3), (7, 3), (8, 3), (2, 7), (3, 7), (5, 7), (6, 7))


def test_example_reuse(spark, tmp_path):
    # an order of two lines for each edge, and one edge into a vertex that is no hub
    lines = [(order, part, 1, line) for order, edge in enumerate([*EXAMPLE_HUB_EDGES, (3, 4)]) for line, part in enumerate(edge)]
    spark.createDataFrame(lines, "l_orderkey long, l_partkey long, l_suppkey long, l_linenumber int").write.parquet(f"{tmp_path}/lineitem.parquet")
    got = {r["way"]: (r["accesses"], r["hits"]) for r in REGISTRY["example_timeline"][0](spark, str(tmp_path)).collect()}
    assert got["pull"] == (9, 0) and got["push"][0] == 9 and got["push"][1] >= 6
