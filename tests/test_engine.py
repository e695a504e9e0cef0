"""The worked example of eight vertices, engine equality against dense matrices, layout invariants, cache models."""

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from hubsplit.algos import iterative
from hubsplit.graph.model import Graph, degrees
from hubsplit.kernel import variants
from hubsplit.kernel.dense import DenseHubSplit
from hubsplit.kernel.engines import ENGINES, PreparedHubSplit
from hubsplit.layout import builder, hubs
from hubsplit.layout.builder import HubSplit
from hubsplit.measures import locality
from hubsplit.orderings import simple
from hubsplit.streaming import events

#: The example's edges by old ids; the last five destinations are our choice.
EXAMPLE = [(2, 3), (5, 3), (6, 3), (7, 3), (8, 3), (2, 7), (3, 7), (5, 7), (6, 7), (1, 2), (4, 5), (6, 1), (6, 4), (7, 8)]


def frame(spark, edges):
    return spark.createDataFrame(edges, "src long, dst long")


@pytest.fixture(scope="module")
def example(spark):
    return Graph.from_edges(frame(spark, EXAMPLE))


def ones(g):
    return g.vertices.withColumn("val", F.lit(1).cast("long"))


def values(df):
    return {r[0]: r[1] for r in df.collect()}


def test_example_layout(example):
    ranks = hubs.rank_hubs(example, 3)
    assert [r["id"] for r in ranks.orderBy("hub_rank").collect()][:2] == [3, 7]
    by_block = {r["block"]: r["hv"] for r in hubs.block_sources(example, ranks, 1, 3).collect()}
    assert by_block == {1: 5, 2: 4, 3: 1}
    assert hubs.admit_blocks(hubs.block_sources(example, ranks, 1, 3)) == 2
    assert hubs.admit_blocks_iterative(example, 1, max_blocks=3) == 2
    lay = HubSplit.build(example, 2, max_blocks=2)
    assert (lay.blocks, lay.flipped.count(), lay.sparse.count()) == (1, 9, 5)
    labels = {r["old_id"]: r["new_id"] + 1 for r in builder.relabel(builder.classify(example, lay.hubs, 2)).collect()}
    assert labels == {3: 1, 7: 2, 2: 3, 5: 4, 6: 5, 8: 6, 1: 7, 4: 8}


def test_long_chain_is_walked_to_its_end(spark):
    chain = Graph.from_edges(spark.createDataFrame([(i, i + 1) for i in range(67)], "src long, dst long"))
    want = {i: i for i in range(68)}
    assert values(iterative.bfs_levels(chain, 0)) == values(variants.bfs_two_ways(chain, 0)) == want
    assert values(iterative.sssp(chain.edges.withColumn("w", F.lit(1)), 0)) == want


def test_admission_without_cap(spark):
    """100 hubs of in-degree 3 and one vertex of in-degree 1: the rule goes on past any fixed number of blocks."""
    edges = [(1000 * k + j, k) for k in range(1, 101) for j in range(1, 4)] + [(5, 200)]
    g = Graph.from_edges(spark.createDataFrame(edges, "src long, dst long"))
    lay = HubSplit.build(g, 1)
    assert (lay.blocks, lay.flipped.count(), lay.sparse.count(), lay.hubs.count()) == (100, 300, 1, 100)
    assert hubs.admit_blocks_iterative(g, 1) == 100 and HubSplit.build(g, 1, max_blocks=8).blocks == 8
    whole = hubs.rank_hubs(g, None)
    assert sorted(whole.collect()) == sorted(hubs.rank_hubs(g, 1000).collect())
    assert hubs.admit_whole(hubs.block_sources(g, whole, 4, None)) == 25  # the last block has one source
    assert HubSplit.build(g, 1, admit=False).blocks == 101


def test_example_values(example):
    lay = HubSplit.build(example, 2, max_blocks=2)
    once = values(ENGINES["hubsplit"](example.edges, lay, ones(example)))
    assert once == {1: 1, 2: 1, 3: 5, 4: 1, 5: 1, 7: 4, 8: 1}
    twice = values(iterative.spmv_power(lambda v: ENGINES["hubsplit"](example.edges, lay, v), ones(example), 2))
    assert {k: v for k, v in twice.items() if v} == {2: 1, 3: 7, 5: 1, 7: 7, 8: 4}


@pytest.mark.parametrize("shape", ["random", "star_in", "star_out", "chain", "loops"])
def test_engines_agree_with_dense_product(spark, shape):
    rng, n = random.Random(5), 14
    edges = {
        "random": [(rng.randrange(n), rng.randrange(n)) for _ in range(40)],
        "star_in": [(i, 0) for i in range(1, n)],
        "star_out": [(0, i) for i in range(1, n)],
        "chain": [(i, i + 1) for i in range(n - 1)],
        "loops": [(1, 1), (1, 1), (2, 1)],
    }[shape]
    g = Graph.from_edges(frame(spark, edges))
    matrix = np.zeros((n, n), int)
    for a, b in edges:
        matrix[a, b] = 1
    vec = np.arange(1, n + 1)
    want = {b: int(vec @ matrix[:, b]) for b in range(n) if matrix[:, b].any()}
    lay = HubSplit.build(g, 2, max_blocks=3)
    frame_vec = spark.createDataFrame([(i, int(x)) for i, x in enumerate(vec)], "id long, val long")
    for name, engine in ENGINES.items():
        assert values(engine(g.edges, lay, frame_vec)) == want, name
    assert values(PreparedHubSplit(lay, 4)(frame_vec)) == want
    dense = DenseHubSplit(g, lay, 3)
    new = dense.to_new(frame_vec)
    assert values(dense.to_old(dense(new))) == want
    assert values(dense.to_old(dense(new.withColumn("val", F.col("val") / 2)))) == {k: v / 2 for k, v in want.items()}
    for agg, of in (("min", min), ("max", max)):
        assert values(dense.to_old(dense(new, agg))) == {b: of(int(vec[a]) for a in range(n) if matrix[a, b]) for b in want}
    dense.unpersist()
    assert lay.flipped.select("src", "dst").unionByName(lay.sparse).exceptAll(g.edges).isEmpty()
    worst = lay.sparse.groupBy("dst").count().agg(F.max("count")).first()[0] or 0
    assert worst <= lay.hubs.agg(F.min("deg")).first()[0]


def test_large_rankings_need_no_top_k_on_the_driver(spark, monkeypatch):
    rng = random.Random(8)
    g = Graph.from_edges(frame(spark, [(rng.randrange(60), rng.randrange(40)) for _ in range(400)]))
    small = hubs.rank_hubs(g, 25)
    monkeypatch.setattr(hubs, "MAX_TOP", 10)
    large = hubs.rank_hubs(g, 25)
    assert sorted(small.collect()) == sorted(large.collect())
    assert "TakeOrderedAndProject" in small._jdf.queryExecution().executedPlan().toString()
    assert "TakeOrderedAndProject" not in large._jdf.queryExecution().executedPlan().toString()


def test_only_tables_of_known_size_are_broadcast(spark):
    table = spark.createDataFrame([("a", 1)], "id string, hub_rank long")
    hint = lambda df: "broadcast" in df._jdf.queryExecution().logical().toString().lower()
    assert hint(hubs.sized(table, 60_000)) and not hint(hubs.sized(table, 70_000)) and not hint(hubs.sized(table, None))
    assert hint(hubs.sized(table.select("hub_rank"), 8_000_000)) and not hint(hubs.sized(table.select("hub_rank"), 9_000_000))


def test_empty_graph(spark):
    g = Graph.from_edges(frame(spark, []))
    lay = HubSplit.build(g, 2, max_blocks=2)
    assert lay.blocks == 0 and ENGINES["hubsplit"](g.edges, lay, ones(g)).isEmpty() and degrees(g).isEmpty()


def test_orderings_are_permutations_and_keep_results(spark, example):
    n = example.vertices.count()
    for order in (simple.order_initial(example), simple.order_by_degree(example), simple.order_hub_cluster(example, 2), simple.order_by_traversal(example, 2), simple.order_by_community(example), simple.order_random(example, 3)):
        rows = order.collect()
        assert sorted(r["new_id"] for r in rows) == list(range(n))
        g = simple.relabelled(example, order)
        back = {r["new_id"]: r["old_id"] for r in rows}
        got = {back[k]: v for k, v in values(ENGINES["pull_routed"](g.edges, None, ones(g))).items()}
        assert got == {1: 1, 2: 1, 3: 5, 4: 1, 5: 1, 7: 4, 8: 1}


def test_save_load_append(spark, example, tmp_path):
    lay = HubSplit.build(example, 2, max_blocks=2)
    lay.save(str(tmp_path / "layout"))
    again = HubSplit.load(spark, str(tmp_path / "layout"))
    assert (again.h, again.blocks, again.flipped.count(), again.sparse.count()) == (2, 1, 9, 5)
    grown = events.append_edges(again, frame(spark, [(4, 3), (8, 1)]))
    whole = Graph.from_edges(frame(spark, [*EXAMPLE, (4, 3), (8, 1)]))
    assert values(ENGINES["hubsplit"](None, grown, ones(whole))) == values(ENGINES["pull_naive"](whole.edges, None, ones(whole)))


def test_lru_models(spark):
    rng = random.Random(9)
    trace = spark.createDataFrame([(t, i, 0, rng.randrange(5)) for t in range(3) for i in range(120)], "thread long, step long, owner long, key long")
    by_window = {r["thread"]: r["hits"] for r in locality.lru2(trace).groupBy("thread").agg(F.count_if("hit").alias("hits")).collect()}
    assert by_window == {r["thread"]: r["hits"] for r in locality.simulate_lru(trace, 2).collect()}
    hits = [sum(r["hits"] for r in locality.simulate_lru(trace, c).collect()) for c in (1, 2, 4, 99)]
    assert hits == sorted(hits) and hits[-1] == 360 - 15


def test_pagerank_mass_and_engines(spark, example):
    lay = HubSplit.build(example, 2, max_blocks=2)
    a = values(iterative.pagerank_fixed(example, lambda v: ENGINES["hubsplit"](example.edges, lay, v), 5))
    assert a == values(iterative.pagerank_fixed(example, lambda v: ENGINES["push_atomic"](example.edges, None, v), 5))
    d = values(iterative.pagerank(example, lambda v: ENGINES["pull_naive"](example.edges, None, v), 10, dangling="uniform"))
    assert abs(sum(d.values()) - 1) < 1e-9


def test_push_buffers_before_the_exchange(spark, example):
    plan = ENGINES["push_buffer"](example.edges, None, ones(example))._jdf.queryExecution().executedPlan().toString()
    assert "partial_sum" in plan


def test_registry_runs_without_training_data_operators():
    import hubsplit.workloads as w

    assert "spmv_hubsplit" in w.REGISTRY and len(w.REGISTRY) > 200
