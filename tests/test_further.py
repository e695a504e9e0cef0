"""Inner orders, admission bases, semirings, bitmaps, triangles and stored layouts, against brute force on small inputs."""

import itertools
import random

import pytest
from pyspark.sql import functions as F

from hubsplit.algos import iterative
from hubsplit.graph import model
from hubsplit.graph.model import Graph
from hubsplit.kernel.engines import hub_split, push
from hubsplit.layout import builder, hubs
from hubsplit.layout.builder import HubSplit
from hubsplit.operators import codecs
from hubsplit.operators.vectors import vector_max, vector_sum
from hubsplit.orderings import simple

rng = random.Random(5)
EDGES = sorted({(rng.randrange(60), min(rng.randrange(60), rng.randrange(60), rng.randrange(60))) for _ in range(400)})


@pytest.fixture(scope="module")
def g(spark):
    return Graph.from_edges(spark.createDataFrame(EDGES, "src long, dst long"))


@pytest.fixture(scope="module")
def layout(g):
    return HubSplit.build(g, 4, max_blocks=3)


def values(df):
    return {r["id"]: r["val"] for r in df.collect()}


def test_top_share(spark, g):
    vertices = sorted({x for e in EDGES for x in e})
    degree = sorted((sum(d == v for _, d in EDGES) for v in vertices), reverse=True)
    for permille in (1, 100, 500, 1000):
        n = max(1, permille * len(vertices) // 1000)
        r = model.top_share(g, permille).first()
        assert (r["n_top"], r["edges_top"], r["share_permille"]) == (n, sum(degree[:n]), 1000 * sum(degree[:n]) // len(EDGES))
    assert model.top_share(Graph(g.edges.limit(0)), 10).count() <= 1


def test_union_base_and_strictness(spark, g):
    ranks = hubs.rank_hubs(g, 12)
    first = {r["id"] for r in ranks.filter("hub_rank < 4").collect()}
    assert hubs.union_base(g, ranks, 4) == len(first | {s for s, d in EDGES if d in first})
    table = spark.createDataFrame([(1, 10), (2, 6), (3, 5), (4, 9)], "block long, hv long")
    taken = lambda **k: [r["block"] for r in hubs.admitted(table, 0.5, **k).filter("admitted").orderBy("block").collect()]
    assert taken() == [1, 2]
    assert taken(strict=False) == [1, 2, 3, 4]
    assert taken(base=12) == [1] and taken(base=12, strict=False) == [1, 2]


def test_inner_order_moves_nothing_between_classes(g, layout):
    classes = builder.classify(g, layout.hubs, 12)
    plain, inner = builder.relabel(classes).collect(), builder.relabel(classes, simple.order_by_degree(g)).collect()
    assert sorted(r["new_id"] for r in inner) == list(range(len(inner)))
    ranges = lambda rows: {c: {r["new_id"] for r in rows if r["cls"] == c} for c in (0, 1, 2)}
    assert ranges(plain) == ranges(inner)
    degree = {v: sum(d == v for _, d in EDGES) for v in {x for e in EDGES for x in e}}
    for c in (builder.FEEDER, builder.FRINGE):
        rows = sorted((r["new_id"], r["old_id"]) for r in inner if r["cls"] == c)
        assert [o for _, o in rows] == sorted((o for _, o in rows), key=lambda o: (-degree[o], o))


def test_semirings(g, layout):
    vec = g.vertices.withColumn("val", (F.col("id") * 3 + 1).cast("long"))
    into = {d: [s for s, x in EDGES if x == d] for _, d in EDGES}
    assert values(hub_split(layout, vec.withColumn("val", F.col("val") % 7 == 0), "or")) == {d: any((3 * s + 1) % 7 == 0 for s in ss) for d, ss in into.items()}
    assert values(hub_split(layout, vec, "min", weight=F.col("src") * 2 + F.col("dst"))) == {d: min(5 * s + 1 + d for s in ss) for d, ss in into.items()}
    both = vec.withColumn("val", F.array("val", -F.col("val")))
    assert values(hub_split(layout, both, lambda c: vector_sum(c, 2))) == {d: [sum(3 * s + 1 for s in ss), -sum(3 * s + 1 for s in ss)] for d, ss in into.items()}
    assert values(hub_split(layout, both, lambda c: vector_max(c, 2))) == {d: [max(3 * s + 1 for s in ss), max(-3 * s - 1 for s in ss)] for d, ss in into.items()}
    with pytest.raises(ValueError):
        push(layout.flipped, vec, "dst_partition", weight=F.col("dst"))


def test_layer(g):
    features = g.vertices.withColumn("vec", F.array("id", F.col("id") % 5))
    into = {d: [s for s, x in EDGES if x == d] for _, d in EDGES}
    got = {r["id"]: r["vec"] for r in iterative.gnn_layer(g, features, 2, "max", [[1, -20]], relu=True).collect()}
    assert got == {d: [max(0, max(ss) - 20 * max(s % 5 for s in ss))] for d, ss in into.items()}
    mean = {r["id"]: r["vec"][0] for r in iterative.gnn_layer(g, features, 2, "mean").collect()}
    assert mean == pytest.approx({d: sum(ss) / len(ss) for d, ss in into.items()})


def test_triangles_at_hubs(spark, g):
    und = {frozenset(e) for e in EDGES if e[0] != e[1]}
    ids = sorted({x for e in EDGES for x in e})
    want = sum(frozenset((a, b)) in und and frozenset((b, c)) in und and frozenset((a, c)) in und for a, b, c in itertools.combinations(ids, 3))
    for n in (1, 8, 60):
        r = iterative.triangle_count_hubs(g, n).first()
        assert r["triangles"] == want
        assert r["at_hubs"] == want if n == 60 else r["at_hubs"] <= want
    assert iterative.triangle_count_hubs(Graph(g.edges.limit(0)), 4).first()["triangles"] == 0


def test_bitmap_round_trip(spark):
    ids = [0, 1, 2, 32767, 32768, 32769, 65536, 65537, 10**6, 10**10]
    edges = spark.createDataFrame([(s, d) for d in (3, 4) for s in ids[d - 3 :]], "src long, dst long")
    rows = codecs.bitmaps(edges)
    assert sorted(map(tuple, codecs.bitmap_edges(rows).collect())) == sorted(map(tuple, edges.collect()))
    assert codecs.bitmap_edges(codecs.bitmaps(edges.limit(0))).isEmpty()


def test_stored_layout_is_verified(spark, layout, tmp_path):
    layout.save(str(tmp_path / "layout"))
    found = HubSplit.load(spark, str(tmp_path / "layout"))
    found.verify()
    found.sparse = found.sparse.filter("src <> 1")
    with pytest.raises(ValueError):
        found.verify()
