"""Triangles by colours of vertices, against brute force."""

import itertools
import random

import numpy as np
import pyarrow as pa
import pytest

from hubsplit.algos import iterative, triangles
from hubsplit.graph.model import Graph
from hubsplit.sources import registry, words


@pytest.mark.parametrize("name", ["long", "string"])
def test_triangles_by_colours(spark, name, monkeypatch):
    rng = random.Random(8)
    edges = [(rng.randrange(30), rng.randrange(30)) for _ in range(150)]
    und = {frozenset(e) for e in edges if e[0] != e[1]}
    want = sum({frozenset((a, b)), frozenset((b, c)), frozenset((a, c))} <= und for a, b, c in itertools.combinations(range(30), 3))
    made = spark.createDataFrame(edges, "src long, dst long").selectExpr(f"CAST(src AS {name}) AS src", f"CAST(dst AS {name}) AS dst")
    found = triangles.undirected(made)
    assert found.count() == len(und)
    monkeypatch.setattr(triangles, "WEDGES", 50)
    assert triangles.triangles_by_colours(found, 400).first()["triangles"] == want  # two colours, four tasks
    counted = iterative.triangle_count(Graph.from_edges(made, dedupe=False))
    plan = counted._jdf.queryExecution().executedPlan().toString()
    assert "Join" not in plan and counted.first()["triangles"] == want  # no wedge is a row


def test_other_wedges_than_those_of_hubs_are_no_rows(spark):
    rng = random.Random(9)
    edges = sorted({(rng.randrange(25), rng.randrange(25)) for _ in range(160)})
    und = {frozenset(e) for e in edges if e[0] != e[1]}
    degree = {v: sum(v in e for e in und) for v in range(25)}
    hubs = set(sorted(degree, key=lambda v: (-degree[v], v))[:6])
    found = [t for t in itertools.combinations(range(25), 3) if {frozenset(t[:2]), frozenset(t[1:]), frozenset(t[::2])} <= und]
    r = iterative.triangle_count_hubs(Graph.from_edges(spark.createDataFrame([*edges, *edges], "src long, dst long"), dedupe=False), 6).first()
    assert (r["triangles"], r["at_hubs"]) == (len(found), sum(len(hubs & set(t)) > 1 for t in found))


@pytest.mark.parametrize("core", [3, 40])
def test_triangles_by_core(spark, core, monkeypatch):
    rng = random.Random(10)
    edges = sorted({tuple(sorted(rng.sample(range(80), 2))) for _ in range(600)} | {(0, i) for i in range(1, 80)})
    und = set(map(frozenset, edges))
    want = sum({frozenset((a, b)), frozenset((b, c)), frozenset((a, c))} <= und for a, b, c in itertools.combinations(range(80), 3))
    made = triangles.stored(spark.createDataFrame(edges, "a long, b long"))
    for name, value in (("CORE", core), ("FEW", 4), ("WEDGES", 50), ("ROWS", 64)):
        monkeypatch.setattr(triangles, name, value)
    assert triangles.triangles_by_core(triangles.in_bytes(made), 100).first()["triangles"] == want


def test_counting_tasks_stay_apart(spark):
    part = lambda: spark.range(5).selectExpr("id AS n").coalesce(1).mapInArrow(lambda batches: batches, "n long")
    both = triangles.side_by_side([part() for _ in range(6)])
    assert both.rdd.getNumPartitions() >= 6 and both.agg({"n": "sum"}).first()[0] == 60
    und = triangles.stored(spark.createDataFrame([(i, j) for i in range(20) for j in range(i)], "a long, b long"))
    plan = triangles.triangles_by_colours(und, 100)._jdf.queryExecution().executedPlan().toString()
    assert "Range (" in plan  # without it one task would count for all colours


def test_pairs_of_words_as_in_the_graph(spark):
    texts = ["Der Fluß, der fluß! Ein-zwei x9y", "", None, "ÀÉ ź 𐐀𐐨 𝒜b ǅ", "a", "b", "12 3", "Iİi ΟΔΟΣ. Οδός", "a b\na  b c b a", "日本 語 日本"]
    made = spark.createDataFrame([(t,) for t in texts], "text string")
    rows = triangles.undirected(registry._next_words(made)).collect()
    want = {frozenset(int(words.numbers_of(pa.array([w], "large_string"), 0)[0]) for w in (r["a"], r["b"])) for r in rows}
    found = [np.frombuffer(r["pairs"], "int64").reshape(2, -1) for r in words.next_word_pairs(made).collect()]
    got = [frozenset(map(int, e)) for f in found for e in f.T]
    assert len(got) == len(set(got)) and set(got) == want and len(want) > 10


def test_words_of_one_number_are_told(monkeypatch):
    monkeypatch.setattr(words, "numbers_of", lambda w, seed: np.zeros(len(w), "int64"))
    rows = [(r["bucket"], (r["numbers"], r["words"])) for b in words.lots([pa.array(["x", "y"], "large_string")], [np.array([True, False])], 0) for r in b.to_pylist()]
    a, b = words.settled(words.BUCKETS, [r for k, r in rows if k >= words.BUCKETS])
    assert len(a) == 1 and (a == b).all()


def test_hubs_are_looked_up_without_joins(spark):
    made = spark.createDataFrame([(i, j) for i in range(12) for j in range(i)], "src long, dst long")
    counted = iterative.triangle_count_hubs(Graph.from_edges(made, dedupe=False), 4)
    assert "Join" not in counted._jdf.queryExecution().executedPlan().toString()  # no wedge at a hub is a row
    assert tuple(counted.first()) == (220, 52)
