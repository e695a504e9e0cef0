"""Block-by-block admission, against the table of all blocks."""

import pytest

from hubsplit.graph.model import Graph
from hubsplit.layout import hubs


@pytest.mark.parametrize("most", [None, 1, 3, 40])
@pytest.mark.parametrize("threshold", [0.0, 0.1, 0.5, 0.9])
def test_iterative_admission(spark, most, threshold, monkeypatch):
    edges = {(s, d) for d in range(30) for s in range(100 + d % 3, 160 - d)}
    g = Graph.from_edges(spark.createDataFrame(sorted(edges), "src long, dst long"))
    table = hubs.block_sources(g, hubs.rank_hubs(g, hubs.limit_of(2, most)), 2, most)
    jobs = []
    monkeypatch.setattr(hubs, "dict", lambda rows: jobs.append(1) or dict(rows), raising=False)
    assert hubs.admit_blocks_iterative(g, 2, threshold, most) == hubs.admit_blocks(table, threshold)
    assert 1 <= len(jobs) <= 5  # 15 blocks with edges: not a job for each


def test_iterative_admission_without_edges(spark):
    assert hubs.admit_blocks_iterative(Graph.from_edges(spark.createDataFrame([], "src long, dst long")), 2) == 0
