"""Window-greedy order: inside each community, next comes the vertex that shares most in-neighbours with the last few placed.

Sequential by nature, so each community is one task's work and one above ``max_vertices`` is refused.
"""

from __future__ import annotations

import heapq
from collections import defaultdict, deque

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..algos.iterative import label_propagation
from ..graph.model import Graph
from ..layout.builder import dense_numbers
from ..plans.lineage import cut


def order_by_window(g: Graph, window: int = 5, iterations: int = 2, max_vertices: int = 200_000) -> DataFrame:
    """(old_id, new_id): communities by label, within one the greedy sequence."""
    labels = cut(label_propagation(g, iterations))
    largest = labels.groupBy("label").count().agg(F.max("count")).first()[0] or 0
    if largest > max_vertices:
        raise ValueError(f"a community has {largest} vertices; the sequential order takes {max_vertices} at most")
    sources = g.edges.groupBy(F.col("dst").alias("id")).agg(F.collect_list("src").alias("srcs"))
    rows = labels.join(sources, "id", "left").select("label", F.col("id").alias("old_id"), F.coalesce("srcs", F.array().cast(f"array<{g.edges.schema['src'].dataType.simpleString()}>")).alias("srcs"))

    def place(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("old_id").reset_index(drop=True)
        into = [list(s) for s in pdf["srcs"]]
        out_of = defaultdict(list)
        for v, srcs in enumerate(into):
            for u in srcs:
                out_of[u].append(v)
        score, free = [0] * len(into), [True] * len(into)
        heap = [(0, v) for v in range(len(into))]
        recent: deque = deque()
        sequence = []

        def change(v: int, by: int) -> None:
            for u in into[v]:
                for w in out_of[u]:
                    if free[w]:
                        score[w] += by
                        heapq.heappush(heap, (-score[w], w))

        while heap:
            s, v = heapq.heappop(heap)
            if not free[v] or -s != score[v]:
                continue
            free[v] = False
            sequence.append(v)
            recent.append(v)
            change(v, 1)
            if len(recent) > window:
                change(recent.popleft(), -1)
        return pd.DataFrame({"label": pdf["label"].iloc[0], "old_id": pdf["old_id"].iloc[sequence].to_numpy(), "place": range(len(sequence))})

    kind = g.edges.schema["src"].dataType.simpleString()
    placed = rows.groupBy("label").applyInPandas(place, f"label {kind}, old_id {kind}, place long")
    return dense_numbers(placed, "new_id", "label", "place").select("old_id", "new_id")
