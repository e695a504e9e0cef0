"""The engine from SQL: views of a layout, scalar functions, table functions."""

from __future__ import annotations

import re
from collections import OrderedDict

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from ..graph.model import Graph
from ..layout.builder import HubSplit, classify, relabel


def table_functions(spark: SparkSession) -> None:
    """tokens(text) -> (pos, token); simulate_lru(TABLE(...) PARTITION BY thread ORDER BY step, capacity) -> (thread, accesses, hits)."""

    class Tokens:
        def eval(self, text: str):
            for pos, found in enumerate(re.finditer(r"[a-z]+", (text or "").lower())):
                yield pos, found.group()

    class Lru:
        def __init__(self):
            self.held, self.thread, self.accesses, self.hits = OrderedDict(), None, 0, 0

        def eval(self, row, capacity: int):
            self.thread = row["thread"]
            self.accesses += 1
            key = row["key"]
            if key in self.held:
                self.hits += 1
                self.held.move_to_end(key)
            else:
                self.held[key] = None
                if len(self.held) > capacity:
                    self.held.popitem(last=False)

        def terminate(self):
            if self.accesses:
                yield self.thread, self.accesses, self.hits

    spark.udtf.register("tokens", F.udtf(Tokens, returnType="pos: long, token: string"))
    spark.udtf.register("simulate_lru", F.udtf(Lru, returnType="thread: long, accesses: long, hits: long"))


def scalar_functions(spark: SparkSession) -> None:
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION hub_block(r BIGINT, h BIGINT) RETURNS BIGINT RETURN r div h + 1")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION fixed_div(a BIGINT, b BIGINT) RETURNS BIGINT RETURN CASE WHEN b = 0 THEN 0 ELSE a div b END")


def register(spark: SparkSession, g: Graph | None = None, layout: HubSplit | None = None) -> None:
    """Functions, and views hs_edges, hs_flipped, hs_sparse, hs_hubs, hs_vertex_map of what is given."""
    table_functions(spark)
    scalar_functions(spark)
    if g is not None:
        g.edges.createOrReplaceTempView("hs_edges")
    if layout is not None:
        layout.flipped.createOrReplaceTempView("hs_flipped")
        layout.sparse.createOrReplaceTempView("hs_sparse")
        layout.hubs.createOrReplaceTempView("hs_hubs")
        if g is not None:
            relabel(classify(g, layout.hubs, layout.h * layout.blocks)).createOrReplaceTempView("hs_vertex_map")
