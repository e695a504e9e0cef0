"""Further forms of the kernel: task buffers as arrays, block after block, edge-balanced pull, other semirings, frontiers."""

from __future__ import annotations

import itertools
from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..graph.model import Graph
from ..layout.builder import HubSplit
from ..plans.lineage import cut
from .engines import _sent, push

#: Values of one task's buffer; hubs of all admitted blocks must fit.
MAX_BUFFER = 1 << 24


def push_arrow(layout: HubSplit, vec: DataFrame) -> DataFrame:
    """(id, val): each task adds into an array with a place for every hub, and the arrays are merged."""
    size = layout.h * layout.blocks
    if size > MAX_BUFFER:
        raise ValueError(f"{size} hubs exceed a task's buffer")

    def add_up(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        buffer, touched = np.zeros(size, "int64"), np.zeros(size, bool)
        for b in batches:
            at = b.column(0).to_numpy()
            np.add.at(buffer, at, b.column(1).to_numpy())
            touched[at] = True
        used = np.flatnonzero(touched)
        yield pa.RecordBatch.from_arrays([pa.array(used), pa.array(buffer[used])], names=["hub_rank", "val"])

    sent = _sent(layout.flipped.select("src", F.col("hub_rank").cast("long").alias("hub_rank")), vec).select("hub_rank", F.col("val").cast("long").alias("val"))
    partial = sent.mapInArrow(add_up, "hub_rank long, val long")
    merged = partial.groupBy("hub_rank").agg(F.sum("val").alias("val"))
    return merged.join(layout.hubs.select("id", "hub_rank"), "hub_rank").select("id", "val")


def push_by_block(layout: HubSplit, vec: DataFrame, agg: str = "sum") -> DataFrame:
    """Blocks as separate parts of the plan: hubs of different blocks never share a buffer."""
    parts = [push(layout.flipped.filter(F.col("block") == b).select("src", "dst"), vec, "buffer", agg) for b in range(1, layout.blocks + 1)]
    return reduce(DataFrame.unionByName, parts) if parts else push(layout.flipped.select("src", "dst"), vec, "buffer", agg)


def buffer_rows(layout: HubSplit, vec: DataFrame, task) -> DataFrame:
    """(task, id, partial): what is merged, for tasks given by a Column of src."""
    return _sent(layout.flipped.select("src", "dst"), vec).groupBy(task.alias("task"), F.col("dst").alias("id")).agg(F.sum("val").alias("partial"))


def pull_edge_balanced(edges: DataFrame, vec: DataFrame, partitions: int = 8) -> DataFrame:
    """Ranges of destinations of about equal numbers of edges, a single writer for each: the range exchange samples edges."""
    return _sent(edges, vec).repartitionByRange(partitions, "dst").groupBy(F.col("dst").alias("id")).agg(F.sum("val").alias("val"))


def recurrent(engine, vertices: DataFrame, state: DataFrame, steps: int, bias: int, ceiling: int) -> DataFrame:
    """(id, val): val <- clipped(bias + sum over in-neighbours), a recurrent net with unit weights and a clipped activation."""
    for _ in range(steps):
        state = vertices.join(engine(state), "id", "left").select("id", F.greatest(F.lit(0), F.least(F.lit(ceiling), F.coalesce("val", F.lit(0)) + bias)).cast("long").alias("val"))
    return state


def bfs_two_ways(g: Graph, source, alpha: int = 8) -> DataFrame:
    """(id, level): from a small frontier along its out-edges; beyond E / alpha frontier edges, unseen vertices look for a parent."""
    kind = g.edges.schema["src"].dataType
    total = g.edges.count()
    out = cut(g.edges.groupBy(F.col("src").alias("id")).agg(F.count(F.lit(1)).alias("d")))
    seen = cut(g.edges.sparkSession.createDataFrame([(source,)], ["id"]).select(F.col("id").cast(kind), F.lit(0).cast("long").alias("level")))
    frontier = seen
    for level in itertools.count(1):
        ahead = frontier.join(out, "id").agg(F.coalesce(F.sum("d"), F.lit(0))).first()[0]
        keys = frontier.select(F.col("id").alias("src"))
        if ahead * alpha > total:
            unseen = g.edges.join(seen.select(F.col("id").alias("dst")), "dst", "left_anti")
            new = unseen.join(keys, "src", "left_semi").select(F.col("dst").alias("id")).distinct()
        else:
            new = g.edges.join(keys, "src").select(F.col("dst").alias("id")).distinct().join(seen, "id", "left_anti")
        frontier = cut(new.withColumn("level", F.lit(level).cast("long")))
        if frontier.isEmpty():
            break
        seen = cut(seen.unionByName(frontier))
    return seen
