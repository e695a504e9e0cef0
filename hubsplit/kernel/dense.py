"""Hub-split over relabelled vertices: new ids are dense, hubs first, so a hub's place in a task's buffer is its id.

Edges lie source-major, a row for each (source, stretch of destinations): the hubs the source points to, and its other destinations.
An iteration joins these rows once with the values of their sources. Each task adds what goes to hubs into an array with a place for every
hub (push) and sums what goes to other vertices batch by batch, so these travel as partial sums to the one partition that owns the
destination. Neither the rows nor their number depend on the values, so the form is made once and kept for all iterations.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..graph.model import Graph
from ..layout.builder import HubSplit, classify, relabel

#: Places of a task's buffer; edges a partition should hold; new ids of destinations that one row may span, which bounds its arrays.
MAX_BUFFER, EDGES_PER_PART, STRETCH = 1 << 24, 4_000_000, 1 << 20
_OF = {"sum": np.add, "min": np.minimum, "max": np.maximum}


def parts_for(edges: int, least: int) -> int:
    """Partitions by the number of edges, so that parallelism follows the data."""
    return max(least, -(-edges // EDGES_PER_PART))


def _neutral(agg: str, kind: np.dtype):
    if agg == "sum":
        return 0
    if kind.kind == "f":
        return np.inf if agg == "min" else -np.inf
    return np.iinfo(kind).max if agg == "min" else np.iinfo(kind).min


def _ids(column: pa.Array, kind: type) -> tuple[np.ndarray, np.ndarray]:
    """All ids of a column of packed lists, and the length of each list; no copy."""
    width = np.dtype(kind).itemsize
    ends = np.frombuffer(column.buffers()[1], np.int32)[column.offset : column.offset + len(column) + 1] // width
    data = column.buffers()[2]
    flat = np.frombuffer(data, kind, count=int(ends[-1])) if data is not None and ends[-1] else np.empty(0, kind)
    return flat[ends[0] :], np.diff(ends)


def _pack(kind: type):
    """Rows (src, hubs, rest) with both lists as bytes, which travel to the kernel as they are."""

    def packed(column: pa.Array) -> pa.Array:
        ids = np.ascontiguousarray(column.flatten().to_numpy().astype(kind))
        ends = (column.offsets.to_numpy() - column.offsets[0].as_py()) * ids.itemsize
        return pa.Array.from_buffers(pa.binary(), len(column), [None, pa.py_buffer(ends.astype(np.int32)), pa.py_buffer(ids)])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column(0), packed(batch.column(1)), packed(batch.column(2))], ["src", "hubs", "rest"])

    return run


def _scatter(hubs: int, agg: str, kind: type, hold: int = 1 << 20):
    """Rows (hubs, rest, val) -> (id, val): the task's sums for hubs, once, and sums for the rest over ``hold`` edges at a time."""
    of = _OF[agg]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        buffer, touched = None, np.zeros(hubs, bool)
        held: list[tuple] = []
        waiting = 0

        def summed() -> pa.RecordBatch:
            ids, vals = (np.concatenate(x) for x in zip(*held, strict=True))
            order = np.argsort(ids)
            at = ids[order]
            first = np.flatnonzero(np.concatenate([[True], at[1:] != at[:-1]]))
            return pa.RecordBatch.from_arrays([pa.array(at[first].astype(np.int64)), pa.array(of.reduceat(vals[order], first))], ["id", "val"])

        for batch in batches:
            val = batch.column(2).to_numpy()
            if buffer is None:
                buffer = np.full(hubs, _neutral(agg, val.dtype), val.dtype)
            ids, n = _ids(batch.column(0), kind)
            of.at(buffer, ids, np.repeat(val, n))
            touched[ids] = True
            ids, n = _ids(batch.column(1), kind)
            if len(ids):
                held.append((ids, np.repeat(val, n)))
                waiting += len(ids)
            if waiting >= hold:
                yield summed()
                held, waiting = [], 0
        if waiting:
            yield summed()
        if buffer is not None:
            used = np.flatnonzero(touched)
            yield pa.RecordBatch.from_arrays([pa.array(used), pa.array(buffer[used])], ["id", "val"])

    return run


class DenseHubSplit:
    """Prepared for many iterations. vec and results carry new ids; ``to_new`` and ``to_old`` translate."""

    def __init__(self, g: Graph, layout: HubSplit, partitions: int | None = None):
        spark = g.edges.sparkSession
        self.n_hubs = layout.hubs.count()
        if self.n_hubs > MAX_BUFFER:
            raise ValueError(f"{self.n_hubs} hubs exceed a task's buffer")
        self.map = relabel(classify(g, layout.hubs, layout.h * layout.blocks)).select("old_id", "new_id").persist()
        a, b = (self.map.select(F.col("old_id").alias(c), F.col("new_id").alias(n)) for c, n in (("src", "s"), ("dst", "d")))
        edges = g.edges.join(a, "src").join(b, "dst").select("s", "d")
        hub = F.col("d") < self.n_hubs
        rows = edges.groupBy(F.col("s").alias("src"), F.expr(f"d div {STRETCH}").alias("stretch")).agg(F.collect_list(F.when(hub, F.col("d"))).alias("hubs"), F.collect_list(F.when(~hub, F.col("d"))).alias("rest"))
        parts = partitions or parts_for(g.edges.count(), int(spark.conf.get("spark.sql.shuffle.partitions")))
        self.kind = np.int32 if self.map.count() < 1 << 31 else np.int64
        self.rows = rows.select("src", "hubs", "rest").mapInArrow(_pack(self.kind), "src long, hubs binary, rest binary").repartition(parts, "src").persist()

    def __call__(self, vec: DataFrame, agg: str = "sum") -> DataFrame:
        kind = vec.schema["val"].dataType
        if not isinstance(kind, T.DoubleType):
            kind, vec = T.LongType(), vec.withColumn("val", F.col("val").cast("long"))
        # a hash join where the rows lie: only the values move, and not even they when they come from the iteration before
        sent = self.rows.join(vec.select(F.col("id").alias("src"), "val").hint("shuffle_hash"), "src")
        partial = sent.select("hubs", "rest", "val").mapInArrow(_scatter(self.n_hubs, agg, self.kind), f"id long, val {kind.simpleString()}")
        return partial.repartition("id").groupBy("id").agg({"sum": F.sum, "min": F.min, "max": F.max}[agg]("val").alias("val"))

    def to_new(self, vec: DataFrame) -> DataFrame:
        return vec.join(self.map, vec["id"] == self.map["old_id"]).select(F.col("new_id").alias("id"), "val")

    def to_old(self, vec: DataFrame) -> DataFrame:
        return vec.join(self.map, vec["id"] == self.map["new_id"]).select(F.col("old_id").alias("id"), "val")

    def unpersist(self) -> None:
        self.rows.unpersist()
        self.map.unpersist()
