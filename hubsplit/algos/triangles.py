"""Triangles in arrays, so no wedge is ever a row.

By colours: a vertex's colour is a hash of its number. The triangles whose corners have colours i <= j <= k are counted by one task, which reads the edges
between these colours and nothing else, and no edge is sent more than once.

By a core of vertices of high degree: the edges inside the core are a matrix of bits that every task holds. A vertex's neighbours in the core go to one place, where the
matrix tells which pairs of them are joined (two or three corners in the core); edges outside the core are looked at by colours, with and without the ends' neighbours in the core.
"""

from __future__ import annotations

import itertools
import uuid
import zlib
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.lineage import shared_folder, stored
from ..session import ship
from ..sources.words import BUCKET_BITS, mixed

#: Edges a task should hold, wedges it looks at together, bits (as a power of two) of its filter of edges.
EDGES_PER_TASK, WEDGES, FILTER_BITS = 3_000_000, 1 << 20, 25
#: Vertices of the core at most (their matrix has so many bits squared), neighbours in it up to which pairs are looked up one by one, rows looked at together.
CORE, FEW, ROWS = 1 << 15, 32, 1 << 19
_matrix: dict[str, np.ndarray] = {}


def count_triangles(a: np.ndarray, b: np.ndarray, colours: int, wanted: tuple[int, int, int]) -> int:
    """Triangles of the undirected edges (a[i], b[i]), each given once, whose corners have the ``wanted`` colours."""
    ids, flat = np.unique(np.concatenate([a, b]), return_inverse=True)
    n = len(ids)
    degree = np.bincount(flat, minlength=n)
    order = np.argsort(degree, kind="stable")
    place = np.empty(n, "int64")
    place[order] = np.arange(n)
    colour = (ids % colours)[order].astype("int64")
    x, y = place[flat[: len(a)]], place[flat[len(a) :]]
    code = np.sort(np.minimum(x, y) * n + np.maximum(x, y))
    lo, hi = code // n, code % n
    end = np.searchsorted(lo, lo, "right")  # past the last edge of the same low end
    mask = np.uint64((1 << FILTER_BITS) - 1)
    spot = lambda c: ((c.astype("uint64") * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(64 - FILTER_BITS)) & mask
    seen = np.zeros(1 << FILTER_BITS, bool)
    seen[spot(code)] = True
    after = end - np.arange(len(code)) - 1  # wedges that begin with this edge
    upto = np.cumsum(after)
    total, at = 0, 0
    while at < len(code):
        stop = max(at + 1, int(np.searchsorted(upto, (upto[at - 1] if at else 0) + WEDGES, "right")))
        k = after[at:stop]
        first = np.repeat(np.arange(at, stop), k)
        second = first + 1 + np.arange(len(first)) - np.repeat(np.cumsum(k) - k, k)
        c = hi[first] * n + hi[second]
        left = np.flatnonzero(seen[spot(c)])
        c, first, second = c[left], first[left], second[left]
        i = np.minimum(np.searchsorted(code, c), len(code) - 1)
        hit = code[i] == c
        corners = np.sort(np.stack([colour[lo[first[hit]]], colour[hi[first[hit]]], colour[hi[second[hit]]]]), axis=0)
        total += int((corners == np.array(wanted)[:, None]).all(axis=0).sum())
        at = stop
    return total


def numbering(und: DataFrame) -> Callable:
    """A column's vertices as 64-bit numbers, one for each vertex of (a, b): hashes under the first seed that keeps all vertices apart."""
    ends = und.select(F.explode(F.array("a", "b")).alias("id")).distinct()
    for seed in range(8):
        number = lambda c, seed=seed: F.xxhash64(F.lit(seed), c)
        if ends.groupBy(number(F.col("id")).alias("h")).count().filter("count > 1").isEmpty():
            return number
    raise ValueError("no seed keeps the vertices apart")


def numbered(und: DataFrame) -> DataFrame:
    """(a, b) as 64-bit numbers."""
    number = numbering(und)
    return und.select(number(F.col("a")).alias("a"), number(F.col("b")).alias("b"))


def undirected(edges: DataFrame) -> DataFrame:
    """(a, b), a < b: each pair of different ends once."""
    return stored(edges.filter("src <> dst").select(F.least("src", "dst").alias("a"), F.greatest("src", "dst").alias("b")).distinct())


def triangles_by_colours(und: DataFrame, edges_per_task: int = EDGES_PER_TASK) -> DataFrame:
    """(triangles) of the different undirected edges (a, b), a <> b; they are read more than once, so they should be stored."""
    spark = und.sparkSession
    ship(spark)
    folder = f"{shared_folder(spark)}/triangles-{uuid.uuid4().hex}"
    p, n_edges = 1, und.count()
    while 6 * n_edges > edges_per_task * p * p and p < 64:
        p += 1
    e = numbered(und)
    c, d = F.pmod("a", F.lit(p)), F.pmod("b", F.lit(p))
    e.select("a", "b", (F.least(c, d) * p + F.greatest(c, d)).cast("int").alias("block")).write.partitionBy("block").option("compression", "zstd").parquet(f"{folder}/blocks")
    blocks = spark.read.schema("a long, b long, block int").parquet(f"{folder}/blocks")

    def part(wanted: tuple[int, int, int]) -> DataFrame:
        def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            a, b = [], []
            for batch in batches:
                a.append(batch.column(0).to_numpy())
                b.append(batch.column(1).to_numpy())
            n = count_triangles(np.concatenate(a), np.concatenate(b), p, wanted) if sum(map(len, a)) else 0
            yield pa.RecordBatch.from_pydict({"n": pa.array([n], "int64")})

        i, j, k = wanted
        own = sorted({i * p + j, j * p + k, i * p + k})
        return blocks.filter(F.col("block").isin(own)).select("a", "b").coalesce(1).mapInArrow(count, "n long")

    return summed([part(w) for w in itertools.combinations_with_replacement(range(p), 3)])


def in_bytes(und: DataFrame) -> DataFrame:
    """(pairs): edges (a, b) of 64-bit numbers as stored bytes, all a and then all b of a batch."""

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield pa.RecordBatch.from_pydict({"pairs": [batch.column(0).to_numpy().tobytes() + batch.column(1).to_numpy().tobytes()]})

    ship(und.sparkSession)
    return stored(und.select("a", "b").mapInArrow(pack, "pairs binary"))


def lots(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """The pairs of whole rows, some ``ROWS`` at a time."""
    held, n = [], 0
    for batch in batches:
        for x in batch.column(0).to_pylist():
            held.append(np.frombuffer(x, "int64").reshape(2, -1))
            n += held[-1].shape[1]
            if n >= ROWS:
                yield tuple(np.concatenate(held, axis=1))
                held, n = [], 0
    if n:
        yield tuple(np.concatenate(held, axis=1))


def count_edges(pairs: DataFrame) -> int:
    return pairs.agg(F.coalesce(F.sum(F.octet_length("pairs") / 16), F.lit(0)).cast("long")).first()[0]


def degrees_of(pairs: DataFrame) -> DataFrame:
    """(id, d), stored."""

    def some(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for a, b in lots(batches):
            ids, d = np.unique(np.concatenate([a, b]), return_counts=True)
            for i in range(0, len(ids), 1 << 16):
                yield pa.RecordBatch.from_pydict({"id": ids[i : i + (1 << 16)], "d": d[i : i + (1 << 16)].astype("int64")})

    return stored(pairs.mapInArrow(some, "id long, d long").groupBy("id").agg(F.sum("d").alias("d")))


def core_of(deg: DataFrame, most: int) -> np.ndarray:
    """Vertices (id, d) of highest degree, highest first: all of a least degree and above, ``most`` at most."""
    room, least = most, None
    for r in deg.groupBy("d").count().orderBy(F.desc("d")).collect():  # E edges allow sqrt(2 E) different degrees
        room -= r["count"]
        if room < 0:
            break
        least = r["d"]
    found = [] if least is None else deg.filter(F.col("d") >= least).collect()
    return np.array([r["id"] for r in sorted(found, key=lambda r: (-r["d"], r["id"]))], "int64")


def finder(core: np.ndarray) -> Callable[[np.ndarray], np.ndarray]:
    """Place of each number in ``core``, -1 outside it."""
    order = np.argsort(core)
    ids = core[order]

    def find(x: np.ndarray) -> np.ndarray:
        at = np.minimum(np.searchsorted(ids, x), len(ids) - 1)
        return np.where(ids[at] == x, order[at], -1)

    return find


def split_at(pairs: DataFrame, core: np.ndarray | list[int], p: int) -> DataFrame:
    """(data, block), stored by block. Block -1, edges inside the core: -1 - the later place, the earlier place. i * p + k: vertices outside of colour i with a neighbour in
    the core, its place, k modulo p. From p * p on by both colours: edges outside the core. The first column as 64-bit, then the second as 32-bit (outside: 64-bit) numbers."""
    ship(pairs.sparkSession)
    known = pairs.sparkSession.sparkContext.broadcast(np.array(core, "int64"))

    def split(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        find = finder(known.value)
        colour = lambda v: (mixed(v.view("uint64")) % np.uint64(p)).astype("int64")
        for a, b in lots(batches):
            ia, ib = find(a), find(b)
            far = (ia < 0) & (ib < 0)
            c, d = colour(a[far]), colour(b[far])
            yield from by_block(a[far], b[far], p * p + np.minimum(c, d) * p + np.maximum(c, d))
            both = (ia >= 0) & (ib >= 0)
            x, y = ia[both], ib[both]
            yield from by_block(-1 - np.maximum(x, y), np.minimum(x, y).astype("int32"), np.full(len(x), -1))
            one = ~far & ~both
            u, x = np.where(ia < 0, a, b)[one], np.maximum(ia, ib)[one]
            yield from by_block(u, x.astype("int32"), colour(u) * p + x % p)

    return stored(pairs.mapInArrow(split, "data binary, block int"), "block")


def core_rest(blocks: DataFrame, core: list[int]) -> DataFrame:
    """(pairs): the edges of split_at(pairs, core, 1) but those inside the core."""
    known = blocks.sparkSession.sparkContext.broadcast(np.array(core, "int64"))

    def back(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = []
            for data, block in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                if block:
                    rows.append(data)
                else:
                    u, x = opened([data])
                    rows.append(u.tobytes() + known.value[x].tobytes())
            yield pa.RecordBatch.from_pydict({"pairs": pa.array(rows, pa.binary())})

    return blocks.filter("block >= 0").mapInArrow(back, "pairs binary")


def by_block(u: np.ndarray, x: np.ndarray, block: np.ndarray) -> Iterator[pa.RecordBatch]:
    """(data, block): a row for each different block."""
    order = np.argsort(block, kind="stable")
    names, at = np.unique(block[order], return_index=True)
    u, x = u[order], x[order]
    rows = [u[s:e].tobytes() + x[s:e].tobytes() for s, e in itertools.pairwise([*at, len(u)])]
    whole = pa.table({"data": pa.array(rows, pa.binary()), "block": pa.array(names, "int32")})
    yield from whole.to_batches(64)


def opened(rows: list[bytes], second: str = "int32") -> tuple[np.ndarray, np.ndarray]:
    width = 8 + np.dtype(second).itemsize
    u = [np.frombuffer(r, "int64", len(r) // width) for r in rows]
    x = [np.frombuffer(r, second, offset=len(r) // width * 8) for r in rows]
    return (np.concatenate(u), np.concatenate(x).astype("int64")) if rows else (np.zeros(0, "int64"), np.zeros(0, "int64"))


def by_vertex(near: DataFrame, work: Callable, schema: str) -> DataFrame:
    """work(u, x, at) for each bucket of vertices u of ``near`` (data): rows sorted by both columns, with where each u begins and the end."""

    def dealt(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, n = [], 0
        for row in itertools.chain((x for batch in batches for x in batch.column(0).to_pylist()), [None]):
            if row is not None:
                held.append(row)
                n += len(row) // 12
            if n and (n >= ROWS or row is None):
                u, x = opened(held)
                yield from by_block(u, x.astype("int32"), (mixed(u.view("uint64")) >> np.uint64(64 - BUCKET_BITS)).astype("int64"))
                held, n = [], 0

    def worked(rows: list[bytes]) -> Iterator[pa.RecordBatch]:
        u, x = opened(rows)
        order = np.lexsort((x, u))
        u, x = u[order], x[order]
        yield from work(u, x, np.concatenate([[0], np.flatnonzero(u[1:] != u[:-1]) + 1, [len(u)]]))

    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at, rows = None, []
        for batch in batches:
            for data, block in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                if block != at and rows:
                    yield from worked(rows)
                    rows = []
                at = block
                rows.append(data)
        if rows:
            yield from worked(rows)

    return near.select("data").mapInArrow(dealt, "data binary, block int").repartition("block").sortWithinPartitions("block").mapInArrow(each, schema)


def packed(x: np.ndarray, width: int) -> np.ndarray:
    bits = np.zeros(64 * width, "uint8")
    bits[x] = 1
    return np.packbits(bits, bitorder="little").view("uint64")


def joined_pairs(x: np.ndarray, at: np.ndarray, matrix: np.ndarray) -> int:
    """Pairs of core vertices inside each group x[at[i]:at[i + 1]] (ascending) whose bit is set."""
    size = np.diff(at)
    total, few = 0, np.repeat(size <= FEW, size)
    before = (np.arange(len(x)) - np.repeat(at[:-1], size)) * few  # pairs that end with this row
    octets, upto, t = matrix.view("uint8"), np.cumsum(before), 0
    while t < len(x):
        stop = max(t + 1, int(np.searchsorted(upto, (upto[t - 1] if t else 0) + WEDGES, "right")))
        k = before[t:stop]
        second = np.repeat(np.arange(t, stop), k)
        first = second - 1 - (np.arange(len(second)) - np.repeat(np.cumsum(k) - k, k))
        lower = x[first]
        total += int((octets[x[second], lower >> 3] >> (lower & 7).astype("uint8") & 1).sum())
        t = stop
    for g in np.flatnonzero(size > FEW):
        own = x[at[g] : at[g + 1]]
        bits = packed(own, matrix.shape[1])
        for i in range(0, len(own), 128):
            rows = own[i : i + 128]
            width = int(rows[-1] >> 6) + 1  # a row has bits for earlier vertices only
            both = matrix[rows, :width]
            both &= bits[:width]
            total += int(np.bitwise_count(both).sum(dtype="int64"))
    return total


def near_triangles(a: np.ndarray, b: np.ndarray, u: np.ndarray, x: np.ndarray) -> int:
    """Over all edges (a[i], b[i]): neighbours x that both ends have in (u, x)."""
    ids, flat = np.unique(np.concatenate([a, b]), return_inverse=True)
    at = np.minimum(np.searchsorted(ids, u), len(ids) - 1)
    own = ids[at] == u
    at, x = at[own], x[own].astype("int64")
    if not len(x):
        return 0
    n = int(x.max()) + 1
    code = np.sort(at * n + x)
    x = code % n
    begin = np.searchsorted(code, np.arange(len(ids) + 1) * n)
    size = np.diff(begin)
    p, q = flat[: len(a)], flat[len(a) :]
    less = np.where(size[p] <= size[q], p, q)
    more = p + q - less
    mask = np.uint64((1 << FILTER_BITS) - 1)
    spot = lambda c: ((c.astype("uint64") * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(64 - FILTER_BITS)) & mask
    seen = np.zeros(1 << FILTER_BITS, bool)
    seen[spot(code)] = True
    k = size[less] * (size[more] > 0)
    upto, total, t = np.cumsum(k), 0, 0
    while t < len(k):
        stop = max(t + 1, int(np.searchsorted(upto, (upto[t - 1] if t else 0) + WEDGES, "right")))
        n_each = k[t:stop]
        row = np.arange(n_each.sum()) - np.repeat(np.cumsum(n_each) - n_each - begin[less[t:stop]], n_each)
        c = np.repeat(more[t:stop] * n, n_each) + x[row]
        c = c[seen[spot(c)]]
        total += int((code[np.minimum(np.searchsorted(code, c), len(code) - 1)] == c).sum())
        t = stop
    return total


def one_row(n: int) -> pa.RecordBatch:
    return pa.RecordBatch.from_pydict({"n": pa.array([n], "int64")})


def side_by_side(parts: list[DataFrame]) -> DataFrame:
    """The rows of all parts (n), and some of 0. Parts of one partition each would be united into one, so all their work would be one task's: a part of two keeps them apart."""
    parts = [*parts, parts[0].sparkSession.range(0, 2, 1, 2).select(F.lit(0).cast("long").alias("n"))]
    while len(parts) > 1:  # a balanced tree of unions, so plans stay shallow
        parts = [x.union(y) for x, y in zip(parts[::2], parts[1::2], strict=False)] + parts[len(parts) & ~1 :]
    return parts[0]


def summed(parts: list[DataFrame]) -> DataFrame:
    return side_by_side(parts).agg(F.sum("n").alias("triangles"))


def at_core(blocks: DataFrame, n_core: int) -> DataFrame:
    """(n): triangles with two or three corners in the core; blocks (data, block) of split_at without those outside."""
    spark, key = blocks.sparkSession, uuid.uuid4().hex

    def rows(u: np.ndarray, x: np.ndarray, at: np.ndarray) -> Iterator[pa.RecordBatch]:
        packs = [zlib.compress(packed(x[s:e], int(x[e - 1] >> 6) + 1).tobytes(), 1) for s, e in itertools.pairwise(at)]
        yield pa.RecordBatch.from_pydict({"i": pa.array(-1 - u[at[:-1]], "int32"), "bits": pa.array(packs, pa.binary())})

    found = by_vertex(blocks.filter("block = -1"), rows, "i int, bits binary").collect()  # as many as the core has vertices, compressed
    known = spark.sparkContext.broadcast([(r["i"], bytes(r["bits"])) for r in found])

    def matrix() -> np.ndarray:
        if key not in _matrix:
            _matrix.clear()
            made = np.zeros((n_core, -(-n_core // 64)), "uint64")
            for i, bits in known.value:
                row = np.frombuffer(zlib.decompress(bits), "uint64")
                made[i, : len(row)] = row
            _matrix[key] = made
        return _matrix[key]

    def count(_: np.ndarray, x: np.ndarray, at: np.ndarray) -> Iterator[pa.RecordBatch]:
        yield one_row(joined_pairs(x, at, matrix()))

    return by_vertex(blocks, count, "n long")


def triangles_by_core(pairs: DataFrame, edges_per_task: int | None = None) -> DataFrame:
    """(triangles) of the different undirected edges (pairs), see in_bytes."""
    ship(pairs.sparkSession)
    core = core_of(degrees_of(pairs), CORE)
    p, n_edges = 1, count_edges(pairs)
    while n_edges > (edges_per_task or EDGES_PER_TASK) * p * p and p < 64:
        p += 1
    blocks = split_at(pairs, core, p) if len(core) else None

    def part(i: int, j: int, k: int) -> DataFrame:
        def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            far, near = [], []
            for batch in batches:
                for data, block in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                    (far if block >= p * p else near).append(data)
            yield one_row(near_triangles(*opened(far, "int64"), *opened(near)) if far and near else 0)

        own = sorted({i * p + k, j * p + k, p * p + i * p + j})
        return blocks.filter(F.col("block").isin(own)).coalesce(1).mapInArrow(count, "n long")

    def edges(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for x in batch.column(0).to_pylist():
                a, b = np.frombuffer(x, "int64").reshape(2, -1)
                for i in range(0, len(a), 1 << 16):
                    yield pa.RecordBatch.from_pydict({"a": a[i : i + (1 << 16)], "b": b[i : i + (1 << 16)]})

    if blocks is None:  # too many vertices of the highest degree
        return triangles_by_colours(stored(pairs.mapInArrow(edges, "a long, b long")))
    parts = [part(i, j, k) for i, j in itertools.combinations_with_replacement(range(p), 2) for k in range(p)]
    outside = triangles_by_colours(stored(blocks.filter(F.col("block") >= p * p).select("data").mapInArrow(edges, "a long, b long")))
    return summed([*parts, outside.select(F.col("triangles").alias("n")), at_core(blocks.filter(F.col("block") < p * p), len(core))])
