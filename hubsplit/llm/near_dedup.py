"""SimHash near-duplicates found with pivot distance tables.

Fingerprints link when at most ``max_bits`` of 64 bits differ. Distinct fingerprints are routed to buckets
in which every linked pair meets: two that differ in at most 3 bits agree on one of 4 equal parts of their bits.
Inside a bucket the Hamming distances to fixed reference fingerprints form a pivot table; by the triangle inequality a
linked pair differs by at most ``max_bits`` in every coordinate, so pairs are discarded by their maximum coordinate
difference and only survivors are verified. A bucket above ``bucket_limit`` is split by the same rule on its
remaining bits (4 parts again, ``LEVELS`` levels, after which a bucket's fingerprints agree on 48 bits). A bucket reports a spanning forest of its links, never all pairs; links form
components by rounds of large-star and small-star contraction.

Defined results: null and word-less texts have fingerprint zero and link like any other; rows of one fingerprint
always share a component; a null doc_id takes part but never names a component unless no id is known; extra columns
and repeated rows do not matter.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import as_row, claim, cut, table

MAX_BITS = 3
PIVOTS = 16
BUCKET_LIMIT = 4096
SEED = 42
LEVELS = 5
_FULL = (1 << 64) - 1


def fingerprint(text: str | None, shingle: int = 3) -> int:
    """Unsigned 64-bit SimHash of the word shingles of a whole text."""
    words = (text or "").encode("utf-8", "surrogatepass").lower().split()
    n = len(words)
    if n == 0:
        return 0
    digest = xxhash.xxh64_intdigest
    line = b" ".join(words)
    if n < shingle:
        return digest(line, SEED)
    size = np.fromiter(map(len, words), np.int64, n)
    ends = np.cumsum(size + 1) - 1
    starts = (ends - size)[: n - shingle + 1].tolist()
    ends = ends[shingle - 1 :].tolist()
    ones, total = np.zeros(64, np.int64), len(starts)
    for at in range(0, total, 1 << 15):
        h = np.array([digest(line[a:b], SEED) for a, b in zip(starts[at : at + (1 << 15)], ends[at : at + (1 << 15)], strict=True)], "<u8")
        ones += np.unpackbits(h.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(2 * ones > total, bitorder="little").view("<u8")[0])


@F.pandas_udf(T.LongType())
def simhash(text: pd.Series) -> pd.Series:
    claim("near dedup")
    return pd.Series(np.array([fingerprint(t) for t in text], np.uint64).astype(np.int64), dtype="int64")


def reference_fingerprints(n: int = PIVOTS) -> np.ndarray:
    return np.array([xxhash.xxh64_intdigest(b"pivot %d" % i, SEED) for i in range(n)], np.uint64)


def link_forest(keys: np.ndarray, prints: np.ndarray, max_bits: int = MAX_BITS, pivots: int = PIVOTS) -> tuple[np.ndarray, np.ndarray]:
    """Spanning forest of the links inside each key. keys: bucket number of each row, ascending. Returns row numbers."""
    n = len(prints)
    distance = np.bitwise_count(prints[:, None] ^ reference_fingerprints(pivots)[None, :]).astype(np.int8)
    order = np.lexsort((distance[:, 0], keys))
    keys, prints, distance = keys[order], prints[order], distance[order]
    parent = np.arange(n)
    alive = np.arange(n)
    for lag in range(1, n):
        alive = alive[alive < n - lag]
        alive = alive[keys[alive] == keys[alive + lag]]
        alive = alive[distance[alive + lag, 0] - distance[alive, 0] <= max_bits]  # sorted: farther rows differ more
        if not len(alive):
            break
        left = alive[parent[alive] != parent[alive + lag]]
        for p in range(1, pivots):
            left = left[np.abs(distance[left + lag, p] - distance[left, p]) <= max_bits]
        left = left[np.bitwise_count(prints[left] ^ prints[left + lag]) <= max_bits]
        if len(left):
            for a, b in zip(left.tolist(), (left + lag).tolist(), strict=True):
                while parent[a] != a:
                    a = parent[a]
                while parent[b] != b:
                    b = parent[b]
                parent[max(a, b)] = min(a, b)
            while not np.array_equal(up := parent[parent], parent):
                parent = up
    linked = np.flatnonzero(parent != np.arange(n))
    return order[linked], order[parent[linked]]


def _bucket_links(max_bits: int, pivots: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Rows come sorted by bucket; whole buckets are worked off as soon as enough rows wait."""
        held_key, held_fp = np.empty(0, np.int64), np.empty(0, np.uint64)

        def links(key: np.ndarray, fp: np.ndarray) -> pa.RecordBatch:
            a, b = link_forest(key, fp, max_bits, pivots)
            return pa.RecordBatch.from_arrays([pa.array(fp[a].astype(np.int64)), pa.array(fp[b].astype(np.int64))], ["a", "b"])

        for batch in batches:
            held_key = np.concatenate([held_key, batch.column(0).to_numpy(zero_copy_only=False)])
            held_fp = np.concatenate([held_fp, batch.column(1).to_numpy(zero_copy_only=False).astype(np.uint64)])
            if len(held_key) >= 1 << 14 and held_key[0] != held_key[-1]:
                done = int(np.searchsorted(held_key, held_key[-1]))
                yield links(held_key[:done], held_fp[:done])
                held_key, held_fp = held_key[done:], held_fp[done:]
        if len(held_key):
            yield links(held_key, held_fp)

    return run


def fingerprint_links(prints: DataFrame, max_bits: int = MAX_BITS, pivots: int = PIVOTS, bucket_limit: int = BUCKET_LIMIT) -> DataFrame:
    """prints: distinct ``fp``. Returns links (a, b) that connect exactly what all pairs within ``max_bits`` would connect."""
    if not 0 <= max_bits <= 3:
        raise ValueError("the routing into 4 parts is exact up to 3 differing bits")
    waiting = prints.select("fp", F.col("fp").alias("rest"), F.lit(0).cast("long").alias("bucket"))
    ready, width = None, 64
    for level in range(LEVELS):
        part = width // 4
        mask = F.lit((1 << part) - 1).cast("long")
        keyed = waiting.withColumn("part", F.explode(F.array(*[F.lit(i) for i in range(4)])))
        low = F.expr(f"rest & (shiftleft(1L, part * {part}) - 1L)")
        high = F.expr(f"if((part + 1) * {part} = {width}, 0L, shiftrightunsigned(rest, (part + 1) * {part}) & {(1 << (width - part)) - 1}L)")
        keyed = keyed.select(
            "fp",
            F.xxhash64(F.lit(level), "bucket", "part", F.expr(f"shiftrightunsigned(rest, part * {part})").bitwiseAND(mask)).alias("bucket"),
            F.expr("part").alias("part"),
            low.alias("low"),
            high.alias("high"),
        ).withColumn("rest", F.expr(f"shiftleft(high, part * {part}) | low")).select("fp", "rest", "bucket")
        width -= part
        if level == LEVELS - 1:
            ready = keyed if ready is None else ready.unionByName(keyed)
            break
        crowded = cut(keyed.groupBy("bucket").count().filter(F.col("count") > bucket_limit).select("bucket"))
        if crowded.isEmpty():
            ready = keyed if ready is None else ready.unionByName(keyed)
            break
        fine = keyed.join(crowded, "bucket", "left_anti").select("fp", "rest", "bucket")
        ready = fine if ready is None else ready.unionByName(fine)
        waiting = keyed.join(crowded, "bucket", "left_semi").select("fp", "rest", "bucket")
    routed = ready.select("bucket", "fp").repartition("bucket").sortWithinPartitions("bucket")
    return routed.mapInArrow(_bucket_links(max_bits, pivots), "a long, b long")


def connected_components(links: DataFrame, max_rounds: int = 60) -> DataFrame:
    """(a, b) -> (node, root): root is the smallest node of the component. Logarithmic rounds of star contraction."""
    edges = cut(links.filter("a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct())
    state = None
    for _ in range(max_rounds):
        both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.min("v").alias("m")).withColumn("m", F.least("m", "u"))
        large = both.filter("v > u").join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(low, "u").filter("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
        edges = cut(small.unionByName(low.select("u", F.col("m").alias("v"))).distinct())
        now = edges.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if now == state:
            return edges.select(F.col("u").alias("node"), F.col("v").alias("root"))
        state = now
    raise RuntimeError("components did not settle")


def near_groups(docs: DataFrame, max_bits: int = MAX_BITS, pivots: int = PIVOTS, bucket_limit: int = BUCKET_LIMIT) -> DataFrame:
    """doc_id, fp, component_id for every row of ``docs``."""
    rows = cut(docs.select("doc_id", simhash("text").alias("fp")))
    prints = cut(rows.groupBy("fp").agg(F.min("doc_id").alias("first_id")))
    roots = connected_components(fingerprint_links(prints.select("fp"), max_bits, pivots, bucket_limit))
    placed = prints.join(roots, prints.fp == roots.node, "left").select("fp", "first_id", F.coalesce("root", "fp").alias("root"))
    named = placed.groupBy("root").agg(F.min("first_id").alias("component_id"))
    return rows.join(placed.join(named, "root").select("fp", "component_id"), "fp").select("doc_id", "fp", "component_id")


def drop_near_duplicates(docs: DataFrame, max_bits: int = MAX_BITS, pivots: int = PIVOTS, bucket_limit: int = BUCKET_LIMIT) -> DataFrame:
    """One document of each group stays: of smallest (doc_id, null last; text hash; fingerprint).

    Rows are matched back by id and text hash; only if rows tie in both is one of them picked with an extra pass.
    """
    text_hash = F.unhex(F.md5(F.coalesce("text", F.lit(""))))
    rows = cut(docs.select("doc_id", text_hash.alias("hash"), simhash("text").alias("fp")))
    key = F.struct(F.col("doc_id").isNull().alias("absent"), F.col("doc_id").alias("doc_id"), F.col("hash").alias("hash"), F.col("fp").alias("fp"))
    prints = cut(rows.groupBy("fp").agg(F.min(key).alias("best")))
    roots = connected_components(fingerprint_links(prints.select("fp"), max_bits, pivots, bucket_limit))
    placed = prints.join(roots, prints.fp == roots.node, "left").select("best", F.coalesce("root", "fp").alias("root"))
    best = placed.groupBy("root").agg(F.min("best").alias("b"))
    stay = cut(best.select(F.col("b.doc_id").alias("_id"), F.col("b.hash").alias("_hash")).distinct())
    same = F.col("doc_id").eqNullSafe(F.col("_id"))
    tied = cut(rows.join(stay, same & (F.col("hash") == F.col("_hash")), "left_semi").groupBy("doc_id", "hash").count().filter("count > 1").select(F.col("doc_id").alias("_id"), F.col("hash").alias("_hash")))
    marked = docs.select(as_row(docs), F.col("doc_id").alias("_doc"), text_hash.alias("_h"))
    on = F.col("_doc").eqNullSafe(F.col("_id")) & (F.col("_h") == F.col("_hash"))
    kept = marked.join(stay, on, "left_semi")
    if not tied.isEmpty():
        kept = kept.join(tied, on, "left_anti").unionByName(kept.join(tied, on, "left_semi").dropDuplicates(["_doc", "_h"]))
    return kept.select("row.*")


def op2_simhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = near_groups(table(spark, sf_dir, "documents", "doc_id", "text"))
    return found.select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")
