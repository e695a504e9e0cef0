"""Exact duplicates with a heavy-hitter split.

Per-partition Misra-Gries summaries find digests that may be frequent, a second exact pass verifies them and fixes
their winners, and the at most ``counters`` winners are broadcast, so rows of a hot digest are settled where they lie.
Every other digest holds at most 2 * rows / (counters + 1) rows and takes the ordinary shuffle.

Defined results: null text counts as empty (empty texts equal each other and texts of white space only); ties in
length go to the smaller doc_id, a null doc_id loses against any other; rows that tie in everything are told
apart by their position, so exactly one row of each group is kept; other columns never matter.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import as_row, claim, cut, table

COUNTERS = 1024


@F.pandas_udf(T.BinaryType())
def normalised_digest(text: pd.Series) -> pd.Series:
    claim("exact dedup")
    return pd.Series([hashlib.sha256(b"".join((t or "").encode("utf-8", "surrogatepass").split())).digest() for t in text], dtype=object)


def misra_gries(keys, counters: int, summary: dict | None = None) -> dict:
    """Classic summary: every key with more than n / (counters + 1) of n occurrences stays in it."""
    summary = {} if summary is None else summary
    for key in keys:
        if key in summary:
            summary[key] += 1
        elif len(summary) < counters:
            summary[key] = 1
        else:
            summary = {k: v - 1 for k, v in summary.items() if v > 1}
    return summary


def frequent_candidates(digests: DataFrame, counters: int) -> DataFrame:
    """At most ``counters`` digests, all of over 2 * rows / (counters + 1) rows among them.

    The summaries' counts of a digest add up to its rows less rows / (counters + 1) at most, and all counts add up to the rows at most; so
    asking for a sum above rows / (counters + 1) loses none of those, and no more than ``counters`` can have one.
    """

    def summarise(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        summary: dict = {}
        for batch in batches:
            summary = misra_gries(batch.column(0).to_pylist(), counters, summary)
        if summary:
            yield pa.RecordBatch.from_arrays([pa.array(list(summary), pa.binary()), pa.array(list(summary.values()), pa.int64())], ["digest", "seen"])

    found = digests.mapInArrow(summarise, "digest binary, seen long").groupBy("digest").agg(F.sum("seen").alias("seen"))
    return found.filter(F.col("seen") * (counters + 1) > digests.count()).select("digest")


def best(n: str = "n_points", doc: str = "doc_id", row: str = "row_id"):
    """Sort key of the row that stays: longest, then smallest id (null last), then position."""
    return F.struct((-F.col(n)).alias("n"), F.col(doc).isNull().alias("absent"), F.col(doc).alias("doc_id"), F.col(row).alias("row_id"))


def digest_rows(docs: DataFrame) -> DataFrame:
    """One short row per document, cut from the lineage as four later passes read it."""
    text = F.coalesce("text", F.lit(""))
    return cut(docs.select("doc_id", F.length(text).alias("n_points"), normalised_digest(text).alias("digest"), F.monotonically_increasing_id().alias("row_id")))


def group_rows(rows: DataFrame, counters: int = COUNTERS) -> DataFrame:
    """rows: doc_id, n_points, digest, row_id -> the same with keep_id, keep_row, group_size."""
    candidates = F.broadcast(frequent_candidates(rows.select("digest"), counters))
    winners = cut(
        rows.join(candidates, "digest", "left_semi")
        .groupBy("digest")
        .agg(F.count(F.lit(1)).alias("group_size"), F.min(best()).alias("w"))
        .filter("group_size > 1")
        .select("digest", "group_size", F.col("w.doc_id").alias("keep_id"), F.col("w.row_id").alias("keep_row"))
    )  # at most ``counters`` rows by construction
    hot = rows.join(F.broadcast(winners), "digest")
    rest = rows.join(F.broadcast(winners.select("digest")), "digest", "left_anti")
    whole = Window.partitionBy("digest")
    rest = rest.withColumn("group_size", F.count(F.lit(1)).over(whole)).withColumn("w", F.min(best()).over(whole))
    rest = rest.withColumn("keep_id", F.col("w.doc_id")).withColumn("keep_row", F.col("w.row_id"))
    names = ["doc_id", "n_points", "digest", "row_id", "keep_id", "keep_row", "group_size"]
    return hot.select(*names).unionByName(rest.select(*names))


def exact_groups(docs: DataFrame, counters: int = COUNTERS) -> DataFrame:
    grouped = group_rows(digest_rows(docs), counters)
    return grouped.select("doc_id", "keep_id", "group_size", (F.col("row_id") == F.col("keep_row")).alias("kept"), F.lower(F.hex("digest")).alias("text_sha256"))


def drop_exact_duplicates(docs: DataFrame, counters: int = COUNTERS) -> DataFrame:
    """The documents that stay, with all their columns.

    Rows are matched back by (digest, doc_id); only if rows of one id tie completely is one of them picked with an extra pass.
    """
    kept = group_rows(digest_rows(docs), counters)
    keys = cut(kept.filter("row_id = keep_row").select(F.col("digest").alias("_digest"), F.col("doc_id").alias("_doc_id"), F.col("n_points").alias("_n")))
    tied = cut(
        kept.join(keys.select("_digest"), F.col("digest") == F.col("_digest"), "left_semi")
        .filter("doc_id <=> keep_id and group_size > 1")
        .groupBy("digest", "n_points")
        .count()
        .filter("count > 1")
        .select(F.col("digest").alias("_digest"))
        .distinct()
    )
    text = F.coalesce("text", F.lit(""))
    marked = docs.select(as_row(docs), F.col("doc_id").alias("_id"), normalised_digest(text).alias("_d"), F.length(text).alias("_l"))
    stay = marked.join(keys, (F.col("_d") == F.col("_digest")) & F.col("_id").eqNullSafe(F.col("_doc_id")) & (F.col("_l") == F.col("_n")), "left_semi")
    if not tied.isEmpty():
        single = stay.join(tied, F.col("_d") == F.col("_digest"), "left_anti")
        stay = single.unionByName(stay.join(tied, F.col("_d") == F.col("_digest"), "left_semi").dropDuplicates(["_d"]))
    return stay.select("row.*")


def op10_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_groups(table(spark, sf_dir, "documents", "doc_id", "text"))


SQL = r"""
WITH t AS (
  SELECT doc_id, length(coalesce(text, '')) AS n, regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]', '', 'g') AS norm FROM documents
)
SELECT doc_id,
       first_value(doc_id) OVER w AS keep_id,
       count(*) OVER (PARTITION BY norm) AS group_size,
       row_number() OVER w = 1 AS kept,
       sha256(norm) AS text_sha256
FROM t WINDOW w AS (PARTITION BY norm ORDER BY n DESC, doc_id ASC NULLS LAST)
"""
