"""Token counts from an exact length histogram.

Documents are encoded once and aggregated by (lang, encoded length); everything else is read off the histogram,
whose size is the number of different lengths, not of documents. With suffix sums one row answers, for the context limit
equal to its length: documents at or above it, their tokens, the total when every document is truncated there, and
the share of documents up to it (quantiles).

Defined results: null and empty texts have 0 tokens; a null lang is a group of its own; repeated rows count each;
an empty table gives no row. lang '*' stands for all languages together.
"""

from __future__ import annotations

import base64
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import claim, table
from .packing import vocabulary_path

VOCABULARY = "byte_bpe_50k.tiktoken"
_encodings: dict = {}


def encoding(path: str):
    if path not in _encodings:
        from hubsplit import _tokenizer_assets
        import tiktoken

        with open(path, "rb") as f:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
        _encodings[path] = tiktoken.Encoding("hubsplit", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
    return _encodings[path]


def length_histogram(docs: DataFrame, vocabulary: str | None = None) -> DataFrame:
    """(lang, n_tokens, n_docs), exact."""
    path = vocabulary or vocabulary_path(VOCABULARY)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        claim("token counts", _encodings.clear)
        tokens = encoding(path)
        for batch in batches:
            sizes = [len(tokens.encode_ordinary(t)) if t else 0 for t in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(sizes, pa.int64())], ["lang", "n_tokens"])

    encoded = docs.select(F.col("lang").cast("string").alias("lang"), "text").mapInArrow(run, "lang string, n_tokens long")
    return encoded.groupBy("lang", "n_tokens").agg(F.count(F.lit(1)).alias("n_docs"))


def suffix_answers(histogram: DataFrame) -> DataFrame:
    """Adds the rows of all languages ('*') and the suffix sums; windows run over histogram rows only."""
    every = histogram.groupBy("n_tokens").agg(F.sum("n_docs").alias("n_docs")).select(F.lit("*").alias("lang"), "n_tokens", "n_docs")
    both = histogram.select("lang", "n_tokens", "n_docs").unionByName(every)
    below = Window.partitionBy("lang").orderBy("n_tokens").rowsBetween(Window.unboundedPreceding, 0)
    group = Window.partitionBy("lang")
    tokens = F.col("n_tokens") * F.col("n_docs")
    out = both.withColumn("_docs_to", F.sum("n_docs").over(below)).withColumn("_tokens_to", F.sum(tokens).over(below))
    out = out.withColumn("_docs", F.sum("n_docs").over(group)).withColumn("_tokens", F.sum(tokens).over(group))
    over = F.col("_docs") - F.col("_docs_to")
    return out.select(
        "lang",
        "n_tokens",
        "n_docs",
        (over + F.col("n_docs")).alias("docs_from"),
        (F.col("_tokens") - F.col("_tokens_to") + tokens).alias("tokens_from"),
        (F.col("_tokens_to") + over * F.col("n_tokens")).alias("truncated_total"),
        (F.col("_docs_to") / F.col("_docs")).alias("share_up_to"),
        F.col("_tokens").alias("total_tokens"),
    )


def truncated_total(answers: DataFrame, limit: int) -> DataFrame:
    """(lang, tokens) when each document keeps at most ``limit`` tokens, for any limit between the lengths, too."""
    return answers.groupBy("lang").agg(
        (F.sum(F.when(F.col("n_tokens") <= limit, F.col("n_tokens") * F.col("n_docs")).otherwise(0)) + limit * F.sum(F.when(F.col("n_tokens") > limit, F.col("n_docs")).otherwise(0))).alias("tokens")
    )


def quantiles(answers: DataFrame, shares: list[float]) -> DataFrame:
    """(lang, share, n_tokens): the least length that at least this share of documents doesn't exceed."""
    picks = F.explode(F.array(*[F.lit(float(s)) for s in shares])).alias("share")
    return answers.select("lang", "n_tokens", "share_up_to", picks).filter("share_up_to >= share").groupBy("lang", "share").agg(F.min("n_tokens").alias("n_tokens"))


def op5_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffix_answers(length_histogram(table(spark, sf_dir, "documents", "lang", "text")))
