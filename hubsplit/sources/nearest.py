"""Nearest-neighbour graph of the embeddings: exact, for a stated set of queries against all rows, in blocks.

Vectors are rounded to thousandths, so scores are whole numbers and ties are exact (smaller id first). Blocks of queries
meet chunks of rows in tasks of bounded size; a task keeps the k best of each of its queries, and those are merged. Null
vectors have no neighbours.
"""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

QUERIES, ROWS = 1024, 16384
SCALE = 1000
EDGES = "src long, dst long, score long"


def knn_edges(vectors: DataFrame, k: int = 10, every: int = 20) -> DataFrame:
    """(src, dst, score) for (vec_id, embedding): the k greatest dot products of each vec_id divisible by ``every``."""
    whole = vectors.filter("embedding is not null").select(F.col("vec_id").alias("id"), F.transform("embedding", lambda x: F.rint(x.cast("double") * SCALE).cast("long")).alias("v"))
    n = whole.count()
    blocks, chunks = math.ceil(max(n, 1) / every / QUERIES), math.ceil(max(n, 1) / ROWS)
    deal = lambda salt, parts: F.pmod(F.xxhash64("id", F.lit(salt)), F.lit(parts)).cast("int")
    rows = whole.withColumn("chunk", deal(1, chunks)).withColumn("block", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))))
    queries = whole.filter(F.col("id") % every == 0).withColumn("block", deal(2, blocks)).withColumn("chunk", F.explode(F.sequence(F.lit(0), F.lit(chunks - 1))))

    def best(q: pd.DataFrame, r: pd.DataFrame) -> pd.DataFrame:
        if not len(q) or not len(r):
            return pd.DataFrame({c: pd.Series(dtype="int64") for c in ("src", "dst", "score")})
        r = r.sort_values("id")
        ids, matrix = r["id"].to_numpy(), np.stack(r["v"].to_numpy()).astype("float64")  # exact: whole numbers far below 2^53
        out = []
        for src, vec in zip(q["id"], q["v"], strict=True):
            score = matrix @ vec
            top = np.argsort(-np.where(ids == src, -np.inf, score), kind="stable")[:k]
            top = top[ids[top] != src]
            out.append(pd.DataFrame({"src": src, "dst": ids[top], "score": score[top].astype("int64")}))
        return pd.concat(out)

    partial = queries.groupBy("block", "chunk").cogroup(rows.groupBy("block", "chunk")).applyInPandas(best, EDGES)
    order = Window.partitionBy("src").orderBy(F.desc("score"), "dst")
    return partial.withColumn("_r", F.row_number().over(order)).filter(F.col("_r") <= k).drop("_r")
