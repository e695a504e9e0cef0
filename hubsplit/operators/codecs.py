"""Compressed adjacency: gaps of sorted ids, their bytes of variable length, and bitmaps; each decodes to what it was."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..session import ship


def gaps(ids: Column) -> Column:
    """Sorted ids -> the first, then differences."""
    return F.transform(ids, lambda x, i: F.when(i == 0, x).otherwise(x - F.get(ids, i - 1)))


def gap_bytes(ids: Column) -> Column:
    """Bytes that the gaps take at seven bits a byte."""
    size = lambda x: F.greatest(F.lit(1), F.ceil(F.length(F.bin(x)) / 7).cast("int"))
    return F.aggregate(gaps(ids), F.lit(0).cast("long"), lambda s, x: s + size(x))


def _to_bytes(values: np.ndarray) -> bytes:
    left, out, more = np.diff(values.astype("uint64"), prepend=np.uint64(0)), [], np.ones(len(values), bool)
    for _ in range(10):
        low, left = (left & np.uint64(127)).astype("uint8"), left >> np.uint64(7)
        out.append(np.where(more, low | np.where(left > 0, 128, 0).astype("uint8"), 0))
        out.append(more.copy())
        more = more & (left > 0)
        if not more.any():
            break
    body, used = np.stack(out[::2], 1).astype("uint8"), np.stack(out[1::2], 1)
    return body[used].tobytes()


def _from_bytes(body: bytes) -> np.ndarray:
    b = np.frombuffer(body, "uint8")
    first = np.flatnonzero(np.append(True, b[:-1] < 128)) if len(b) else np.zeros(0, int)
    place = np.arange(len(b)) - np.repeat(first, np.diff(np.append(first, len(b))))
    parts = (b & 127).astype("uint64") << (7 * place).astype("uint64")
    return np.cumsum(np.add.reduceat(parts, first)).astype("int64") if len(b) else np.zeros(0, "int64")


def encode_block(rows: DataFrame, ids: str, codec: str = "delta") -> DataFrame:
    """rows with array column ``ids`` (sorted, not negative) as binary; plain: 8 bytes an id."""
    ship(rows.sparkSession)
    write = _to_bytes if codec == "delta" else (lambda v: v.astype("<i8").tobytes())

    @F.pandas_udf("binary")
    def encode(column: pd.Series) -> pd.Series:
        return column.map(lambda v: write(np.asarray(v, "int64")) if len(v) else b"")

    return rows.withColumn(ids, encode(ids))


def decode_block(rows: DataFrame, ids: str, codec: str = "delta") -> DataFrame:
    ship(rows.sparkSession)
    read = _from_bytes if codec == "delta" else (lambda b: np.frombuffer(b, "<i8"))

    @F.pandas_udf("array<long>")
    def decode(column: pd.Series) -> pd.Series:
        return column.map(read)

    return rows.withColumn(ids, decode(ids))


def bitmaps(edges: DataFrame) -> DataFrame:
    """(dst, bucket, n, bits): sources of each destination as bitmaps over buckets of 32,768 ids."""
    bits = F.bitmap_construct_agg(F.bitmap_bit_position("src"))
    return edges.groupBy("dst", F.bitmap_bucket_number("src").alias("bucket")).agg(bits.alias("bits")).select("dst", "bucket", F.bitmap_count("bits").alias("n"), "bits")


def bitmap_edges(rows: DataFrame) -> DataFrame:
    """bitmaps() back to (src, dst); ids from 0 upwards. Bucket 0 holds id 0 alone, bucket b the 32,768 ids from (b - 1) * 32768 + 1 on."""

    @F.pandas_udf("array<int>")
    def places(column: pd.Series) -> pd.Series:
        return column.map(lambda b: np.flatnonzero(np.unpackbits(np.frombuffer(b, "uint8"), bitorder="little")).astype("int32"))

    first = F.when(F.col("bucket") > 0, (F.col("bucket") - 1) * 32768 + 1).otherwise(0)
    return rows.select("dst", first.alias("first"), F.explode(places("bits")).alias("place")).select((F.col("first") + F.col("place")).cast("long").alias("src"), "dst")
