"""Element-wise aggregates of array columns of a known length; partial sums combine before the shuffle."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def vector_sum(vectors: str | Column, dims: int) -> Column:
    """Sum of the arrays of a group, place by place; a missing place counts as nothing, one that all lack gives null."""
    column = F.col(vectors) if isinstance(vectors, str) else vectors
    return F.array(*[F.sum(F.get(column, F.lit(i))) for i in range(dims)])


def vector_max(vectors: str | Column, dims: int) -> Column:
    column = F.col(vectors) if isinstance(vectors, str) else vectors
    return F.array(*[F.max(F.get(column, F.lit(i))) for i in range(dims)])
