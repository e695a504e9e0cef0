"""Edge lists as text: one edge a line, comments skipped."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession


def read_edge_list(spark: SparkSession, path: str, sep: str = "\t", comment: str = "#", schema: str = "src long, dst long") -> DataFrame:
    return spark.read.csv(path, schema=schema, sep=sep, comment=comment)


def write_edge_list(edges: DataFrame, path: str, sep: str = "\t") -> None:
    edges.write.csv(path, sep=sep, mode="overwrite")
