"""Five-stage cleaning of a training corpus; every stage reads what the one before it wrote.

toxicity -> exact duplicates -> near-duplicates -> benchmark contamination -> packing. All stages but the last return
the columns of documents; each works on all rows of its input and its decisions take effect. The classifier learns from
the labels that no evaluation holds out.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from hubsplit.llm import decontamination, exact_dedup, near_dedup, packing, toxicity
from hubsplit.llm.common import checkpoint_folder, held_out, table
from hubsplit.session import ship


def reject_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    ship(spark)
    labels = table(spark, sf_dir, "labels", "doc_id", "toxic").filter(~held_out(F.col("doc_id"), 4))
    return toxicity.drop_toxic(docs, labels)


def drop_exact(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    ship(spark)
    return exact_dedup.drop_exact_duplicates(docs)


def drop_near(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    ship(spark)
    return near_dedup.drop_near_duplicates(docs)


def decontaminate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return decontamination.drop_contaminated(docs, table(spark, sf_dir, "benchmark", "item_id", "text"))


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    ship(spark)
    return packing.pack(docs)


STAGES = [
    ("toxicity", reject_toxic),
    ("exact dedup", drop_exact),
    ("simhash near-dedup", drop_near),
    ("benchmark decontamination", decontaminate),
    ("packing", pack),
]

#: The classifier, SimHash and the tokenizer can't be said in SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Applies the stages to documents; results between them are written below the shared checkpoint folder."""
    docs = table(spark, sf_dir, "documents")
    folder = f"{checkpoint_folder(spark)}/pipeline-{uuid.uuid4().hex}"
    for number, (_, stage) in enumerate(STAGES[:-1]):
        stage(spark, docs, sf_dir).write.parquet(f"{folder}/{number}")
        docs = spark.read.parquet(f"{folder}/{number}")
    return STAGES[-1][1](spark, docs, sf_dir)
