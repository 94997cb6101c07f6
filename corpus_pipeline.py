"""A training corpus from `documents`: quality rules, classifier, near-duplicates, mixing, packing.

Each stage takes (spark, docs, sf_dir), works on all that its predecessor kept, and is written as Parquet and read
again as the next one's docs. All but the last return the columns of docs, whatever others these have. Empty tables stay empty in every
stage. `ballast.llm.common.release` deletes the stages' tables with the other intermediate ones.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ballast.llm import minhash_dedup, mixing, packing, quality_model, quality_rules
from ballast.llm.common import ident, made, table, work_dir


def quality_rules_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rejects what fails the rules: null, empty and short texts among it. Repeated rows each get their own verdict, which is the same."""
    judged = quality_rules.judge(docs)
    return judged.filter("kept").select(*[F.col("row." + ident(c)) for c in docs.columns])


def quality_classifier_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Learns from all labelled documents of the corpus, those that the rules have removed too, and keeps scores from the threshold on.

    Rows with null ids or labels teach nothing; a null text has the score of the bias; without labels of both classes one score holds for all."""
    fit = quality_model.Fit()
    model = quality_model.train(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"), fit)
    scored = quality_model.scored(docs, model)
    return scored.filter(F.col("score") >= fit.threshold).select(*[F.col("row." + ident(c)) for c in docs.columns])


def near_duplicates_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group stays, the smallest doc_id; all its rows if that id repeats. Null ids and texts without words stay."""
    return minhash_dedup.without_copies(docs)


def mixing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each document as often as the mix takes it, 0 to 3 times. Null is a source of its own; texts without words have size 0, and a source
    of such texts only is taken once each. Equal rows are taken independently."""
    return mixing.mixed(docs)


def packing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """A row a piece. A null text is the end id alone; repeated rows, as the mix makes them, are documents of their own."""
    return packing.packed_columns(docs.select("doc_id", "text", "source"), keep=["doc_id", "source"])


STAGES = [
    ("quality rules", quality_rules_stage),
    ("quality classifier", quality_classifier_stage),
    ("near-duplicates", near_duplicates_stage),
    ("mixing", mixing_stage),
    ("packing", packing_stage),
]

#: The classifier and the search for near-duplicates have no form in SQL; tests/llm hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    folder = made(f"{work_dir(spark)}/pipeline-{uuid.uuid4().hex}")
    for k, (_, stage) in enumerate(STAGES):
        out = stage(spark, docs, sf_dir)
        out.write.parquet(f"{folder}/{k}")
        docs = spark.read.schema(out.schema).parquet(f"{folder}/{k}")
    return docs
