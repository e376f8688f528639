"""A corpus pipeline of five of the training-data operators.

Stages take (spark, docs, sf_dir) and return the documents they keep; the last one returns
the documents of the mix with the copies and words that it takes of each.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from gridsqueeze.llm import latent_decontam, mixing, nbsvm, tensor_minhash, weak_rules
from gridsqueeze.llm.common import read, written

#: Score below which the classifier's stage rejects a document: what the operator predicts to be bad.
REJECT_BELOW = nbsvm.THRESHOLD


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the weakly supervised rules keep."""
    return weak_rules.kept_rows(docs)


def quality_classifier(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier doesn't reject. It learns from the labelled rows of all documents, not of those the rules left."""
    model = nbsvm.train(read(spark, sf_dir, "documents", "doc_id", "text"), read(spark, sf_dir, "labels", "doc_id", "quality"))
    return nbsvm.accepted(docs, model, REJECT_BELOW)


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near duplicates: shingles of five words, similarity 0.8 or more."""
    return tensor_minhash.deduplicated(docs, width=5, threshold=80)


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without benchmark items."""
    return latent_decontam.clean(docs, read(spark, sf_dir, "benchmark", "item_id", "text"))


def source_mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The documents of the mix, with mix_copies and mix_taken."""
    return mixing.mixed(docs)


STAGES = [
    ("quality_rules", quality_rules),
    ("quality_classifier", quality_classifier),
    ("near_dedup", near_dedup),
    ("decontamination", decontamination),
    ("source_mix", source_mix),
]

#: Trained models, hashes and dynamic programming: SQL can't state these stages; tests/llm compares them with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The stages one after another over documents, each read back from a table in the shared folder."""
    docs = read(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = written(stage(spark, docs, sf_dir), f"stage-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
