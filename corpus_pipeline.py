"""The corpus pipeline: quality rules, exact and near duplicates, the mixture, and packing.

Each stage takes the previous one's rows and calls one operator of ``stackline.llm``; all but the
last return the columns of ``documents``, extra ones included, whatever their names. Between stages the rows
are written to the shared folder.

Defined cases, stage by stage: a null or blank text fails the base rule and goes; a null lang or source is a group
of its own; of equal texts the row with the largest id stays (a null id is below every other), of repeated rows one;
of near copies the one with the least id stays, of rows that repeat that id one, and rows of null id stay if their
group has no other; the mixture places each row by itself and repeats or leaves out whole documents, so rows, not
ids, are what packing sees; an empty table gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from stackline.llm import exact_dedup, mixing, packing, quality_rules, simhash
from stackline.llm import near_copies as runs_alike
from stackline.runtime import materialize, table


def rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that pass the adaptive quality rules."""
    return quality_rules.reject_low_quality(docs)


def copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row of each group of equal texts."""
    return exact_dedup.drop_exact_copies(docs)


def near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group linked by pairs that share four fifths of their runs of five words.

    Fingerprints and their trees find the candidates, an exact comparison decides; see ``stackline.llm.near_copies``.
    """
    return simhash.keep_one_of_each(docs, grouped=runs_alike.components)


def mixture(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents in curriculum order, repeated or left out as the targets say."""
    return mixing.arrange(docs)


def sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of documents in packed sequences."""
    return packing.pack_documents(docs)


STAGES = [
    ("quality rules", rules),
    ("exact dedup", copies),
    ("simhash near-dedup", near_copies),
    ("mixing", mixture),
    ("packing", sequences),
]

#: Fingerprints and tokens are beyond SQL; tests hold run() against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for k, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k < len(STAGES) - 1:
            docs = materialize(docs, f"stage{k}")
    return docs
