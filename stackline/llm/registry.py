"""The queries of this subpackage, one per operator, and their SQL where SQL can express them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from stackline.llm import byte_cnn, capture_index, exact_dedup, langid, mixing, packing, quality_rules, simhash, token_counts, wrapper
from stackline.llm.oracles import CAPTURE_SQL, EXACT_DEDUP_SQL, MIXING_SQL, QUALITY_SQL
from stackline.runtime import table

Query = Callable[[SparkSession, str], DataFrame]


def _documents(operator: Callable[[DataFrame], DataFrame]) -> Query:
    return lambda spark, sf_dir: operator(table(spark, sf_dir, "documents"))


def queries() -> dict[str, Query]:
    return {
        "op1_capture_index": lambda spark, sf_dir: capture_index.round_trip(table(spark, sf_dir, "pages")),
        "op2_quality_rules": _documents(quality_rules.judge),
        "op3_wrapper_extraction": lambda spark, sf_dir: wrapper.extract(table(spark, sf_dir, "pages")),
        "op4_segmented_langid": _documents(langid.learn_and_identify),
        "op5_exact_dedup": _documents(exact_dedup.decide),
        "op6_curriculum_mix": _documents(mixing.mix),
        "op7_simhash_vptree": _documents(simhash.components),
        "op8_byte_cnn": lambda spark, sf_dir: byte_cnn.learn_and_score(
            table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels")
        ),
        "op9_cost_packing": _documents(packing.pack_documents),
        "op10_token_counts": _documents(token_counts.count_tokens),
    }


def oracle_sql() -> dict[str, str]:
    return {
        "op1_capture_index": CAPTURE_SQL,
        "op2_quality_rules": QUALITY_SQL,
        "op5_exact_dedup": EXACT_DEDUP_SQL,
        "op6_curriculum_mix": MIXING_SQL,
    }
