"""What the planner makes of the operators: pruned scans, no Python where none is allowed, bounded broadcasts."""

import re

from stackline.llm import exact_dedup, mixing, quality_rules, token_counts
from stackline.runtime import table

SF = "/root/testdata/sf0.001"


def plan_of(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_mixing_has_no_python(spark):
    docs = table(spark, SF, "documents")
    for df in (mixing.sized(docs), mixing.mix(docs), mixing.arrange(docs)):
        assert not re.search("Python|Pandas|Arrow", plan_of(df))


def test_scans_read_only_what_is_needed(spark):
    docs = table(spark, SF, "documents")
    read = lambda df: set(re.findall(r"ReadSchema: struct<([^>]*)>", df._jdf.queryExecution().toString()))
    assert read(mixing.sized(docs)) == {"doc_id:bigint,text:string,source:string"}
    assert read(token_counts.count_tokens(docs)) == {"doc_id:bigint,text:string"}
    assert read(quality_rules.measured(docs.select("doc_id", "text"), ["doc_id"])) == {"doc_id:bigint,text:string"}


def test_copies_are_combined_before_the_first_exchange(spark):
    from pyspark.sql import functions as F

    docs = table(spark, SF, "documents").select(F.col("doc_id").alias("id"), "text", exact_dedup.sha256_hex(F.col("text")).alias("digest"))
    plan = plan_of(exact_dedup.winners(docs))
    first = plan.rindex("Exchange hashpartitioning")  # the lowest in the tree is the first to run
    assert "HashAggregate" in plan[first:] or "SortAggregate" in plan[first:]
