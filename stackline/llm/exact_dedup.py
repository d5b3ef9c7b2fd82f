"""Exact deduplication by skew-safe combining: within a task, per salted digest, then per digest.

Every combining stage groups by digest *and* whole text, so two texts that share a digest are
never merged. A group of copies that fills a third of the table shrinks to one row per task
before the first exchange and to ``salts`` rows before the second. What comes back to the
documents is one narrow row per digest; only digests that stand for several texts (none, with
SHA-256) carry their texts along.

Defined cases: a null text counts as empty; the row with the largest id stays (a null id is below
every other); of rows that repeat both id and text exactly one stays; an empty table gives an
empty result. Columns besides id and text are not read, and ``drop_exact_copies`` returns the
input's columns unchanged.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from stackline.llm.joins import spread_join
from stackline.runtime import materialize, require_columns

SALTS = 16


def sha256_hex(text: Column) -> Column:
    return F.sha2(text.cast("binary"), 256)


def winners(texts: DataFrame, salts: int = SALTS) -> DataFrame:
    """From ``(id, digest, text)``: ``(digest, shared, keep, size)``; shared is the text where a digest has several."""
    salted = (
        texts.groupBy("digest", "text", (F.spark_partition_id() % salts).alias("salt"))
        .agg(F.max("id").alias("keep"), F.count(F.lit(1)).alias("size"))
    )
    merged = (
        salted.repartition("digest").groupBy("digest", "text")
        .agg(F.max("keep").alias("keep"), F.sum("size").alias("size"))
    )
    alike = Window.partitionBy("digest")
    return merged.select(
        "digest", F.when(F.count(F.lit(1)).over(alike) > 1, F.col("text")).alias("shared"), "keep", "size"
    )


def _found(docs: DataFrame, id_col: str, digest: Callable[[Column], Column]) -> tuple[DataFrame, bool]:
    text = F.coalesce(F.col("text"), F.lit(""))
    won = materialize(winners(docs.select(F.col(id_col).alias("id"), text.alias("text"), digest(text).alias("digest"))), "winners")
    return won, not won.filter("shared is not null").isEmpty()


def decide(docs: DataFrame, id_col: str = "doc_id", digest: Callable[[Column], Column] = sha256_hex) -> DataFrame:
    """One row per document: ``doc_id, keep_id, group_size, kept, text_sha256``."""
    require_columns(docs, [id_col, "text"])
    won, clash = _found(docs, id_col, digest)
    text = F.coalesce(F.col("text"), F.lit(""))
    rows = docs.select(
        F.col(id_col).alias("doc_id"), digest(text).alias("digest"), sha256_hex(text).alias("text_sha256"),
        *([text.alias("text")] if clash else []),
    )
    # A group of copies that fills a third of the table is one digest: its rows are dealt over many tasks.
    one = won.filter("shared is null").select("digest", "keep", "size", F.col("size").alias("rows"))
    joined = spread_join(rows, one, "digest", "rows", by="doc_id")
    if clash:
        other = rows.join(won.filter("shared is not null"), "digest").filter("text = shared")
        joined = joined.unionByName(other.drop("shared"))
    same = Window.partitionBy("text_sha256", "doc_id").orderBy("digest")
    return joined.select(
        "doc_id", F.col("keep").alias("keep_id"), F.col("size").alias("group_size"),
        (F.col("doc_id").eqNullSafe(F.col("keep")) & (F.row_number().over(same) == 1)).alias("kept"), "text_sha256",
    )


def drop_exact_copies(docs: DataFrame, id_col: str = "doc_id") -> DataFrame:
    """The rows that stay, with their columns. Texts meet their winners without a second sort of all columns."""
    require_columns(docs, [id_col, "text"])
    won, clash = _found(docs, id_col, sha256_hex)
    text = F.coalesce(F.col("text"), F.lit(""))
    rows = docs.select(F.struct("*").alias("__row"), sha256_hex(text).alias("__digest"))
    row_id, row_text = F.col(f"__row.{id_col}"), F.coalesce(F.col("__row.text"), F.lit(""))
    held = won.select(F.col("digest").alias("__digest"), "keep", "shared")
    # Only a row whose id is the winner's can stay, so the join key holds both and no group is hot.
    left = rows.withColumn("__id", F.coalesce(row_id.cast("string"), F.lit("-")))
    right = held.withColumn("__id", F.coalesce(F.col("keep").cast("string"), F.lit("-")))
    stay = left.join(right, ["__digest", "__id"])
    if clash:
        stay = stay.filter(F.col("shared").isNull() | (F.col("shared") == row_text))
    repeated = (
        docs.select(F.col(id_col).alias("id"), sha256_hex(text).alias("digest"))
        .groupBy("id", "digest").count().filter("count > 1")
    )
    if not repeated.isEmpty():
        one = Window.partitionBy("__digest", "__id").orderBy("__digest")
        stay = stay.withColumn("__n", F.row_number().over(one)).filter("__n = 1")
    return stay.select("__row.*")
