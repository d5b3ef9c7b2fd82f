"""Mixing sources to target weights along a time-varying curriculum, in DataFrame functions only.

Each source has a weight that changes linearly over training time t in [0, 1]. Its integral,
scaled to the source's target, is the cumulative token demand D(t). The documents of a source
stand in a fixed pseudo-random order; the one that begins at token offset c is due when D(t) = c,
so its position is the inverse of D at c. Documents of all sources, sorted by position, follow
the curriculum at every moment. A source whose target exceeds its size is gone through again
from the start, at offsets raised by its size.

Offsets are prefix sums in two levels: sums of hash buckets within a source, then running sums
within a bucket, so that no source, however large, is sorted in one task. Both ``mix`` and ``arrange``
end in a range sort by position.

Defined cases: null text has size 0 and is never taken; a null source comes last; ties in the
hash order are broken by id, size and text; repeated rows are placed one by one; an empty table gives an
empty result. Only the id, the text and the source are read; ``arrange`` hands on all columns.
"""

from __future__ import annotations

import math
from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from stackline.runtime import materialize, require_columns

# The weights that sources take in turn, the share of all sizes, the epochs at most.
WEIGHTS = (5, 2, 1)
SHARE = 1.5
EPOCHS = 2
#: Schedule per weight class: the factor on the weight at t = 0 and at t = 1.
RAMPS = ((1.5, 0.5), (1.0, 1.0), (0.5, 1.5))


def word_count(text: str = "text"):
    return F.coalesce(F.regexp_count(F.col(text), F.lit(r"[^\x20\x09-\x0D]+")), F.lit(0)).cast("long")


def sized(docs: DataFrame, id_col: str = "doc_id", also: Sequence[str] = ()) -> DataFrame:
    """``(doc_id, source, skey, size, ticket)``: skey is never null; the ticket is the place in the source's order."""
    return docs.select(
        F.col(id_col).alias("doc_id"), "source", F.coalesce(F.concat(F.lit("s"), "source"), F.lit("n")).alias("skey"),
        word_count().alias("size"),
        F.md5(F.coalesce(F.col(id_col).cast("string"), F.lit("-")).cast("binary")).alias("ticket"), *also,
    )


def targets(sizes: DataFrame, share: float = SHARE) -> DataFrame:
    """``(skey, source_size, cls, target)`` by water filling; one row per source.

    Sorted by cap over weight, the capped sources are a prefix: a source is capped when its fair
    part of what the earlier caps leave, at its weight among the rest, reaches its cap.
    """
    per = sizes.groupBy("source", "skey").agg(F.sum("size").alias("source_size"))
    by_name = Window.orderBy(F.col("source").asc_nulls_last())
    named = per.withColumn("cls", ((F.row_number().over(by_name) - 1) % len(WEIGHTS)).cast("int"))
    weight = F.element_at(F.array(*(F.lit(float(w)) for w in WEIGHTS)), F.col("cls") + 1)
    fill = named.select("*", weight.alias("weight"), (F.col("source_size") * float(EPOCHS)).alias("cap"))
    order = Window.orderBy(F.col("cap") / F.col("weight"), F.col("source").asc_nulls_last())
    before = order.rowsBetween(Window.unboundedPreceding, -1)
    onward = order.rowsBetween(Window.currentRow, Window.unboundedFollowing)
    every = Window.partitionBy()
    step = fill.select(
        "*", (F.sum("source_size").over(every) * share - F.coalesce(F.sum("cap").over(before), F.lit(0.0))).alias("left"),
        F.sum("weight").over(onward).alias("rest"),
    ).withColumn("level", F.col("left") / F.col("rest"))
    # The first source below its cap sets the level for itself and all after it.
    held = step.withColumn("open", F.col("cap") > F.col("level") * F.col("weight"))
    level = F.min_by("level", F.struct(F.col("cap") / F.col("weight"), F.col("source").isNull(), "source")).over(every)
    first = held.filter("open").select("source", "cap", "weight", "level").withColumn("lv", level).select("lv").limit(1)
    return (
        held.join(F.broadcast(first), how="left")
        .select(
            "skey", F.col("source_size").cast("long").alias("source_size"), "cls",
            F.when(F.col("lv").isNull(), F.col("cap")).otherwise(F.least("cap", F.col("lv") * F.col("weight"))).alias("target"),
        )
    )


def bucket_digits(rows: int) -> int:
    """Hexadecimal digits of the ticket that name a bucket: about as many buckets of a source as rows of a bucket."""
    return max(1, math.ceil(math.log(max(1, rows), 16) / 2))


def offsets(rows: DataFrame, sizes: DataFrame | None = None, digits: int | None = None, ties: Sequence[Column] = ()) -> DataFrame:
    """``rows`` with ``at``: the tokens of its source before each document; ``sizes`` are the same rows, narrow."""
    sizes = rows if sizes is None else sizes
    bucket = F.substring("ticket", 1, bucket_digits(sizes.count()) if digits is None else digits).alias("bucket")
    sums = sizes.groupBy("skey", bucket).agg(F.sum("size").alias("held"))
    upto = Window.partitionBy("skey").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    base = sums.select("skey", "bucket", F.coalesce(F.sum("held").over(upto), F.lit(0)).alias("base"))
    inner = Window.partitionBy("skey", "bucket").orderBy("ticket", "doc_id", "size", *ties).rowsBetween(Window.unboundedPreceding, -1)
    ran = rows.select("*", bucket).withColumn("ahead", F.coalesce(F.sum("size").over(inner), F.lit(0)))
    return (
        ran.join(base, ["skey", "bucket"])
        .withColumn("at", (F.col("base") + F.col("ahead")).cast("long")).drop("base", "ahead", "bucket")
    )


def position_of(done):
    """Time at which the share ``done`` of a source's target is consumed, for a linear weight a + (b - a) t.

    The integral a t + (b - a) t^2 / 2 over its value at 1, inverted in the form that also holds for a = b.
    """
    a = F.element_at(F.array(*(F.lit(x[0]) for x in RAMPS)), F.col("cls") + 1)
    b = F.element_at(F.array(*(F.lit(x[1]) for x in RAMPS)), F.col("cls") + 1)
    area = done * (a + b) / 2.0
    return 2.0 * area / (a + F.sqrt(a * a + 2.0 * (b - a) * area))


def _begins(epoch: int) -> Column:
    """Tokens of its source before a document when the source is gone through for the ``epoch``-th time."""
    return F.col("at") + epoch * F.col("source_size")


def mix(docs: DataFrame, id_col: str = "doc_id") -> DataFrame:
    """One row per document: size, its source's size and target, words taken, and the positions at which it
    is taken first and again (null if it is not). Rows are range-partitioned and sorted by the first position.
    """
    require_columns(docs, [id_col, "text", "source"])
    sizes = materialize(sized(docs, id_col), "sizes")
    placed = offsets(sizes).join(targets(sizes), "skey")
    whole = F.floor("target").cast("long")
    parts = [F.greatest(F.lit(0), F.least(F.col("size"), whole - _begins(e))) for e in range(EPOCHS)]
    places = [F.when(p > 0, F.round(position_of(_begins(e) / F.col("target")), 9)) for e, p in enumerate(parts)]
    rows = placed.select(
        "doc_id", "source", "size", "source_size", "target", "cls", "at", sum(parts[1:], parts[0]).cast("long").alias("taken"),
        places[0].alias("position"), places[1].alias("position_again"),
    )
    order = [F.col("position").asc_nulls_last(), F.col("doc_id").asc_nulls_last()]
    return rows.repartitionByRange(*order).sortWithinPartitions(*order)


def arrange(docs: DataFrame, id_col: str = "doc_id") -> DataFrame:
    """The mixed documents in training order, with their columns.

    A document comes once for each epoch in which it begins before the target, to the nearest
    whole document: the last one of a source is in if at least half of it is due. Rows are
    range-partitioned and sorted by position. Each row is placed where it stands, so ids need not be unique.
    """
    require_columns(docs, [id_col, "text", "source"])
    sizes = materialize(sized(docs, id_col), "sizes")
    digits = bucket_digits(sizes.count())
    wide = sized(docs.select(F.col(id_col).alias("__id"), "text", "source", F.struct("*").alias("__row")), "__id", ["__row"])
    placed = offsets(wide, sizes, digits, [F.xxhash64("__row.text")]).join(targets(sizes), "skey")
    due = [F.when((F.col("size") > 0) & (2 * (F.col("target") - _begins(e)) >= F.col("size")), F.lit(e)) for e in range(EPOCHS)]
    places = placed.select("__row", "doc_id", "at", "source_size", "target", "cls", F.explode(F.array_compact(F.array(*due))).alias("__epoch"))
    at = position_of((F.col("at") + F.col("__epoch") * F.col("source_size")) / F.col("target"))
    order = ["__position", "doc_id", "__epoch"]
    return places.withColumn("__position", at).repartitionByRange(*order).sortWithinPartitions(*order).select("__row.*")
