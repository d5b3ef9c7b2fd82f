"""Running aggregates over dense positions in two levels, and interval joins without nested loops.

Positions 0, 1, ... are cut into ranges of ``block``; each range is scanned in its own task, the
ranges' totals are scanned as a table of one row per range, and the two are added up. No window
is ever without a partition key over rows that grow with the data.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

BLOCK = 1 << 18

_COMBINE = {
    "sum": (F.sum, lambda a, b: F.coalesce(a, F.lit(0)) + F.coalesce(b, F.lit(0))),
    "max": (F.max, lambda a, b: F.greatest(a, b)),
    "xor": (F.bit_xor, lambda a, b: F.coalesce(a, F.lit(0)).bitwiseXOR(F.coalesce(b, F.lit(0)))),
}


def running(df: DataFrame, value: str, out: str, how: str = "sum", pos: str = "pos", by: str | None = None, block: int = BLOCK) -> DataFrame:
    """``df`` with ``out``: the aggregate of ``value`` over positions up to this one, within ``by``."""
    agg, combine = _COMBINE[how]
    keys = [by] if by else []
    b = F.floor(F.col(pos) / block)
    placed = df.withColumn("__b", b)
    local = agg(value).over(Window.partitionBy(*keys, "__b").orderBy(pos).rowsBetween(Window.unboundedPreceding, 0))
    totals = placed.groupBy(*keys, "__b").agg(agg(value).alias("__t"))
    before = Window.partitionBy(*keys).orderBy("__b").rowsBetween(Window.unboundedPreceding, -1)
    carry = totals.select(*keys, "__b", agg("__t").over(before).alias("__c"))
    return (
        placed.withColumn("__l", local).join(carry, [*keys, "__b"])
        .withColumn(out, combine(F.col("__l"), F.col("__c"))).drop("__b", "__l", "__c")
    )


def covering(points: DataFrame, intervals: DataFrame, at: str, low: str = "pos", high: str = "pop", bits: int = 40) -> DataFrame:
    """Pairs of points and intervals with low <= at < high, by dyadic pieces and an equi join.

    An interval is cut into at most two pieces per power of two, a point has one piece per level that
    occurs; a hot piece is one key of a join that can be split.
    """
    pieces = intervals.withColumn("__p", F.explode(_dyadic(F.col(low), F.col(high), bits)))
    # Levels that occur are few (at most ``bits``), so they come to the driver as a list.
    levels = [r[0] for r in pieces.select(F.col("__p.level")).distinct().collect()]
    if not levels:
        return points.join(intervals.limit(0), F.lit(False))
    keyed = points.withColumn("__k", F.explode(F.array(*(F.struct(F.lit(v).cast("int").alias("level"), F.shiftright(at, v).alias("slot")) for v in sorted(levels)))))
    return keyed.join(pieces, F.col("__k") == F.col("__p")).drop("__k", "__p")


def _dyadic(low: Column, high: Column, bits: int) -> Column:
    """Array of (level, slot): aligned power-of-two pieces that make up [low, high).

    From the left the piece at level v is taken when bit v of the moving low end is set and fits,
    from the right when bit v of the high end is set; both ends move inwards level by level.
    """
    start = F.struct(low.cast("long").alias("a"), high.cast("long").alias("b"), F.array().cast("array<struct<level:int,slot:bigint>>").alias("out"))

    def step(acc, level):
        v = level.cast("int")
        unit = F.shiftleft(F.lit(1).cast("long"), 0)
        live = acc["a"] < acc["b"]
        left = live & (acc["a"] % 2 == 1)
        a = F.when(left, acc["a"] + unit).otherwise(acc["a"])
        right = live & (a < acc["b"]) & (acc["b"] % 2 == 1)
        b = F.when(right, acc["b"] - unit).otherwise(acc["b"])
        piece = lambda slot: F.array(F.struct(v.alias("level"), slot.alias("slot")))
        none = F.array().cast("array<struct<level:int,slot:bigint>>")
        out = F.concat(acc["out"], F.when(left, piece(acc["a"])).otherwise(none), F.when(right, piece(b)).otherwise(none))
        return F.struct((F.floor(a / 2)).cast("long").alias("a"), (F.floor(b / 2)).cast("long").alias("b"), out.alias("out"))

    return F.aggregate(F.sequence(F.lit(0), F.lit(bits - 1)), start, step, lambda acc: acc["out"])
