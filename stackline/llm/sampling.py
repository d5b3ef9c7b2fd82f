"""Bounded, repeatable samples of labelled rows."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

_SPACE = 1 << 30


def least_hash_sample(rows: DataFrame, by: str, most: int) -> DataFrame:
    """The ``most`` rows of least ``xxhash64(id)`` of each group of ``rows(id, by)``, the same on every run.

    Group sizes are counted first, and rows whose hash is beyond twice the share that is wanted (and a
    margin) are dropped where they are read, so the ranking sees some ``2 x most`` rows of a group,
    however large it is. The margin makes a shortfall as good as impossible (16 standard deviations).
    The sizes are broadcast: one row per language or label, of which the model holds a part each anyway.
    """
    sized = rows.groupBy(by).agg(F.count(F.lit(1)).alias("__size"))
    ticket = F.pmod(F.xxhash64("id"), F.lit(_SPACE))
    wanted = F.ceil((2.0 * most + 16.0 * F.sqrt(F.lit(float(most)))) / F.col("__size") * _SPACE)
    near = rows.withColumn("__ticket", ticket).join(F.broadcast(sized), by).filter(F.col("__ticket") < wanted)
    order = Window.partitionBy(by).orderBy("__ticket", "id")
    return near.withColumn("__k", F.row_number().over(order)).filter(F.col("__k") <= most).drop("__k", "__ticket", "__size")
