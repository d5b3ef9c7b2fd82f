"""Joins of many rows with one row per key, where a key may hold a third of all rows."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: A key is hot above this part of all rows, so there are at most as many hot keys.
HOT_PART = 256
SALTS = 64
#: Bytes up to which the side is broadcast whole, after its size has been measured.
SMALL = 8 << 20


def spread_join(rows: DataFrame, side: DataFrame, key: str, weight: str, by: str, how: str = "inner") -> DataFrame:
    """``rows`` joined with ``side`` (one row per ``key``, ``weight`` rows each) on ``key``; ``weight`` goes.

    A side of at most ``SMALL`` bytes, measured, is broadcast. Otherwise rows of a hot key are dealt over ``SALTS`` tasks by the hash of their column ``by``; the side's row of that key is
    repeated as often. The table of hot keys is broadcast: by its definition it has at most ``HOT_PART`` rows.
    """
    text = [F.octet_length(f.name) for f in side.schema if f.dataType.simpleString() in ("string", "binary")]
    wide = sum((F.coalesce(t, F.lit(0)) for t in text), F.lit(16 * len(side.columns)))
    total, held = side.agg(F.sum(weight), F.sum(wide)).first()
    if (held or 0) <= SMALL:
        return rows.join(F.broadcast(side.drop(weight)), key, how)
    hot = [r[0] for r in side.filter(F.col(weight) * HOT_PART > total).select(key).collect()] if total else []
    narrow = side.drop(weight)
    if not hot:
        return rows.join(narrow, key, how)
    kind = side.schema[key].dataType
    is_hot = F.broadcast(side.sparkSession.createDataFrame([(h,) for h in hot], f"{key} {kind.simpleString()}").withColumn("__hot", F.lit(True)))
    salt = F.when(F.col("__hot"), F.pmod(F.xxhash64(by), F.lit(SALTS))).otherwise(F.lit(0)).cast("int").alias("__salt")
    salts = F.when(F.col("__hot"), F.sequence(F.lit(0), F.lit(SALTS - 1))).otherwise(F.array(F.lit(0)))
    left = rows.join(is_hot, key, "left").select(*rows.columns, salt)
    right = narrow.join(is_hot, key, "left").select(*narrow.columns, F.explode(salts).alias("__salt"))
    return left.join(right, [key, "__salt"], how).drop("__salt")
