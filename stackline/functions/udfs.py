"""Functions for SQL users: interval tests, gap statistics, link parsing, and views of a sequence."""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import SparkSession
from pyspark.sql.functions import arrow_udf, pandas_udf, udtf
from pyspark.sql.types import BooleanType, DoubleType

from stackline.operators.sequence import Sequence, classify_edges
from stackline.sources.graphs import Graph


@arrow_udf(BooleanType())
def interval_contains(pos: pa.Array, pop: pa.Array, at: pa.Array) -> pa.Array:
    """Whether ``at`` lies in [pos, pop)."""
    return pc.and_(pc.less_equal(pos, at), pc.less(at, pop))


@pandas_udf(DoubleType())
def gap_stats(pos: pd.Series) -> float:
    """Mean absolute gap between successive positions of a group, in position order."""
    p = np.sort(pos.to_numpy())
    return float(np.diff(p).mean()) if len(p) > 1 else 0.0


_HREF = re.compile(r'href="([^"]*)"')


@udtf(returnType="at int, href string")
class ParseLinks:
    """Links of a page in order."""

    def eval(self, html: str) -> Iterator[tuple[int, str]]:
        yield from enumerate(_HREF.findall(html or ""))


@udtf(returnType="pos bigint")
class Subtree:
    """Positions of the half-open range of a subtree."""

    def eval(self, pos: int, pop: int) -> Iterator[tuple[int]]:
        for p in range(pos, pop):
            yield (p,)


def register(spark: SparkSession, g: Graph, s: Sequence, name: str) -> None:
    """Views ``<name>_seq``, ``<name>_nontree``, ``<name>_edges_classified`` and the functions above."""
    s.seq.createOrReplaceTempView(f"{name}_seq")
    s.nontree.createOrReplaceTempView(f"{name}_nontree")
    classify_edges(g, s).createOrReplaceTempView(f"{name}_edges_classified")
    spark.udf.register("interval_contains", interval_contains)
    spark.udf.register("gap_stats", gap_stats)
    spark.udtf.register("parse_links", ParseLinks)
    spark.udtf.register("subtree", Subtree)
