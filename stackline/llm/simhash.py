"""SimHash near-duplicates: a forest of vantage-point trees over the two halves of a fingerprint.

Two fingerprints that differ in at most r bits differ in at most r // 2 bits in one of their
halves, so a range search of that smaller radius in each half finds every link. Per half:

1. A vantage-point tree is grown on a bounded sample of distinct fingerprints. Each node sends
   those within its median distance one way and the others the other way; its leaves are shards.
   The sample shapes the shards only: every fingerprint is routed, and links stay exact.
2. Every fingerprint goes home to one shard and visits those other shards that its ball may
   reach: by the triangle inequality a side can be left out when the distance to the vantage
   point is more than the radius away from the median. What passes this bound at some node is looked at
   more closely: the ball of radius 1 about a half has 33 members, and only shards that are home to one of them
   are visited, so visits stay below 33 however deep the tree. Since both ends of a link would
   visit one another, a fingerprint visits only shards after its own.
3. Within a shard the same recursion goes on until the rest is small, then whole fingerprints are
   compared. A shard yields a spanning forest of its links, at most one edge per fingerprint,
   never all pairs of a group of near copies. A shard of more than ``MOST_ROWS`` rows is dealt over one task
   per pair of blocks.

Equal fingerprints are one row from the start, so groups of exact copies cost nothing here.

Defined cases: a null or empty text has fingerprint zero and links like any other; repeated rows
share a fingerprint; a null id is ignored as a component's name unless there is no other; an
empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from functools import lru_cache
from itertools import combinations

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.functions import arrow_udf
from pyspark.sql.types import LongType

from stackline.llm.joins import spread_join
from stackline.operators.components import star_components
from stackline.runtime import materialize, require_columns

RADIUS = 3
SAMPLE = 1 << 17  # fingerprints at most that shape the upper tree
PER_LEAF = 64  # of them, per leaf
SHARD_ROWS = 1 << 14  # distinct fingerprints wanted per shard
MOST_ROWS = 1 << 16  # per task of a shard
LEAF = 192  # below this many, compare all with all
DEEPEST = 20

_UPPER = {c: c + 32 for c in range(65, 91)}  # A-Z only


def fingerprint_text(text: str | None, words_per: int = 3) -> int:
    words = (text or "").translate(_UPPER).encode("utf-8", "surrogatepass").split()
    if not words:
        return 0
    k = min(words_per, len(words))
    hash_ = xxhash.xxh64_intdigest
    join = b" ".join
    n = len(words) - k + 1
    h = np.fromiter((hash_(join(w), 42) for w in zip(*(words[i:] for i in range(k)), strict=False)), np.uint64, n)
    ones = np.zeros(64, np.int64)
    for at in range(0, n, 8192):
        bits = np.unpackbits(h[at : at + 8192].astype(">u8").view(np.uint8).reshape(-1, 8), axis=1)
        ones += bits.sum(axis=0, dtype=np.int64)
    return int.from_bytes(np.packbits(ones * 2 > n).tobytes(), "big")


@arrow_udf(LongType())
def fingerprint(text: pa.Array) -> pa.Array:
    """The fingerprint as a signed 64-bit integer."""
    return pa.array(np.array([fingerprint_text(t.as_py()) for t in text], np.uint64).view(np.int64), pa.int64())


def _distance(a: np.ndarray, b) -> np.ndarray:
    return np.bitwise_count(a ^ b)


class UpperTree:
    """Vantage-point tree in arrays; node i has children 2i + 1 (near) and 2i + 2 (far)."""

    def __init__(self, sample: np.ndarray, depth: int) -> None:
        size = (1 << depth) - 1
        # A node that the sample does not reach splits by a point of its own and the middle distance.
        self.depth, self.median = depth, np.full(size, 15, np.int16)
        self.point = np.random.default_rng(size).integers(0, 1 << 32, size, dtype=np.uint32)
        line = [(0, np.sort(sample))]
        while line:
            i, here = line.pop()
            if i >= size or len(here) < 8:
                continue
            # The widest spread of distances among a few spread candidates splits best.
            tries = here[:: max(1, len(here) // 5)][:5]
            probe = here[:: max(1, len(here) // 256)]
            self.point[i] = tries[int(np.argmax([_distance(probe, t).std() for t in tries]))]
            d = _distance(here, self.point[i])
            self.median[i] = int(np.median(d))
            near = d <= self.median[i]
            if near.all():  # a median at the maximum splits nothing; move it below
                self.median[i] = max(0, int(d.max()) - 1)
                near = d <= self.median[i]
            line += [(2 * i + 1, here[near]), (2 * i + 2, here[~near])]

    def home(self, half: np.ndarray, radius: int = 0) -> tuple[np.ndarray, np.ndarray]:
        """The shard of each row, and whether the triangle bound lets a ball of this radius leave it at any node."""
        node, leaves = np.zeros(len(half), np.int64), np.zeros(len(half), bool)
        for _ in range(self.depth):
            d = _distance(half, self.point[node]).astype(np.int16)
            mu = self.median[node]
            near = d <= mu
            leaves |= np.where(near, d + radius > mu, d - radius <= mu)
            node = np.where(near, 2 * node + 1, 2 * node + 2)
        return node - ((1 << self.depth) - 1), leaves

    def route(self, half: np.ndarray, radius: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(row, shard, home?) for each shard that a row belongs to or may reach into."""
        own, leaves = self.home(half, radius)
        row, shard = [np.arange(len(half))], [own]
        go = np.flatnonzero(leaves)
        if len(go):
            # Mark, per row, the shards that are home to a member of its ball.
            ball = _ball(radius)
            key = np.unique(np.concatenate([(go << DEEPEST) | self.home(half[go] ^ flip)[0] for flip in ball]))
            other = key & ((1 << DEEPEST) - 1)
            later = other > own[key >> DEEPEST]
            row.append(key[later] >> DEEPEST)
            shard.append(other[later])
        rows = np.concatenate(row)
        return rows, np.concatenate(shard), np.arange(len(rows)) < len(half)


@lru_cache(maxsize=4)
def _ball(radius: int) -> np.ndarray:
    """All 32-bit words of 1 to ``radius`` ones."""
    words = [sum(1 << b for b in bits) for k in range(1, radius + 1) for bits in combinations(range(32), k)]
    return np.array(words, np.uint32)


class _Forest:
    """Union-find over positions, keeping the least position as the root."""

    def __init__(self, n: int) -> None:
        self.up = np.arange(n)

    def root(self, i: int) -> int:
        up = self.up
        while up[i] != i:
            up[i] = up[up[i]]
            i = up[i]
        return int(i)

    def join(self, a: int, b: int) -> None:
        a, b = self.root(a), self.root(b)
        if a != b:
            self.up[max(a, b)] = min(a, b)


def _compare(fp: np.ndarray, home: np.ndarray, other: np.ndarray, radius: int, forest: _Forest) -> None:
    """Link each home fingerprint with all in ``other``, in blocks of bounded size.

    Where there are many, those are held together that have one of ``radius + 1`` stretches of bits in common.
    """
    if len(home) * len(other) > 1 << 24:
        width = 64 // (radius + 1)
        for k in range(radius + 1):
            a, b = ((fp[x] >> np.uint64(k * width)) & np.uint64((1 << width) - 1) for x in (home, other))
            a_order, b_order = np.argsort(a, kind="stable"), np.argsort(b, kind="stable")
            values, begins = np.unique(a[a_order], return_index=True)
            ends = np.append(begins[1:], len(a))
            low, high = np.searchsorted(b[b_order], values, "left"), np.searchsorted(b[b_order], values, "right")
            for i in range(len(values)):
                if high[i] > low[i]:
                    _all_with_all(fp, home[a_order[begins[i] : ends[i]]], other[b_order[low[i] : high[i]]], radius, forest)
        return
    _all_with_all(fp, home, other, radius, forest)


def _all_with_all(fp: np.ndarray, home: np.ndarray, other: np.ndarray, radius: int, forest: _Forest) -> None:
    step = max(1, (1 << 20) // max(1, len(other)))
    for at in range(0, len(home), step):
        mine = home[at : at + step]
        i, j = np.nonzero(_distance(fp[mine][:, None], fp[other][None, :]) <= radius)
        a, b = mine[i], other[j]
        differ = a != b
        for x, y in np.unique(np.column_stack([np.minimum(a, b), np.maximum(a, b)])[differ], axis=0).tolist():
            forest.join(x, y)


def link_shard(fp: np.ndarray, half: np.ndarray, home: np.ndarray, radius: int = RADIUS, forest: _Forest | None = None) -> _Forest:
    """Links of the home rows with each other and with the visitors, by the tree recursion."""
    forest = forest or _Forest(len(fp))
    small = radius // 2
    stack = [(np.flatnonzero(home), np.flatnonzero(~home))]
    while stack:
        mine, guests = stack.pop()
        if not len(mine):
            continue
        everyone = np.concatenate([mine, guests])
        if len(mine) <= LEAF:
            _compare(fp, mine, everyone, radius, forest)
            continue
        point = half[mine[len(mine) // 2]]
        d, g = _distance(half[mine], point).astype(np.int16), _distance(half[guests], point).astype(np.int16)
        mu = int(np.median(d))
        near = d <= mu
        if near.all():
            mu = int(d.max()) - 1
            near = d <= mu
        if mu < 0 or near.all() or not near.any():  # one tight cluster: nothing left to split by
            _compare(fp, mine, everyone, radius, forest)
            continue
        # Home rows of the near side within reach of the median meet the far side as guests, once.
        stack.append((mine[near], guests[g - small <= mu]))
        stack.append((mine[~near], np.concatenate([guests[g + small > mu], mine[near & (d + small > mu)]])))
    return forest


def _half(fp: np.ndarray, which: int) -> np.ndarray:
    return (fp >> np.uint64(32 * which)).astype(np.uint32)


def shard_links(prints: DataFrame, count: int, radius: int = RADIUS, shard_rows: int = SHARD_ROWS) -> DataFrame:
    """From distinct ``fp``: ``(src, dst)`` edges that connect all fingerprints within the radius."""
    depth = max(0, min(DEEPEST, int(np.ceil(np.log2(max(1, count / shard_rows))))))
    sample = [r.fp for r in prints.orderBy(F.xxhash64("fp"), "fp").limit(min(SAMPLE, PER_LEAF << depth)).collect()]
    base = np.array(sample, np.int64).view(np.uint64)
    trees = [UpperTree(_half(base, w), depth) for w in (0, 1)]
    held = prints.sparkSession.sparkContext.broadcast(trees)  # 6 bytes a node, DEEPEST levels at most

    def route(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            fp = batch.column(0).to_numpy(zero_copy_only=False).astype(np.int64).view(np.uint64)
            for w in (0, 1):
                row, shard, home = held.value[w].route(_half(fp, w), radius // 2)
                yield pa.RecordBatch.from_arrays(
                    [pa.array(shard * 2 + w), pa.array(fp[row].view(np.int64)), pa.array(home)], names=["shard", "fp", "home"]
                )

    def link(key: tuple, rows: pd.DataFrame) -> pd.DataFrame:
        fp = rows["fp"].to_numpy(np.int64).view(np.uint64)
        order = np.argsort(fp)
        fp, home, second = fp[order], rows["home"].to_numpy(bool)[order], (rows["block"].to_numpy() != int(key[1]))[order]
        half = _half(fp, int(key[0]) & 1)
        forest = _Forest(len(fp))
        if second.any():  # two blocks of a shard: home rows of either meet all rows of the other
            for a, b in ((home & ~second, second), (home & second, ~second & ~home)):
                at = np.flatnonzero(a | b)
                part = link_shard(fp[at], half[at], a[at], radius)
                for i in np.flatnonzero(part.up != np.arange(len(at))):
                    forest.join(int(at[i]), int(at[part.root(int(i))]))
        else:
            link_shard(fp, half, home, radius, forest)
        child = np.flatnonzero(forest.up != np.arange(len(fp)))
        root = np.array([forest.root(int(i)) for i in child], np.int64)
        return pd.DataFrame({"src": fp[child].view(np.int64), "dst": fp[root].view(np.int64)})

    routed = materialize(prints.select("fp").mapInArrow(route, "shard bigint, fp bigint, home boolean"), "routed")
    crowd = routed.groupBy("shard").agg(F.count(F.lit(1)).alias("n")).filter(F.col("n") > MOST_ROWS)
    blocks = crowd.select("shard", F.ceil(F.col("n") / (MOST_ROWS // 2)).cast("int").alias("blocks"))
    # As each crowded shard has over MOST_ROWS of the routed rows, there are few of them.
    placed = routed.join(F.broadcast(blocks), "shard", "left").withColumn("blocks", F.coalesce("blocks", F.lit(1)))
    placed = placed.withColumn("block", F.pmod(F.xxhash64("fp"), F.col("blocks")).cast("int"))
    dealt = placed.select("shard", "fp", "home", "block", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("o"))
    pairs = dealt.select("shard", "fp", "home", "block", F.least("block", "o").alias("i"), F.greatest("block", "o").alias("j"))
    return pairs.groupBy("shard", "i", "j").applyInPandas(link, "src bigint, dst bigint")


def components(docs: DataFrame, id_col: str = "doc_id", radius: int = RADIUS) -> DataFrame:
    """One row per document: ``doc_id, fingerprint`` (16 hex digits), ``component_id``."""
    require_columns(docs, [id_col, "text"])
    rows = materialize(docs.select(F.col(id_col).alias("doc_id"), fingerprint(F.col("text")).alias("fp")), "prints")
    least = materialize(rows.groupBy("fp").agg(F.min("doc_id").alias("least"), F.count(F.lit(1)).alias("n")), "distinct")
    edges = shard_links(least.select("fp"), least.count(), radius)
    comp = star_components(edges)
    named = materialize(
        least.join(comp, least.fp == comp.vid, "left").select("fp", "least", "n", F.coalesce("comp", "fp").alias("comp")), "named"
    )
    # The name of a component is its least document; few fingerprints share one, hot ones are combined first.
    tops = named.groupBy("comp").agg(F.min("least").alias("component_id"))
    label = materialize(named.join(tops, "comp").select("fp", "component_id", "n"), "label")
    return spread_join(rows, label, "fp", "n", by="doc_id").select(
        "doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id"
    )


def keep_one_of_each(docs: DataFrame, id_col: str = "doc_id", grouped: Callable[[DataFrame, str], DataFrame] = components) -> DataFrame:
    """One document of each component stays, the one it is named after; columns as they came.

    ``grouped`` gives ``doc_id, component_id``; by default these are the components of fingerprints.
    Of rows that repeat that id exactly one stays; rows of null id stay if their component has no id.
    """
    found = grouped(docs, id_col)
    stay = found.filter(F.col("doc_id").eqNullSafe(F.col("component_id"))).select(F.col("doc_id").alias("__id")).distinct()
    rows = docs.select(F.struct("*").alias("__row"))
    out = rows.join(stay, F.col(f"__row.{id_col}").eqNullSafe(F.col("__id")))
    if not docs.groupBy(id_col).count().filter("count > 1").isEmpty():
        from pyspark.sql import Window

        one = Window.partitionBy("__id").orderBy(F.col("__row.text").asc_nulls_first())
        out = out.withColumn("__n", F.row_number().over(one)).filter("__n = 1")
    return out.select("__row.*")
