"""Vertex orders to compare with: ``perm(vid, rank)``, a bijection onto 0..n-1."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from stackline.operators import kernels
from stackline.operators.components import wcc
from stackline.operators.sequence import TASK_LIMIT, build_sequence
from stackline.operators.traverse import TooLarge
from stackline.runtime import materialize
from stackline.sources.graphs import Graph, degrees, dense_rank


#: Vertices plus edges up to which one task orders the whole graph; beyond, tasks order its components, to the same effect.
WINDOW_LIMIT = 8_000_000
#: Vertices plus edges up to which the rounds of the community order run in one task.
COMMUNITY_LIMIT = 20_000_000


def _by(rows: DataFrame, *keys: Column) -> DataFrame:
    keyed = rows.select("vid", F.struct(*(k.alias(f"k{i}") for i, k in enumerate(keys))).alias("key"))
    return dense_rank(keyed, "key", "rank").select("vid", "rank")


def order_original(g: Graph) -> DataFrame:
    return _by(g.vertices, F.col("vid"))


def order_random(g: Graph, seed: int = 1) -> DataFrame:
    return _by(g.vertices, F.md5(F.concat_ws("/", F.col("vid").cast("string"), F.lit(str(seed))).cast("binary")), F.col("vid"))


def order_degree(g: Graph) -> DataFrame:
    """Largest out-degree first."""
    return _by(degrees(g), -F.col("out_deg"), F.col("vid"))


def _with_hubs(g: Graph) -> DataFrame:
    d = degrees(g)
    mean = d.agg(F.sum("out_deg").alias("m"), F.count(F.lit(1)).alias("n"))  # one row
    return d.crossJoin(F.broadcast(mean)).withColumn("hub", F.col("out_deg") * F.col("n") > F.col("m"))


def order_hub_cluster(g: Graph) -> DataFrame:
    """Vertices above the mean out-degree first, both groups in original order."""
    return _by(_with_hubs(g), F.when(F.col("hub"), 0).otherwise(1), F.col("vid"))


def order_hub_sort(g: Graph) -> DataFrame:
    """Hubs first by degree, the rest in original order."""
    return _by(_with_hubs(g), F.when(F.col("hub"), -F.col("out_deg")).otherwise(F.lit(1).cast("long")), F.col("vid"))


def order_sequence(g: Graph, **how) -> DataFrame:
    return build_sequence(g, **how).seq.select("vid", F.col("pos").alias("rank"))


def order_window(g: Graph, window: int = 5, max_degree: int | None = None, blocks: int | None = None, whole: int = WINDOW_LIMIT) -> DataFrame:
    """Greedy window-locality order of the whole graph, the same at any size.

    A run of the greedy order goes on while something unplaced scores, so it never leaves its weak component, and what
    was placed before its first vertex scores with nothing that is left. The runs of each component, sorted by their
    first vertices (largest in-degree, then lower vertex), are therefore the order of the whole graph: beyond ``whole``
    vertices and edges each task orders some components. A component that no task takes raises ``TooLarge``.

    With ``blocks``, on request only: blocks by hash, end to end, scored on the edges within them.
    """
    size = g.vertices.count() + g.edges.count()
    if blocks:
        place = g.vertices.select("vid", F.pmod(F.xxhash64("vid"), F.lit(blocks)).alias("block"))
    elif size <= whole:
        place = g.vertices.select("vid", F.lit(0).cast("long").alias("block"))
    else:
        place = _components(g)
    e = g.edges.select("src", "dst", F.lit(0).cast("long").alias("home"))
    if blocks or size > whole:
        a, b = place.withColumnsRenamed({"vid": "src", "block": "home"}), place.withColumnsRenamed({"vid": "dst", "block": "other"})
        e = g.edges.select("src", "dst").join(a, "src").join(b, "dst").filter("home = other").select("src", "dst", "home")

    def run(x: pa.Table, y: pa.Table) -> pa.Table:
        vid = np.sort(x["vid"].to_numpy())
        src, dst = (np.searchsorted(vid, y[c].to_numpy()) for c in ("src", "dst"))
        by = np.lexsort((dst, src))
        indptr, indices = kernels.csr(len(vid), src[by], dst[by])
        order, heads = kernels.window_runs(len(vid), indptr, indices, window, max_degree)
        first = np.repeat(np.array(order)[heads], np.diff([*heads, len(order)]))
        entered = np.bincount(indices, minlength=len(vid))[first]
        block = pa.array([x["block"][0].as_py()] * len(vid), pa.int64())
        return pa.table({"block": block, "entered": pa.array(entered, pa.int64()), "head": vid[first], "at": np.arange(len(vid)), "vid": vid[order]})

    placed = place.groupBy("block").cogroup(e.groupBy("home")).applyInArrow(lambda x, y: run(x, y), "block long, entered long, head long, at long, vid long")
    if not blocks and size <= whole:
        return placed.select("vid", F.col("at").alias("rank"))
    return _by(materialize(placed, "window"), *((F.col("block"),) if blocks else (-F.col("entered"), F.col("head"))), F.col("at"))


def _components(g: Graph) -> DataFrame:
    """``(vid, block)``: weak components dealt to blocks, each with all its edges."""
    comp = materialize(wcc(g.vertices, g.edges), "wcc")
    load = g.edges.join(comp.withColumnRenamed("vid", "src"), "src").groupBy("comp").count().agg(F.max("count")).first()[0]
    if load and load > TASK_LIMIT:
        raise TooLarge(f"a component of {load} edges; one task takes {TASK_LIMIT}. Give blocks for an order of its parts")
    parts = int(g.spark.conf.get("spark.sql.shuffle.partitions"))
    return materialize(comp.select("vid", F.pmod(F.xxhash64("comp"), F.lit(4 * parts)).alias("block")), "place")


def _community_ranks(vid: np.ndarray, src: np.ndarray, dst: np.ndarray, max_rounds: int) -> np.ndarray:
    """The vertices in community order, by the same rounds over arrays; ``src`` and ``dst`` are places in ``vid``, which ascends."""

    def grouped(a: np.ndarray, b: np.ndarray, w: np.ndarray) -> tuple[np.ndarray, ...]:
        key, at = np.unique(a * len(vid) + b, return_inverse=True)
        return key // len(vid), key % len(vid), np.bincount(at, w)

    apart = src != dst
    a, b, w = grouped(np.concatenate([src[apart], dst[apart]]), np.concatenate([dst[apart], src[apart]]), np.ones(2 * int(apart.sum())))
    total, now = float(w.sum()), np.arange(len(vid))
    path = [now]
    for _ in range(max_rounds if len(w) else 0):
        strength = np.bincount(a, w, len(vid))
        other = a != b
        x, y = a[other], b[other]
        gain = w[other] * total - strength[x] * strength[y]
        x, y, gain = x[gain > 0], y[gain > 0], gain[gain > 0]
        order = np.lexsort((y, -gain, x))
        head, first = np.unique(x[order], return_index=True)
        to = np.full(len(vid), -1)
        to[head] = y[order][first]
        back = to[to[head]]
        lower = head[((back < 0) | (back == head) | (back > to[head])) & (to[head] < head)]
        moved = lower[~np.isin(to[lower], lower)]
        if not len(moved):
            break
        place = np.arange(len(vid))
        place[moved] = to[moved]
        now = place[now]
        path.append(now)
        a, b, w = grouped(place[a], place[b], w)
    return np.lexsort(path)  # the last key, the communities of the last round, counts first


def order_community(g: Graph, max_rounds: int = 12, in_task: bool | None = None) -> DataFrame:
    """Hierarchical communities by modularity gain, then depth-first over the merge tree.

    A round finds each community's best neighbour by gain; a pair merges if each is the other's best, or if
    the smaller-numbered one stays put, so merges never form a cycle. The path of names from the last round
    to the first sorts the vertices: communities of every level end up contiguous. Rounds are joins; a graph
    that fits one task goes through the same rounds there.
    """
    if in_task is None:
        in_task = g.vertices.count() + g.edges.count() <= COMMUNITY_LIMIT
    if in_task:

        def run(x: pa.Table, y: pa.Table) -> pa.Table:
            vid = np.sort(x["vid"].to_numpy())
            order = _community_ranks(vid, *(np.searchsorted(vid, y[c].to_numpy()) for c in ("src", "dst")), max_rounds)
            return pa.table({"vid": vid[order], "rank": np.arange(len(vid))})

        one, every = g.vertices.select("vid", F.lit(0).alias("all")), g.edges.select("src", "dst", F.lit(0).alias("every"))
        return one.groupBy("all").cogroup(every.groupBy("every")).applyInArrow(lambda x, y: run(x, y), "vid long, rank long")
    both = g.edges.select("src", "dst").unionByName(g.edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"))).filter("src <> dst")
    links = materialize(both.groupBy("src", "dst").agg(F.count(F.lit(1)).alias("w")), "cm-links")
    path = materialize(g.vertices.select("vid", F.col("vid").alias("c"), F.array(F.col("vid")).alias("path")), "cm-path")
    total = links.agg(F.coalesce(F.sum("w"), F.lit(0))).first()[0]
    for _ in range(max_rounds):
        if not total:
            break
        strength = links.groupBy("src").agg(F.sum("w").alias("k"))
        a, b = strength.withColumnRenamed("k", "ks"), strength.withColumnsRenamed({"src": "dst", "k": "kd"})
        gain = links.filter("src <> dst").join(a, "src").join(b, "dst").withColumn("gain", F.col("w") * F.lit(float(total)) - F.col("ks").cast("double") * F.col("kd"))
        best = materialize(gain.filter("gain > 0").groupBy("src").agg(F.max(F.struct("gain", (-F.col("dst")).alias("d"))).alias("b")).select("src", (-F.col("b.d")).alias("to")), "cm-best")
        back = best.select(F.col("src").alias("to"), F.col("to").alias("back"))
        # c joins its best neighbour if that one stays: it is the lower of a mutual pair, or has no lower best of its own.
        choice = best.join(back, "to", "left").withColumn("stays", F.col("back").isNull() | (F.col("back") == F.col("src")) | (F.col("back") > F.col("to")))
        lower = choice.filter("stays AND to < src")
        moved = materialize(lower.join(lower.select(F.col("src").alias("to")), "to", "left_anti").select(F.col("src").alias("c"), "to"), "cm-move")
        if moved.isEmpty():
            break
        path = materialize(
            path.join(moved, "c", "left").select("vid", F.coalesce("to", "c").alias("c"), F.concat(F.array(F.coalesce("to", "c")), "path").alias("path")), "cm-path"
        )
        to = lambda side: moved.select(F.col("c").alias(side), F.col("to").alias(side + "_to"))
        links = materialize(
            links.join(to("src"), "src", "left").join(to("dst"), "dst", "left")
            .groupBy(F.coalesce("src_to", "src").alias("src"), F.coalesce("dst_to", "dst").alias("dst")).agg(F.sum("w").alias("w")), "cm-links",
        )
    return _by(path.select("vid", "path"), F.col("path"), F.col("vid"))


ORDERS = {
    "original": order_original, "random": order_random, "degree": order_degree, "hub_cluster": order_hub_cluster, "hub_sort": order_hub_sort,
    "sequence": order_sequence, "window": order_window, "community": order_community,
}
