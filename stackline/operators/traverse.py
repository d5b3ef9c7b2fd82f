"""Traversals: many independent runs over one packed graph or sequence, spread over tasks.

Order-producing runs need the whole structure at hand, so it is packed into arrays and broadcast
behind a check of its size; beyond ``PACK_BYTES`` use the set-producing forms in ``relational``.
"""

from __future__ import annotations

import gc
import time
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from stackline.operators import kernels
from stackline.operators.sequence import Sequence
from stackline.sources.graphs import Graph

#: Bytes of arrays that are collected, broadcast and held by each task: about 20 a vertex and 8 a list entry.
PACK_BYTES = 1 << 30


class TooLarge(ValueError):
    """The structure does not fit one task; the message names the form that does."""


@dataclass
class Packed:
    """Arrays of a sequence, by position."""

    vid: np.ndarray
    pop: np.ndarray
    indptr: np.ndarray
    indices: np.ndarray
    list_ord: np.ndarray
    tree_ord: np.ndarray
    cut: np.ndarray
    parent: np.ndarray

    def walker(self) -> kernels.SequenceWalker:
        cut = self.cut.tolist() if self.cut.any() else None
        pop, indptr, tree_ord, list_ord = map(kernels.ints, (self.pop, self.indptr, self.tree_ord, self.list_ord))
        return kernels.SequenceWalker(pop, indptr, kernels.typed(self.indices), cut, tree_ord, list_ord)


def _narrow(a: np.ndarray, least: int, most: int) -> np.ndarray:
    """Numbers within these bounds in 4 bytes where that is enough."""
    return a.astype(np.int32) if -(1 << 31) <= least and most < 1 << 31 else a


def pack(s: Sequence, limit: int = PACK_BYTES) -> Packed:
    n = s.seq.count()
    m = s.nontree.agg(F.coalesce(F.sum("mult"), F.lit(0))).first()[0]
    if 29 * n + 8 * m > limit:
        raise TooLarge(f"{n} vertices and {m} list entries need over {limit} bytes; use relational.reach")
    v = s.seq.select("pos", "vid", "pop", "tedge", "tree_ord", F.coalesce("parent_pos", F.lit(-1)).alias("parent")).toArrow().sort_by("pos")
    e = s.nontree.select("src_pos", "adj_ord", "dst_pos", "mult").toArrow().sort_by([("src_pos", "ascending"), ("adj_ord", "ascending"), ("dst_pos", "ascending")])
    times = e["mult"].to_numpy()
    src, dst, ords = (np.repeat(e[c].to_numpy().astype(np.int64), times) for c in ("src_pos", "dst_pos", "adj_ord"))
    indptr, indices, list_ord = kernels.csr(n, src, dst, ords)
    return Packed(
        v["vid"].to_numpy(), _narrow(v["pop"].to_numpy(), 0, n), _narrow(indptr, 0, len(indices)), _narrow(indices, 0, n), _narrow(list_ord, 0, int(list_ord.max(initial=0))),
        v["tree_ord"].to_numpy(), ~v["tedge"].to_numpy(zero_copy_only=False).astype(bool), _narrow(v["parent"].to_numpy(), -1, n),
    )


@dataclass
class PackedGraph:
    """Arrays of a graph whose vertices are named by their rank."""

    vid: np.ndarray
    indptr: np.ndarray
    indices: np.ndarray

    def walker(self) -> kernels.ClassicWalker:
        return kernels.ClassicWalker(kernels.ints(self.indptr), kernels.typed(self.indices))


@dataclass
class Ends:
    """Vertices in ascending order, and the ends of the edges as places among them."""

    vid: np.ndarray
    src: np.ndarray
    dst: np.ndarray

    def relabelled(self, rank: np.ndarray) -> PackedGraph:
        """Lists by rank, in ascending rank, one entry per target and none to itself; ``rank`` is by place."""
        n = len(self.vid)
        src, dst = rank[self.src], rank[self.dst]
        key = np.sort((src * n + dst)[src != dst])
        if len(key):
            key = key[np.append(True, key[1:] != key[:-1])]
        at = np.zeros(n + 1, np.int64)
        np.cumsum(np.bincount(key // max(n, 1), minlength=n), out=at[1:])
        vid = np.empty(n, np.int64)
        vid[rank] = self.vid
        return PackedGraph(vid, _narrow(at, 0, len(key)), _narrow(key % max(n, 1), 0, n))

    def original(self) -> np.ndarray:
        return np.arange(len(self.vid))

    def degree(self) -> np.ndarray:
        """Ranks by largest out-degree, then vertex."""
        rank = np.empty(len(self.vid), np.int64)
        rank[np.argsort(-np.bincount(self.src, minlength=len(rank)), kind="stable")] = np.arange(len(rank))
        return rank


def _ends(vid: np.ndarray, e: pa.Table) -> Ends:
    return Ends(vid, *(_narrow(np.searchsorted(vid, e[c].to_numpy()), 0, len(vid)) for c in ("src", "dst")))


def _ranks(vid: np.ndarray, perm: pa.Table) -> np.ndarray:
    rank = np.empty(len(vid), np.int64)
    rank[np.searchsorted(vid, perm["vid"].to_numpy())] = perm["rank"].to_numpy()
    return rank


def ends(g: Graph, limit: int = PACK_BYTES) -> Ends:
    """The graph in arrays, from which every order of it is packed without a further join."""
    n, m = g.vertices.count(), g.edges.count()
    if 16 * n + 4 * m > limit:
        raise TooLarge(f"{n} vertices and {m} edges need over {limit} bytes; use relational.reach_bfs")
    return _ends(np.sort(g.vertices.select("vid").toArrow()["vid"].to_numpy()), g.edges.select("src", "dst").toArrow())


def pack_graph(g: Graph, perm: DataFrame, limit: int = PACK_BYTES, held: Ends | None = None) -> PackedGraph:
    held = held or ends(g, limit)
    return held.relabelled(_ranks(held.vid, perm.select("rank", "vid").toArrow()))


def on_graph(g: Graph, perm: DataFrame | None, kernel: Callable[[PackedGraph], pa.Table], schema: str, limit: int = PACK_BYTES) -> DataFrame:
    """Run a kernel over the whole relabelled graph in one task; nothing passes through the driver. No ``perm``: the original order."""
    n, m = g.vertices.count(), g.edges.count()
    if 16 * n + 4 * m > limit:
        raise TooLarge(f"{n} vertices and {m} edges need over {limit} bytes; use the forms made of joins")
    vertices = (g.vertices.select("vid") if perm is None else perm.select("rank", "vid")).withColumn("all", F.lit(0))
    edges = g.edges.select("src", "dst", F.lit(0).alias("every"))
    original = perm is None

    def run(p: pa.Table, e: pa.Table) -> pa.Table:
        vid = np.sort(p["vid"].to_numpy())
        held = _ends(vid, e)
        return kernel(held.relabelled(held.original() if original else _ranks(vid, p)))

    return vertices.groupBy("all").cogroup(edges.groupBy("every")).applyInArrow(lambda p, e: run(p, e), schema)


def _each_source(sources: DataFrame, held, run: Callable, schema: str) -> DataFrame:
    """Apply ``run(walker, vids, run id, vid) -> columns`` to every ``(run, vid)`` row; runs are independent."""
    spark = sources.sparkSession
    box = spark.sparkContext.broadcast(held)
    names = [c.split()[0] for c in schema.split(", ")]

    def over(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        packed = box.value
        walker = packed.walker()
        walker.prepare()
        by = np.argsort(packed.vid)
        known = packed.vid[by]
        collects = gc.isenabled()
        gc.disable()  # searches stack very many small objects, none of them in a cycle
        try:
            for batch in batches:
                vids = batch.column(1).to_numpy(zero_copy_only=False)
                found = np.searchsorted(known, vids)
                for r, v, i in zip(batch.column(0).to_pylist(), vids.tolist(), found.tolist(), strict=True):
                    if i < len(known) and known[i] == v:
                        yield pa.RecordBatch.from_arrays([pa.array(c) for c in run(walker, packed, r, int(by[i]))], names=names)
        finally:
            if collects:
                gc.enable()

    # A task per core: each one unpacks the whole structure before its first run.
    parts = min(int(spark.conf.get("spark.sql.shuffle.partitions")), max(2, spark.sparkContext.defaultParallelism))
    return sources.select(F.col("run").cast("long"), F.col("vid").cast("long")).filter("vid IS NOT NULL").repartition(parts, "run").mapInArrow(over, schema)


_ORDER = "run long, step long, pos long, vid long"
_COUNTS = "run long, visited long, tree_tests long, tree_true long, list_tests long, list_true long, forward_steps long"
_TRACE = "run long, step long, pos long, site string, taken boolean, slot long"


def _order_rows(order: list[int], packed, run: int) -> list[np.ndarray]:
    o = np.array(order, np.int64)
    return [np.full(len(o), run, np.int64), np.arange(len(o)), o, packed.vid[o]]


def _count_rows(c: kernels.Counts, run: int) -> list[list[int]]:
    return [[run], [c.visited], [c.tree_tests], [c.tree_true], [c.list_tests], [c.list_true], [c.forward_steps]]


def _trace_rows(t: kernels.Trace, run: int) -> list:
    n = len(t.pos)
    return [np.full(n, run, np.int64), np.arange(n), np.array(t.pos, np.int64), t.site, t.taken, np.array(t.slot, np.int64)]


def runs_of(vids: list[int] | DataFrame, g: Graph | Sequence) -> DataFrame:
    """``(run, vid)`` from a list or a frame of vertices; the run is the vertex itself."""
    if isinstance(vids, DataFrame):
        return vids.select(F.col("vid").alias("run"), "vid") if "run" not in vids.columns else vids
    return g.spark.createDataFrame([(int(v), int(v)) for v in vids], "run long, vid long")


def traverse(s: Sequence, sources, visit: str = "sf") -> DataFrame:
    """Visit order ``(run, step, pos, vid)`` from each source. visit: sf, af or ordered."""
    return _each_source(runs_of(sources, s), pack(s), lambda w, p, r, v: _order_rows(w.run([v], visit)[0], p, r), _ORDER)


def traverse_counts(s: Sequence, sources, visit: str = "sf") -> DataFrame:
    """Counters of each run; nothing else leaves the task."""
    return _each_source(runs_of(sources, s), pack(s), lambda w, p, r, v: _count_rows(w.run([v], visit)[1], r), _COUNTS)


def trace(s: Sequence, sources, visit: str = "sf") -> DataFrame:
    """All tests and visits of each run in program order: ``(run, step, pos, site, taken, slot)``."""

    def run(w, p, r, v):
        t = kernels.Trace()
        w.run([v], visit, t)
        return _trace_rows(t, r)

    return _each_source(runs_of(sources, s), pack(s), run, _TRACE)


def traverse_classic(g: Graph, perm: DataFrame, sources) -> DataFrame:
    """Visit order of the plain search on a relabelled graph; pos is the rank."""
    return _each_source(runs_of(sources, g), pack_graph(g, perm), lambda w, p, r, v: _order_rows(w.run([v])[0], p, r), _ORDER)


def classic_counts(g: Graph, perm: DataFrame, sources) -> DataFrame:
    return _each_source(runs_of(sources, g), pack_graph(g, perm), lambda w, p, r, v: _count_rows(w.run([v])[1], r), _COUNTS)


def trace_classic(g: Graph, perm: DataFrame, sources) -> DataFrame:
    def run(w, p, r, v):
        t = kernels.Trace()
        w.run([v], t)
        return _trace_rows(t, r)

    return _each_source(runs_of(sources, g), pack_graph(g, perm), run, _TRACE)


def timed_runs(packed: Packed | PackedGraph, sources: DataFrame, visit: str) -> DataFrame:
    """Per run: counters and the seconds of the search alone, in the task that made it."""

    def run(w, p, r, v):
        began = time.perf_counter()
        counts = (w.run([v], visit) if isinstance(p, Packed) else w.run([v]))[1]
        spent = time.perf_counter() - began
        return [*_count_rows(counts, r), [spent]]

    return _each_source(sources, packed, run, _COUNTS + ", seconds double")


def measured_runs(packed: Packed | PackedGraph, sources: DataFrame, visit: str, line: int = 64, vertex_bytes: int = 16,
                  shares: tuple[int, ...] = (8, 4, 2), ways: int = 8, fixed_bytes: int = 16 << 10) -> DataFrame:
    """Per run: counters, LRU misses for caches of 1/share of the vertex array and of a fixed size, and branch misses."""
    names = [f"lru_1_{k}" for k in shares] + ["lru_fixed"]
    schema = _COUNTS + "".join(f", {n} long" for n in names) + ", direct long, one_bit long, two_bit long"

    items: list[kernels.Items] = []  # of the task, made with its first run
    site_number = {"v": 0, "t": 1, "l": 2}

    def traced(w, p, v):
        if isinstance(p, Packed) and (p.cut.any() or visit == "ordered"):
            t = kernels.Trace()
            counts = w.run([v], visit, t)[1]
            return counts, np.array(t.pos, np.int64), np.array(t.slot, np.int64), np.array(t.taken, bool), np.array([site_number[x] for x in t.site], np.int8)
        if not items:
            items.append(kernels.Items.of_sequence(w.pop, w.indptr, w.indices, visit) if isinstance(p, Packed) else kernels.Items.of_lists(w.indptr, w.indices))
        return items[0].run(v)

    def run(w, p, r, v):
        counts, pos, slot, taken, site = traced(w, p, v)
        lines = kernels.lines_of(pos, slot, len(p.vid), line, vertex_bytes)
        size = [max(ways, len(p.vid) * vertex_bytes // k // line) for k in shares] + [fixed_bytes // line]
        by_site = [taken[site == x] for x in (1, 2)]
        return [
            *_count_rows(counts, r), *([kernels.lru_misses(lines, max(1, n // ways), ways)] for n in size), [kernels.direct_misses(lines, max(1, size[0]))],
            [sum(kernels.one_bit_misses(b) for b in by_site)], [sum(kernels.two_bit_misses(b) for b in by_site)],
        ]

    return _each_source(sources, packed, run, schema)


def traverse_tree(seq: DataFrame, sources: DataFrame, key: str = "node") -> DataFrame:
    """On a tree sequence the order from a source is its range: ``(run, step, node)``, no kernel.

    Sources are met with the positions they cover by an interval join.
    """
    from stackline.operators.scans import covering

    top = seq.join(sources.select(F.col(key).alias("run")), F.col(key) == F.col("run")).select("run", F.col("pos").alias("lo"), F.col("pop").alias("hi"))
    return covering(seq.select("pos", key), top, "pos", "lo", "hi").select("run", (F.col("pos") - F.col("lo")).alias("step"), key)


def traverse_all(s: Sequence) -> DataFrame:
    """Whole-graph replay in construction order: a scan of the sequence."""
    return s.seq.select(F.col("pos").alias("step"), "vid")


def sample_sources(g: Graph, k: int = 100, repeats: int = 10, seed: int = 1) -> DataFrame:
    """``(run, rep, vid)``: k vertices per repeat, least digest first, the same in every engine."""
    ticket = F.md5(F.concat_ws("/", F.col("vid").cast("string"), F.lit(str(seed)), F.col("rep").cast("string")).cast("binary"))
    rows = g.vertices.select("vid", F.explode(F.sequence(F.lit(0), F.lit(repeats - 1))).alias("rep")).withColumn("ticket", ticket)
    order = Window.partitionBy("rep").orderBy("ticket", "vid")
    return rows.withColumn("i", F.row_number().over(order)).filter(F.col("i") <= k).select(
        (F.col("rep") * k + F.col("i") - 1).cast("long").alias("run"), F.col("rep").cast("long").alias("rep"), "vid"
    )
