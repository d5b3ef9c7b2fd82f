"""Bridges, articulation points, order and cycles: what else one depth-first forest answers."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from stackline.operators import kernels
from stackline.operators.scans import running
from stackline.operators.scc import NotAdmitted, admit, local_parents, local_pops, per_bucket
from stackline.operators.sequence import Sequence, classify_edges
from stackline.operators.traverse import on_graph
from stackline.runtime import materialize
from stackline.sources.graphs import Graph, dense_rank


def _named(s: Sequence, ends: DataFrame) -> DataFrame:
    """``(pos)`` of the lower end of a tree edge -> ``(u, v)`` with u < v."""
    low = s.seq.join(ends, "pos", "left_semi").select(F.col("vid").alias("x"), "parent_pos")
    up = s.seq.select(F.col("pos").alias("parent_pos"), F.col("vid").alias("y"))
    return low.join(up, "parent_pos").select(F.least("x", "y").alias("u"), F.greatest("x", "y").alias("v"))


def _lows(s: Sequence) -> DataFrame:
    """``(pos, parent_pos, low)`` by the replay kernel on a symmetrised graph."""
    admit(s)

    def kernel(pos, v, indptr, indices):
        up = local_parents(pos, v)
        low = np.array(kernels.replay_low(local_pops(pos, v), up, indptr, indices), np.int64)
        return pa.table({"pos": pos, "parent_pos": v["parent_pos"], "low": pos[low] if len(pos) else pos})

    return per_bucket(s, kernel, "pos long, parent_pos long, low long")


def bridges_replay(s: Sequence) -> DataFrame:
    """``(u, v)``, u < v: tree edges whose subtree meets nothing above it by another edge."""
    return _named(s, _lows(s).filter("parent_pos IS NOT NULL AND low = pos").select("pos"))


def _outer_edges(s: Sequence) -> DataFrame:
    """Undirected edges beside the forest, once each as ``(lo, hi)`` positions, with their copies.

    A symmetrised graph lists each edge at both ends; the reverse of a tree edge, one copy, is part of the tree.
    """
    up = s.seq.select(F.col("pos").alias("src_pos"), "parent_pos")
    rows = s.nontree.join(up, "src_pos", "left").withColumn("spare", F.col("mult") - F.when(F.col("parent_pos") == F.col("dst_pos"), 1).otherwise(0))
    both = rows.filter("spare > 0 AND src_pos <> dst_pos").select(F.least("src_pos", "dst_pos").alias("lo"), F.greatest("src_pos", "dst_pos").alias("hi"), "spare")
    return both.groupBy("lo", "hi").agg(F.max("spare").alias("copies"))


def _subtree_total(s: Sequence, delta: DataFrame, how: str) -> DataFrame:
    """``(pos, total)``: the aggregate of ``delta(pos, d)`` over each subtree, from running totals at both ends."""
    zero = F.lit(0).cast("long")
    ran = running(s.seq.select("pos", "pop", "parent_pos").join(delta, "pos", "left").withColumn("d", F.coalesce("d", zero)), "d", "upto", how)
    end = ran.select((F.col("pos") + 1).alias("pop"), F.col("upto").alias("at_end"))
    both = ran.withColumn("before", (F.col("upto") - F.col("d")) if how == "sum" else F.col("upto").bitwiseXOR(F.col("d"))).join(end, "pop")
    total = F.col("at_end") - F.col("before") if how == "sum" else F.col("at_end").bitwiseXOR(F.col("before"))
    return both.select("pos", "parent_pos", total.alias("total"))


def bridges_prefix(s: Sequence) -> DataFrame:
    """``(u, v)`` by prefix sums: +1 at the lower end of each outer edge, -1 at the upper one.

    In an undirected depth-first forest both ends lie on one path, so the sum over a subtree counts the
    edges that leave it upwards; none means the tree edge above is a bridge. No kernel.
    """
    admit(s)
    e = _outer_edges(s)
    delta = e.select(F.col("hi").alias("pos"), F.col("copies").alias("d")).unionByName(e.select(F.col("lo").alias("pos"), (-F.col("copies")).alias("d")))
    total = _subtree_total(s, delta.groupBy("pos").agg(F.sum("d").alias("d")), "sum")
    return _named(s, total.filter("parent_pos IS NOT NULL AND total = 0").select("pos"))


def bridges_xor(s: Sequence) -> DataFrame:
    """``(u, v)`` on any spanning forest: a 64-bit tag per outer edge, folded by xor over subtrees.

    An edge inside a subtree cancels; a wrong answer needs tags that fold to zero, at most 2^-64 per edge.
    The forest need not be depth-first, but a block-tier one does not span; use ``bridges_certificate`` there.
    """
    if s.tier == "block":
        raise NotAdmitted("a block-tier forest does not span the graph")
    e = _outer_edges(s).withColumn("tag", F.xxhash64("lo", "hi", F.lit("bridge")))
    doubled = e.filter("copies > 1").select("lo", "hi", "copies", F.xxhash64("lo", "hi", F.lit("copy")).alias("tag"))
    e = e.unionByName(doubled)
    delta = e.select(F.col("lo").alias("pos"), "tag").unionByName(e.select(F.col("hi").alias("pos"), "tag")).groupBy("pos").agg(F.bit_xor("tag").alias("d"))
    return _named(s, _subtree_total(s, delta, "xor").filter("parent_pos IS NOT NULL AND total = 0").select("pos"))


def bridges_certificate(g: Graph, task_limit: int = 4_000_000, buckets: int | None = None) -> DataFrame:
    """``(u, v)`` for graphs of any size whose vertices fit one task: by sparse certificates.

    Two successive spanning forests of any part of the edges keep every bridge of the whole, so parts are
    reduced in parallel, and again on fewer parts, until the rest fits one task, which searches it.
    """
    edges = g.edges.filter("src <> dst").select(F.least("src", "dst").alias("u"), F.greatest("src", "dst").alias("v")).distinct()
    edges = materialize(edges, "certificate")
    parts = buckets or max(1, -(-edges.count() // task_limit))

    def reduce(t: pa.Table) -> pa.Table:
        keep, left = [], list(zip(t["u"].to_pylist(), t["v"].to_pylist(), strict=True))
        for _ in range(2):
            up: dict[int, int] = {}
            rest = []
            for e in left:
                a, b = (_root(up, x) for x in e)
                if a == b:
                    rest.append(e)
                else:
                    up[a] = b
                    keep.append(e)
            left = rest
        return pa.table({"u": pa.array([e[0] for e in keep], pa.int64()), "v": pa.array([e[1] for e in keep], pa.int64())})

    while parts > 1:
        part = F.pmod(F.xxhash64("u", "v", F.lit(parts)), F.lit(parts))
        edges = materialize(edges.withColumn("part", part).groupBy("part").applyInArrow(reduce, "u long, v long"), "certificate")
        parts = min(parts // 2, max(1, -(-edges.count() // task_limit)))

    def search(t: pa.Table) -> pa.Table:
        vid, flat = np.unique(np.concatenate([t["u"].to_numpy(), t["v"].to_numpy()]), return_inverse=True)
        a, b = flat[: t.num_rows], flat[t.num_rows :]
        indptr, indices = kernels.csr(len(vid), np.concatenate([a, b]), np.concatenate([b, a]))
        number, low, parent = kernels.classic_low(len(vid), kernels.ints(indptr), kernels.ints(indices))
        x = np.array([v for v, p in enumerate(parent) if p >= 0 and low[v] == number[v]], np.int64)
        y = np.array(parent, np.int64)[x]
        return pa.table({"u": np.minimum(vid[x], vid[y]), "v": np.maximum(vid[x], vid[y])})

    return edges.withColumn("part", F.lit(0)).groupBy("part").applyInArrow(search, "u long, v long")


def _root(up: dict[int, int], x: int) -> int:
    while x in up:
        if up[x] in up:
            up[x] = up[up[x]]
        x = up[x]
    return x


def bridges_classic(g: Graph, perm: DataFrame) -> DataFrame:
    """``(u, v)`` by the plain low-link search on a relabelled symmetrised graph, in one task."""

    def kernel(p):
        number, low, parent = (np.asarray(x, np.int64) for x in kernels.classic_low(len(p.vid), kernels.ints(p.indptr), kernels.ints(p.indices)))
        v = np.flatnonzero((parent >= 0) & (low == number)) if len(parent) else np.zeros(0, np.int64)
        a, b = p.vid[v], p.vid[parent[v]]
        return pa.table({"u": np.minimum(a, b), "v": np.maximum(a, b)})

    return on_graph(g, perm, kernel, "u long, v long")


def articulation_points(s: Sequence) -> DataFrame:
    """``(vid)``: roots with two children or more, and vertices with a child that meets nothing above them."""
    low = _lows(s).filter("parent_pos IS NOT NULL")
    inner = low.filter("low >= parent_pos").select(F.col("parent_pos").alias("pos"))
    roots = s.seq.filter("parent_pos IS NULL").select("pos")
    many = low.groupBy(F.col("parent_pos").alias("pos")).count().filter("count > 1").select("pos")
    points = inner.join(roots, "pos", "left_anti").unionByName(many.join(roots, "pos", "left_semi")).distinct()
    return s.seq.join(points, "pos", "left_semi").select("vid")


def biconnected(s: Sequence) -> DataFrame:
    """``(u, v, block)`` for every undirected edge; block is the position of its topmost tree edge's lower end."""
    admit(s)

    def kernel(pos, v, indptr, indices):
        pop, up = local_pops(pos, v), local_parents(pos, v)
        low = kernels.replay_low(pop, up, indptr, indices)
        block = [-1] * len(pop)
        for i, p in enumerate(up):
            if p >= 0:
                block[i] = i if low[i] >= p else block[p]
        vid = v["vid"].to_numpy()
        rows = [(i, p, block[i]) for i, p in enumerate(up) if p >= 0]
        rows += [(i, j, block[i]) for i in range(len(pop)) for j in indices[indptr[i] : indptr[i + 1]] if j < i and j != up[i]]
        a, b, c = (np.array(x, np.int64) for x in zip(*rows, strict=True)) if rows else (np.zeros(0, np.int64),) * 3
        return pa.table({"u": np.minimum(vid[a], vid[b]), "v": np.maximum(vid[a], vid[b]), "block": pos[c] if len(c) else c})

    return per_bucket(s, kernel, "u long, v long, block long").distinct()


def topo_order(s: Sequence) -> DataFrame:
    """``(vid, rank)`` of an acyclic graph: latest finished first, so by pop downwards and pos upwards."""
    admit(s)
    return dense_rank(s.seq.select("vid", F.struct((-F.col("pop")).alias("a"), F.col("pos").alias("b")).alias("key")), "key", "rank").select("vid", "rank")


def back_edges(g: Graph, s: Sequence) -> DataFrame:
    return classify_edges(g, s).filter("cls IN ('back', 'self')").select("src", "dst")


def has_cycle(g: Graph, s: Sequence) -> DataFrame:
    return back_edges(g, s).agg((F.count(F.lit(1)) > 0).alias("has_cycle"))


def match_path(g: Graph, steps: list[DataFrame]) -> DataFrame:
    """Matches of a path pattern: one frame of allowed vertices per step; columns v0, v1, ..."""
    out = steps[0].select(F.col("vid").alias("v0"))
    for k, allowed in enumerate(steps[1:], 1):
        edge = g.edges.select(F.col("src").alias(f"v{k - 1}"), F.col("dst").alias(f"v{k}"))
        out = out.join(edge, f"v{k - 1}").join(allowed.select(F.col("vid").alias(f"v{k}")), f"v{k}", "left_semi").select(*(f"v{i}" for i in range(k + 1)))
    return out
