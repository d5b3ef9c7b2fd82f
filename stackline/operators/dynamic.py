"""Sequences of changing graphs: lazy patches, order repair, and periodic rebuilds.

Lazy: an inserted edge joins the lists, a deleted tree edge is a mark on its child, new vertices go to
the end; traversals stay right, replay is refused from then on. Repair: the range of positions below
the lowest common ancestor is grown again, everything outside keeps its index.
"""

from __future__ import annotations

from dataclasses import dataclass, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from stackline.operators import kernels
from stackline.operators.scans import covering
from stackline.operators.sequence import Sequence, build_sequence
from stackline.operators.traverse import TooLarge
from stackline.runtime import materialize
from stackline.sources.graphs import Graph, normalize

SLICE_LIMIT = 5_000_000


def _positions(s: Sequence, edges: DataFrame) -> DataFrame:
    to = s.seq.filter("live").select("vid", "pos", "pop", "parent_pos", "tedge")
    a = to.select(F.col("vid").alias("src"), F.col("pos").alias("src_pos"), F.col("pop").alias("src_pop"))
    b = to.select(F.col("vid").alias("dst"), F.col("pos").alias("dst_pos"), F.col("pop").alias("dst_pop"), F.col("parent_pos").alias("dst_parent"), F.col("tedge").alias("dst_tedge"))
    return edges.join(a, "src").join(b, "dst")


def forward_cross(s: Sequence, edges: DataFrame) -> DataFrame:
    """``(src, dst, forward_cross)``: the source's subtree ends at or before the target.

    Pop is an exclusive end, so the test is ``<=``; a clock that ticks on both push and pop would say ``<``.
    """
    return _positions(s, edges.select("src", "dst")).select("src", "dst", (F.col("src_pop") <= F.col("dst_pos")).alias("forward_cross"))


def lca(s: Sequence, pairs: DataFrame, limit: int = 2_000_000) -> DataFrame:
    """``(a, b, lca)`` per pair of vertices, null for different trees.

    Within ``limit`` vertices a doubling table answers batches in one task's memory; beyond it the last
    position whose interval holds both is found by an interval join.
    """
    to = s.seq.select("vid", "pos")
    asked = pairs.select("a", "b").join(to.select(F.col("vid").alias("a"), F.col("pos").alias("pa")), "a").join(to.select(F.col("vid").alias("b"), F.col("pos").alias("pb")), "b")
    if s.seq.count() > limit:
        low = asked.withColumns({"at": F.least("pa", "pb"), "far": F.greatest("pa", "pb")})
        held = covering(low, s.seq.select("pos", "pop"), "at").filter("pop > far")
        top = held.groupBy("a", "b").agg(F.max("pos").alias("pos"))
    else:
        rows = s.seq.select("pos", F.coalesce("parent_pos", F.lit(-1)).alias("up"), "depth").toArrow().sort_by("pos")
        box = s.spark.sparkContext.broadcast((rows["up"].to_pylist(), rows["depth"].to_pylist()))

        def find(batches):
            for b in batches:
                at = kernels.common_ancestors(*box.value, zip(b.column(2).to_pylist(), b.column(3).to_pylist(), strict=True))
                yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array([x if x >= 0 else None for x in at], pa.int64())], names=["a", "b", "pos"])

        top = asked.select("a", "b", "pa", "pb").mapInArrow(find, "a long, b long, pos long")
    return asked.select("a", "b").join(top, ["a", "b"], "left").join(to.withColumnRenamed("vid", "lca"), "pos", "left").select("a", "b", "lca")


def insert_edges(s: Sequence, edges: DataFrame) -> Sequence:
    """Append edges ``(src, dst)`` to the lists, behind what is there; the order is left alone."""
    last = s.nontree.groupBy("src_pos").agg(F.max("adj_ord").alias("last"))
    placed = _positions(s, edges.select("src", "dst")).join(last, "src_pos", "left")
    at = F.coalesce("last", F.lit(1 << 20)) + F.row_number().over(Window.partitionBy("src_pos").orderBy("dst_pos"))
    new = placed.select("src_pos", "dst_pos", at.cast("long").alias("adj_ord"), F.lit(1).cast("long").alias("mult"), F.lit("insert").alias("origin"))
    return replace(s, nontree=materialize(s.nontree.unionByName(new), "nontree"), patched=True)


def delete_edges(s: Sequence, edges: DataFrame, all_copies: bool = False) -> Sequence:
    """Delete one copy of each edge ``(src, dst)``, or all: a list copy if there is one, else the tree edge is marked cut.

    With ``parent_pos`` the tree edge is found by one join, without walking the children.
    """
    asked = _positions(s, edges.select("src", "dst").distinct())
    listed = s.nontree.groupBy("src_pos", "dst_pos").agg(F.sum("mult").alias("copies"))
    seen = materialize(asked.join(listed, ["src_pos", "dst_pos"], "left").select("src_pos", "dst_pos", "dst_parent", "dst_tedge", F.coalesce("copies", F.lit(0)).alias("copies")), "deletes")
    by = Window.partitionBy("src_pos", "dst_pos").orderBy(F.desc("adj_ord")).rowsBetween(Window.unboundedPreceding, -1)
    drop = F.when(F.lit(all_copies), F.lit(1 << 40)).otherwise(F.lit(1))
    hit = s.nontree.join(seen.filter("copies > 0").select("src_pos", "dst_pos", F.lit(1).alias("hit")), ["src_pos", "dst_pos"], "left")
    before = F.coalesce(F.sum("mult").over(by), F.lit(0))
    left = F.when(F.col("hit").isNull(), F.col("mult")).otherwise(F.greatest(F.lit(0), F.col("mult") - F.greatest(F.lit(0), drop - before)))
    nontree = hit.withColumn("mult", left.cast("long")).filter("mult > 0").select("src_pos", "dst_pos", "adj_ord", "mult", "origin")
    is_tree = (F.col("dst_parent") == F.col("src_pos")) & F.col("dst_tedge")
    cut = seen.filter(is_tree & (F.lit(all_copies) | (F.col("copies") == 0))).select(F.col("dst_pos").alias("pos"), F.lit(False).alias("off"))
    seq = s.seq.join(cut, "pos", "left").withColumn("tedge", F.coalesce("off", "tedge")).drop("off")
    return replace(s, seq=materialize(seq.select(*s.seq.columns), "seq"), nontree=materialize(nontree, "nontree"), patched=True)


def insert_vertices(s: Sequence, vertices: DataFrame) -> Sequence:
    """Append ``vertices(vid)`` at the end, each with the pop after the prior one's; their edges are inserts."""
    n = s.seq.count()
    fresh = vertices.select("vid").distinct().join(s.seq.filter("live").select("vid"), "vid", "left_anti")
    from stackline.sources.graphs import dense_rank

    at = dense_rank(fresh, "vid", "i").withColumn("pos", F.col("i") + n)
    rows = at.select(
        "pos", "vid", (F.col("pos") + 1).alias("pop"), F.lit(None).cast("long").alias("parent_pos"), F.lit(0).alias("depth"), F.col("pos").alias("root_pos"),
        F.lit(2).cast("tinyint").alias("phase"), F.lit(0).alias("tree_ord"), F.lit(True).alias("tedge"), F.lit(True).alias("live"),
    )
    return replace(s, seq=materialize(s.seq.unionByName(rows.select(*s.seq.columns)), "seq"), patched=True)


def delete_vertices(s: Sequence, vertices: DataFrame) -> Sequence:
    """Drop all edges of ``vertices(vid)``; their positions stay as dead places."""
    gone = materialize(s.seq.join(vertices.select("vid").distinct(), "vid", "left_semi").select("pos"), "gone")
    seq = (
        s.seq.join(gone.withColumn("g", F.lit(True)), "pos", "left")
        .join(gone.select(F.col("pos").alias("parent_pos"), F.lit(True).alias("pg")), "parent_pos", "left")
        .withColumn("tedge", F.col("tedge") & F.col("g").isNull() & F.col("pg").isNull()).withColumn("live", F.col("live") & F.col("g").isNull())
    )
    nontree = s.nontree.join(gone.withColumnRenamed("pos", "src_pos"), "src_pos", "left_anti").join(gone.withColumnRenamed("pos", "dst_pos"), "dst_pos", "left_anti")
    return replace(s, seq=materialize(seq.select(*s.seq.columns), "seq"), nontree=materialize(nontree.select(*s.nontree.columns), "nontree"), patched=True)


def current_edges(s: Sequence) -> DataFrame:
    """``(src, dst, mult)`` of the graph that a patched sequence stands for."""
    to = s.seq.select("pos", "vid")
    tree = s.seq.filter("parent_pos IS NOT NULL AND tedge").select(F.col("parent_pos").alias("src_pos"), F.col("pos").alias("dst_pos"), F.lit(1).cast("long").alias("mult"))
    rows = tree.unionByName(s.nontree.select("src_pos", "dst_pos", "mult"))
    return (
        rows.join(to.withColumnsRenamed({"pos": "src_pos", "vid": "src"}), "src_pos").join(to.withColumnsRenamed({"pos": "dst_pos", "vid": "dst"}), "dst_pos")
        .groupBy("src", "dst").agg(F.sum("mult").alias("mult"))
    )


def decay(s: Sequence) -> DataFrame:
    """``(vertices, cuts, inserted, appended, share)``: how far a sequence is from a fresh one."""
    v = s.seq.agg(
        F.count(F.lit(1)).alias("vertices"), F.sum(F.when(~F.col("tedge"), 1).otherwise(0)).cast("long").alias("cuts"),
        F.sum(F.when(F.col("phase") == 2, 1).otherwise(0)).cast("long").alias("appended"),
    )
    e = s.nontree.agg(F.coalesce(F.sum(F.when(F.col("origin") == "insert", F.col("mult")).otherwise(0)), F.lit(0)).cast("long").alias("inserted"))
    both = v.crossJoin(e)  # one row each
    return both.select("vertices", "cuts", "inserted", "appended", F.round((F.col("cuts") + F.col("inserted") + F.col("appended")) / F.col("vertices"), 9).alias("share"))


def rebuild(s: Sequence, **how) -> Sequence:
    """A fresh sequence of the current graph."""
    return build_sequence(normalize(current_edges(s).select("src", "dst"), s.seq.filter("live").select("vid"), loops=True), **how)


def _regrow(s: Sequence, low: int, high: int, roots: list[int], extra: list[tuple[int, int]], gone: tuple[int, int] | None = None) -> Sequence:
    """Grow positions [low, high) again from ``roots``; old tree children come first, ``extra`` edges last."""
    if high - low > SLICE_LIMIT:
        raise TooLarge(f"the slice has {high - low} positions; rebuild instead")
    inside = lambda c: (F.col(c) >= low) & (F.col(c) < high)
    rows = s.seq.filter(inside("pos")).toArrow().sort_by("pos")
    vid, up, phase, ords = rows["vid"].to_numpy(), rows["parent_pos"].to_pylist(), rows["phase"].to_pylist(), rows["tree_ord"].to_pylist()
    inner = s.nontree.filter(inside("src_pos") & inside("dst_pos")).toArrow().sort_by([("src_pos", "ascending"), ("adj_ord", "ascending")])
    n = high - low
    out: list[list[tuple[int, int, str]]] = [[] for _ in range(n)]
    for i, p in enumerate(up):
        if p is not None and low <= p and (p, low + i) != gone:
            out[p - low].append((i, ords[i], "build"))
    for a, b, k, m, o in zip(*(inner[c].to_pylist() for c in ("src_pos", "dst_pos", "adj_ord", "mult", "origin")), strict=True):
        out[a - low] += [(b - low, k, o)] * m
    for a, b in extra:
        out[a - low].append((b - low, 1 + max((x[1] for x in out[a - low]), default=0), "insert"))
    flat = [x for row in out for x in row]
    indptr = np.concatenate([[0], np.cumsum([len(r) for r in out])]).tolist()
    f = kernels.grow(n, indptr, [x[0] for x in flat], [(phase[r - low], r - low) for r in roots])
    assert len(f.vertex) == n, "the roots do not reach the whole slice"
    at = np.empty(n, np.int64)
    at[f.vertex] = np.arange(n)
    base_depth = rows["depth"].to_pylist()[0]
    outer_parent = up[0]
    outer_root = rows["root_pos"].to_pylist()[0]
    keep_outer = outer_parent is not None
    table = pa.table({
        "pos": pa.array(range(low, high), pa.int64()), "vid": pa.array(vid[f.vertex], pa.int64()), "pop": pa.array([low + p for p in f.pop], pa.int64()),
        "parent_pos": pa.array([low + p if p >= 0 else (outer_parent if keep_outer else None) for p in f.parent], pa.int64()),
        "depth": pa.array([d + (base_depth if keep_outer else 0) for d in f.depth], pa.int32()),
        "root_pos": pa.array([outer_root if keep_outer else low + r for r in f.root], pa.int64()), "phase": pa.array(f.phase, pa.int8()),
        "tree_ord": pa.array([flat[e][1] if e >= 0 else ords[f.vertex[i]] for i, e in enumerate(f.tree_edge)], pa.int32()),
        "tedge": pa.array([True] * n), "live": pa.array([True] * n),
    })
    moved = s.spark.createDataFrame(pa.table({"old": pa.array(range(low, high), pa.int64()), "new": pa.array(at + low, pa.int64())}))
    rest = s.spark.createDataFrame(pa.table({
        "src_pos": pa.array([low + a for a, _ in f.rest], pa.int64()), "dst_pos": pa.array([low + int(at[flat[e][0]]) for _, e in f.rest], pa.int64()),
        "adj_ord": pa.array([flat[e][1] for _, e in f.rest], pa.int64()), "mult": pa.array([1] * len(f.rest), pa.int64()),
        "origin": pa.array([flat[e][2] for _, e in f.rest], pa.string()),
    }))
    renamed = (
        s.nontree.filter(~(inside("src_pos") & inside("dst_pos")))
        .join(moved.withColumnsRenamed({"old": "src_pos", "new": "sn"}), "src_pos", "left").join(moved.withColumnsRenamed({"old": "dst_pos", "new": "dn"}), "dst_pos", "left")
        .select(F.coalesce("sn", "src_pos").alias("src_pos"), F.coalesce("dn", "dst_pos").alias("dst_pos"), "adj_ord", "mult", "origin")
    )
    seq = s.seq.filter(~inside("pos")).select(*s.seq.columns).unionByName(s.spark.createDataFrame(table).select(*s.seq.columns))
    merged = renamed.unionByName(rest).groupBy("src_pos", "dst_pos", "adj_ord", "origin").agg(F.sum("mult").alias("mult")).select("src_pos", "dst_pos", "adj_ord", "mult", "origin")
    return replace(s, seq=materialize(seq, "seq"), nontree=materialize(merged, "nontree"))


def _one(s: Sequence, vid: int) -> dict:
    return s.seq.filter(F.col("vid") == vid).first().asDict()


def repair(s: Sequence, edge: tuple[int, int]) -> Sequence:
    """Insert ``edge`` and restore the order: a no-op on the order unless the edge is forward-cross.

    Without a common ancestor the slice runs from the source's root to the end of the target's tree.
    """
    if s.patched:
        raise ValueError("repair starts from an unpatched sequence")
    a, b = _one(s, edge[0]), _one(s, edge[1])
    if a["pop"] > b["pos"]:
        return replace(insert_edges(s, s.spark.createDataFrame([edge], "src long, dst long")), patched=False)
    z = lca(s, s.spark.createDataFrame([edge], "a long, b long")).first()["lca"]
    if z is not None:
        top = _one(s, z)
        return _regrow(s, top["pos"], top["pop"], [top["pos"]], [(a["pos"], b["pos"])])
    low = a["root_pos"]
    high = s.seq.filter(F.col("pos") == b["root_pos"]).first()["pop"]
    roots = [r["pos"] for r in s.seq.filter((F.col("pos") >= low) & (F.col("pos") < high) & F.col("parent_pos").isNull()).select("pos").orderBy("pos").collect()]
    return _regrow(s, low, high, roots, [(a["pos"], b["pos"])])


def repair_delete(s: Sequence, edge: tuple[int, int]) -> Sequence:
    """Delete the tree edge ``edge`` and grow its whole root tree again, leftovers as new roots at the end."""
    if s.patched:
        raise ValueError("repair starts from an unpatched sequence")
    a, b = _one(s, edge[0]), _one(s, edge[1])
    if b["parent_pos"] != a["pos"]:
        return replace(delete_edges(s, s.spark.createDataFrame([edge], "src long, dst long")), patched=False)
    top = s.seq.filter(F.col("pos") == b["root_pos"]).first()
    low, high = top["pos"], top["pop"]
    listed = s.nontree.filter((F.col("src_pos") == a["pos"]) & (F.col("dst_pos") == b["pos"]))
    if not listed.isEmpty():  # another copy is in the list and takes the tree edge's place
        return replace(delete_edges(s, s.spark.createDataFrame([edge], "src long, dst long")), patched=False)
    return _regrow(s, low, high, [low, *range(low + 1, high)], [], (a["pos"], b["pos"]))


def shift_cost(before: Sequence, after: Sequence) -> DataFrame:
    """``(moved, distance)`` of vertices between two orders."""
    both = before.seq.select("vid", F.col("pos").alias("p")).join(after.seq.select("vid", F.col("pos").alias("q")), "vid")
    gap = F.abs(F.col("q") - F.col("p"))
    return both.agg(F.sum(F.when(gap > 0, 1).otherwise(0)).cast("long").alias("moved"), F.coalesce(F.sum(gap), F.lit(0)).cast("long").alias("distance"))


@dataclass(frozen=True)
class RebuildPolicy:
    """Rebuild after ``every`` batches, or once the decay share passes ``max_decay``."""

    every: int | None = None
    max_decay: float = 0.2


def apply_updates(s: Sequence, updates: DataFrame) -> Sequence:
    """One batch of ``(op, src, dst, vid, seqno)``: the last operation per edge or vertex counts, by ts first if there is one.

    op: insert_edge, delete_edge, insert_vertex, delete_vertex. Unknown ends of inserted edges are appended.
    """
    last = Window.partitionBy(F.coalesce(F.col("vid").cast("string"), F.concat_ws(">", "src", "dst"))).orderBy(*(F.desc(c) for c in ("ts", "seqno") if c in updates.columns))
    now = materialize(updates.withColumn("k", F.row_number().over(last)).filter("k = 1").drop("k"), "updates")
    # No-ops are taken out: an edge that is there already, one that is not there to delete.
    have = current_edges(s).select("src", "dst")
    ins = materialize(now.filter("op = 'insert_edge'").select("src", "dst").join(have, ["src", "dst"], "left_anti"), "inserts")
    gone = now.filter("op = 'delete_edge'").select("src", "dst").join(have, ["src", "dst"], "left_semi")
    new_v = now.filter("op = 'insert_vertex'").select("vid").unionByName(ins.select(F.col("src").alias("vid"))).unionByName(ins.select(F.col("dst").alias("vid")))
    s = insert_vertices(s, new_v)
    s = delete_edges(s, gone, all_copies=True)
    s = insert_edges(s, ins)
    return delete_vertices(s, now.filter("op = 'delete_vertex'").select("vid"))


def maintain(s: Sequence, batches: list[DataFrame], policy: RebuildPolicy = RebuildPolicy()) -> tuple[Sequence, list[dict]]:
    """Apply batches lazily and rebuild as the policy says; returns the sequence and one log row per batch."""
    log = []
    for k, batch in enumerate(batches, 1):
        s = apply_updates(s, batch)
        state = decay(s).first().asDict()
        due = bool(policy.every and k % policy.every == 0) or state["share"] > policy.max_decay
        if due:
            s = rebuild(s)
        log.append(state | {"batch": k, "rebuilt": due})
    return s, log


def compare_maintenance(g: Graph, inserted: list[tuple[int, int]], deleted: list[tuple[int, int]] = ()) -> DataFrame:
    """``(op, way, seconds, seconds_an_edge, moved, distance, share)``: edges inserted, and others deleted, lazily, with repair, and with one rebuild."""
    import time

    first = build_sequence(g)
    out = []
    for op, edges, lazy, fix in (("insert", list(inserted), insert_edges, repair), ("delete", list(deleted), delete_edges, repair_delete)):
        if not edges:
            continue
        for way in ("lazy", "repair", "rebuild"):
            began, s = time.perf_counter(), first
            if way == "repair":
                for e in edges:
                    s = fix(s, e)
            else:
                s = lazy(s, g.spark.createDataFrame(edges, "src long, dst long"))
                s = rebuild(s) if way == "rebuild" else s
            s.seq.count()
            spent = time.perf_counter() - began
            out.append((op, way, spent, spent / len(edges), *shift_cost(first, s).first(), decay(s).first()["share"]))
    return g.spark.createDataFrame(out, "op string, way string, seconds double, seconds_an_edge double, moved long, distance long, share double")
