"""Pop-interval sequences: construction in tiers, the structure they carry, and its laws.

A sequence puts every vertex at its depth-first visit index ``pos`` and stamps it with ``pop``, the
index that follows its subtree, so a subtree is the half-open range ``[pos, pop)``. Tree edges are
implicit in the ranges; all other edges are kept in ``nontree`` between positions.

Tiers:
``whole``: vertices and edges fit one task, one kernel run makes the sequence;
``component``: each weakly connected component fits one task, and since a tree never leaves its
component, trees sorted by (phase, root) and laid end to end are the same sequence;
``semi_external``: the vertices fit one task, the edges do not; rounds of restructuring a forest, each in one task;
``block``: nothing fits; a forest per block of vertices, edges across blocks are non-tree.
"""

from __future__ import annotations

from collections.abc import Sequence as Seq
from dataclasses import dataclass, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from stackline.operators import kernels
from stackline.operators.components import wcc
from stackline.operators.scans import covering, running
from stackline.runtime import materialize, on_release
from stackline.sources.graphs import Graph, dense_rank, graph, normalize

#: Vertices plus edges up to which components are not looked for.
WHOLE_LIMIT = 2_000_000
#: Vertices plus edges that one task takes: typed arrays and their Arrow input are about 80 bytes each.
TASK_LIMIT = 80_000_000
#: Vertices whose forest one task takes, at about 150 bytes each.
VERTEX_LIMIT = 50_000_000


@dataclass(frozen=True)
class Sequence:
    """``seq(pos, vid, pop, parent_pos, depth, root_pos, phase, tree_ord, tedge, live)`` and
    ``nontree(src_pos, dst_pos, adj_ord, mult, origin)``; tier and patches say what may run on it."""

    seq: DataFrame
    nontree: DataFrame
    tier: str
    patched: bool = False

    @property
    def spark(self) -> SparkSession:
        return self.seq.sparkSession


def plan_tier(g: Graph, whole: int = WHOLE_LIMIT, task: int = TASK_LIMIT, vertices: int = VERTEX_LIMIT) -> tuple[str, DataFrame | None]:
    """Tier by counts alone; components are only found when the whole is too large for one task."""
    n, m = g.vertices.count(), g.edges.count()
    if n + m <= whole:
        return "whole", None
    comp = materialize(wcc(g.vertices, g.edges), "wcc")
    size = comp.groupBy("comp").count().withColumnRenamed("count", "c")
    load = (
        g.edges.join(comp.withColumnRenamed("vid", "src"), "src").groupBy("comp").count().join(size, "comp", "right")
        .agg(F.max(F.coalesce("count", F.lit(0)) + F.col("c"))).first()[0]
    )
    return ("component" if load <= task else "semi_external" if n <= vertices else "block"), comp


#: Vertices plus edges up to which one task counts the trees of a whole graph, of which it holds the ends of edges only.
COUNT_LIMIT = 8_000_000


def tree_counts(g: Graph, whole: int = COUNT_LIMIT) -> DataFrame:
    """One row ``(n, trees, components)``: the trees of the two-phase sequence and of the symmetrised graph, without laying them out.

    Trees and weak components lie within blocks of whole components, so the counts of the blocks add up. A graph with a
    component that no task takes is counted on its sequence.
    """
    tier, comp = plan_tier(g, whole)
    if tier not in ("whole", "component"):
        row = coverage(build_sequence(g)).select((F.col("covered") + F.col("trees")).cast("long").alias("n"), F.col("trees").cast("long").alias("trees"))
        return row.crossJoin(comp.agg(F.count_distinct("comp").alias("components")))  # one row each
    if tier == "whole":
        place = g.vertices.select("vid", F.lit(0).alias("block"))
        inside = g.edges.select("src", "dst", F.lit(0).alias("home"))
    else:
        parts = int(g.spark.conf.get("spark.sql.shuffle.partitions"))
        place = comp.select("vid", F.pmod(F.xxhash64("comp"), F.lit(4 * parts)).cast("int").alias("block"))
        inside = g.edges.select("src", "dst").join(place.withColumnsRenamed({"vid": "src", "block": "home"}), "src")

    def run(x: pa.Table, y: pa.Table) -> pa.Table:
        vid = np.sort(x["vid"].to_numpy())
        src, dst = (np.searchsorted(vid, y[c].to_numpy()) for c in ("src", "dst"))
        trees, components = kernels.count_trees(len(vid), src, dst)
        return pa.table({"n": [len(vid)], "trees": [trees], "components": [components]})

    rows = place.groupBy("block").cogroup(inside.groupBy("home")).applyInArrow(lambda x, y: run(x, y), "n long, trees long, components long")
    return materialize(rows, "counts").agg(*(F.coalesce(F.sum(c), F.lit(0)).cast("long").alias(c) for c in ("n", "trees", "components")))


def _roots(g: Graph, roots) -> DataFrame:
    """``(vid, phase, rk)``: roots are tried by (phase, rk); vertices absent here are never roots."""
    if roots == "label":
        return g.vertices.select("vid", F.lit(0).alias("phase"), F.col("vid").alias("rk"))
    if roots == "two_phase":
        entered = g.edges.select(F.col("dst").alias("vid"), F.lit(1).alias("in_")).distinct()
        return g.vertices.join(entered, "vid", "left").select("vid", F.coalesce("in_", F.lit(0)).alias("phase"), F.col("vid").alias("rk"))
    if roots == "source_scc":
        from stackline.operators.scc import scc_labels

        labels = scc_labels(g)
        a, b = labels.withColumnsRenamed({"vid": "src", "scc": "a"}), labels.withColumnsRenamed({"vid": "dst", "scc": "b"})
        entered = g.edges.join(a, "src").join(b, "dst").filter("a <> b").select(F.col("b").alias("scc")).distinct()
        heads = labels.join(entered, "scc", "left_anti").groupBy("scc").agg(F.min("vid").alias("vid"))
        return g.vertices.join(heads.select("vid", F.lit(0).alias("head")), "vid", "left").select(
            "vid", F.coalesce("head", F.lit(1)).alias("phase"), F.col("vid").alias("rk")
        )
    listed = g.spark.createDataFrame([(int(v), 0, i) for i, v in enumerate(roots)], "vid long, phase int, rk long")
    return listed.join(g.vertices.select("vid"), "vid", "left_semi")


_BARE = "pos long, vid long, pop long, parent_pos long, depth int, root_pos long, phase tinyint"


def _regrown(vertices: pa.Table, edges: pa.Table) -> pa.Table:
    """The forest of these roots (those with a phase, by phase and rank) over few edges, in visit order."""
    vertices = vertices.sort_by("vid")
    vid = vertices["vid"].to_numpy()
    phase, rk = (vertices[c].fill_null(-1).to_numpy() for c in ("phase", "rk"))
    if edges.num_rows:
        edges = edges.sort_by([("src", "ascending"), ("late", "ascending"), ("key", "ascending")])
    src, dst = (np.searchsorted(vid, edges[c].to_numpy()) for c in ("src", "dst"))
    indptr, indices = kernels.csr(len(vid), src, dst)
    may = np.flatnonzero(phase >= 0)
    may = may[np.lexsort((rk[may], phase[may]))]
    # Roots keep their order: in later rounds the rank is the earlier position, whatever the phase.
    f = kernels.grow(len(vid), kernels.ints(indptr), kernels.ints(indices), zip(phase[may].tolist(), may.tolist(), strict=True))
    vertex, up = np.array(f.vertex, np.int64), np.array(f.parent, np.int64)
    return pa.table({
        "pos": pa.array(np.arange(len(vertex))), "vid": pa.array(vid[vertex], pa.int64()), "pop": pa.array(np.array(f.pop, np.int64)),
        "parent_pos": pa.array(up, pa.int64(), mask=up < 0), "depth": pa.array(np.array(f.depth, np.int32)),
        "root_pos": pa.array(np.array(f.root, np.int64)), "phase": pa.array(np.array(f.phase, np.int8)),
    })


_REC = "rec int, a long, b long, c long, d long, e long, f long, g long, h long"


def _forest(window: int | None):
    """Cogrouped (vertices, edges) of one bucket -> tagged rows: 0 a vertex, 1 an edge beside the tree."""

    def build(vertices: pa.Table, edges: pa.Table) -> pa.Table:
        vid = np.sort(vertices["vid"].to_numpy())
        order = np.argsort(vertices["vid"].to_numpy(), kind="stable")
        phase, rk = (vertices[c].to_numpy(zero_copy_only=False)[order] for c in ("phase", "rk"))
        src, dst = (np.searchsorted(vid, edges[c].to_numpy()) for c in ("src", "dst"))
        ranks, mult = edges["adj_ord"].to_numpy(), edges["mult"].to_numpy()
        by = np.lexsort((ranks, src))
        src, dst, ranks, mult = src[by], dst[by], ranks[by], mult[by]
        indptr, indices = kernels.csr(len(vid), src, dst)
        may = np.flatnonzero(phase >= 0)
        may = may[np.lexsort((rk[may], phase[may]))]
        both = None
        if window:
            both = [set() for _ in vid]
            for s, d in zip(src.tolist(), dst.tolist(), strict=True):
                both[s].add(d)
                both[d].add(s)
        f = kernels.grow(len(vid), kernels.ints(indptr), kernels.ints(indices), zip(phase[may].tolist(), may.tolist(), strict=True), window, both)
        root = np.array(f.root, np.int64)
        at = np.full(len(vid), -1, np.int64)
        at[f.vertex] = np.arange(len(f.vertex))
        here = np.arange(len(f.vertex))
        edge = np.array(f.tree_edge, np.int64)
        up = np.array(f.parent, np.int64)
        rows = [
            np.zeros(len(here), np.int64), vid[np.array(f.vertex, np.int64)[root]] if len(here) else here, np.array(f.phase, np.int64),
            here - root, vid[f.vertex] if len(here) else here, np.array(f.pop, np.int64) - root, np.where(up >= 0, up - root, -1),
            np.array(f.depth, np.int64), np.where(edge >= 0, ranks[edge] if len(ranks) else 0, 0),
        ]
        more = np.flatnonzero(edge >= 0)
        more = more[mult[edge[more]] > 1] if len(mult) else more[:0]  # further copies of tree edges
        p = np.concatenate([f.rest_pos, up[more]])
        e = np.concatenate([f.rest_edge, edge[more]])
        k = np.concatenate([mult[f.rest_edge], mult[edge[more]] - 1]) if len(e) else e
        q = at[dst[e]] if len(e) else e
        head = lambda x: vid[np.array(f.vertex, np.int64)[root[x]]] if len(x) else x
        kept = [
            np.ones(len(p), np.int64), head(p), p - root[p] if len(p) else p, head(q), q - root[q] if len(q) else q,
            ranks[e] if len(e) else e, k, np.zeros(len(p), np.int64), np.zeros(len(p), np.int64),
        ]
        cols = [np.concatenate([a, b]) for a, b in zip(rows, kept, strict=True)]
        return pa.table([pa.array(c, pa.int32() if i == 0 else pa.int64()) for i, c in enumerate(cols)], names=list("rabcdefgh"[i] if i else "rec" for i in range(9)))

    return build


def build_sequence(g: Graph, roots="two_phase", child_rule: str = "adjacency", tier: str = "auto", window: int = 5,
                   blocks: int | None = None, max_rounds: int = 64, batch: int = 1_000_000, place: DataFrame | None = None) -> Sequence:
    """Sequence of a graph; see the module for tiers.

    place: ``(vid, bucket)`` of the block tier, for instance by host or community; by default ranges of vertices, and
    as few blocks as fit tasks, since every edge between blocks is lost to the forest.

    roots: ``two_phase`` (vertices without in-edges first, then the rest), ``label``, ``source_scc``
    (one root per source component, the least number of trees), or a list of vertices, which covers
    only what they reach. child_rule: ``adjacency`` (list order), ``weight`` (least weight first), or
    ``connected`` (most edges to the last ``window`` vertices).
    """
    comp = None
    if tier == "auto":
        tier, comp = plan_tier(g)
    elif tier == "component":
        comp = wcc(g.vertices, g.edges)
    if child_rule == "weight":
        g = Graph(g.vertices, g.edges.withColumn("adj_ord", F.row_number().over(Window.partitionBy("src").orderBy("w", "dst"))))
    spark = g.spark
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    if tier == "semi_external":
        return _semi_external(g, roots, max_rounds, batch)
    if tier == "whole":
        bucket = F.lit(0)
        place = g.vertices.select("vid", bucket.alias("bucket"))
    elif tier == "component":
        place = comp.select("vid", F.pmod(F.xxhash64("comp"), F.lit(4 * parts)).cast("int").alias("bucket"))
    elif tier == "block":
        if place is None:
            if blocks is None:
                blocks = max(2, -(-2 * (g.vertices.count() + g.edges.count()) // TASK_LIMIT))
            place = g.vertices.select("vid").repartitionByRange(blocks, "vid").select("vid", F.spark_partition_id().alias("bucket"))
    else:
        raise ValueError(f"no tier {tier}")
    if tier != "whole":
        place = materialize(place, "place")
    verts = g.vertices.select("vid").join(_roots(g, roots), "vid", "left").join(place, "vid").select(
        "bucket", "vid", F.coalesce("phase", F.lit(-1)).cast("long").alias("phase"), F.coalesce("rk", F.lit(-1)).cast("long").alias("rk")
    )
    edges = g.edges.select("src", "dst", F.col("adj_ord").cast("long").alias("adj_ord"), F.col("mult").cast("long").alias("mult"))
    if tier == "whole":
        inside, across = edges.withColumn("bucket", F.lit(0)), None
    else:
        a = place.withColumnsRenamed({"vid": "src", "bucket": "bucket"})
        b = place.withColumnsRenamed({"vid": "dst", "bucket": "other"})
        both = edges.join(a, "src").join(b, "dst")
        inside, across = both.filter("bucket = other").drop("other"), both.filter("bucket <> other").drop("other", "bucket")
    shape = verts.groupBy("bucket").cogroup(inside.groupBy("bucket"))
    kernel = _forest(window if child_rule == "connected" else None)
    rows = materialize(shape.applyInArrow(lambda x, y: kernel(x, y), _REC), "forest")
    order = {int(v): i for i, v in enumerate(roots)} if not isinstance(roots, str) else None
    seq, nontree = _stitch(rows, order)
    if across is not None and tier == "block":
        seq = materialize(seq, "seq")
        to = seq.select("vid", "pos")
        far = (
            across.join(to.withColumnsRenamed({"vid": "src", "pos": "src_pos"}), "src").join(to.withColumnsRenamed({"vid": "dst", "pos": "dst_pos"}), "dst")
            .select("src_pos", "dst_pos", "adj_ord", "mult", F.lit("across").alias("origin"))
        )
        nontree = nontree.unionByName(far)
    return Sequence(materialize(seq, "seq"), materialize(nontree, "nontree"), tier)


def _stitch(rows: DataFrame, order: dict[int, int] | None) -> tuple[DataFrame, DataFrame]:
    """Whole trees laid end to end by (phase, root): offsets are a running sum over ranked trees."""
    v = rows.filter("rec = 0")
    trees = v.groupBy(F.col("a").alias("root"), F.col("b").alias("phase")).agg(F.count(F.lit(1)).alias("size"))
    if order is not None:
        known = rows.sparkSession.createDataFrame(list(order.items()), "root long, i long")
        key = trees.join(known, "root").withColumn("key", F.struct("phase", "i"))
    else:
        key = trees.withColumn("key", F.struct("phase", "root"))
    ranked = dense_rank(key.select("root", "size", "key"), "key", "tree")
    off = running(ranked, "size", "upto", pos="tree").select("root", (F.col("upto") - F.col("size")).cast("long").alias("base"))
    off = materialize(off, "trees")
    seq = v.join(off.withColumnRenamed("root", "a"), "a").select(
        (F.col("base") + F.col("c")).alias("pos"), F.col("d").alias("vid"), (F.col("base") + F.col("e")).alias("pop"),
        F.when(F.col("f") >= 0, F.col("base") + F.col("f")).alias("parent_pos"), F.col("g").cast("int").alias("depth"),
        F.col("base").alias("root_pos"), F.col("b").cast("tinyint").alias("phase"), F.col("h").cast("int").alias("tree_ord"),
        F.lit(True).alias("tedge"), F.lit(True).alias("live"),
    )
    nontree = (
        rows.filter("rec = 1").join(off.withColumnsRenamed({"root": "a", "base": "x"}), "a").join(off.withColumnsRenamed({"root": "c", "base": "y"}), "c")
        .select((F.col("x") + F.col("b")).alias("src_pos"), (F.col("y") + F.col("d")).alias("dst_pos"), F.col("e").alias("adj_ord"), F.col("f").alias("mult"), F.lit("build").alias("origin"))
    )
    return seq, nontree


def _semi_external(g: Graph, roots, max_rounds: int, batch: int) -> Sequence:
    """Spanning forest in one task, edges outside: take offenders pop(u) <= pos(v) in batches, grow again.

    Old children come first. Edges that offended once stay in the task as long as it has room, so they do not
    come back. Each round is one task over the forest and those edges, and a table; the driver sees counts only. If
    offenders are left after ``max_rounds``, the block tier is used.
    """
    if g.vertices.count() > VERTEX_LIMIT:
        return build_sequence(g, roots, tier="block")
    start = materialize(_roots(g, roots).select("vid", F.col("phase").cast("long").alias("phase"), F.col("rk").cast("long").alias("rk")), "roots")
    vertices = materialize(g.vertices.select("vid", F.lit(0).alias("all")), "vertices")
    none = "src long, dst long, late int, key long"
    forest, bare, held, size = g.spark.createDataFrame([], none), None, None, 0
    for _ in range(max_rounds):
        given = vertices.join(start, "vid", "left").groupBy("all").cogroup(forest.withColumn("every", F.lit(0)).groupBy("every"))
        bare = materialize(given.applyInArrow(lambda v, e: _regrown(v, e), _BARE), "forest")
        a, b = bare.select(F.col("vid").alias("src"), F.col("pop").alias("pop_u")), bare.select(F.col("vid").alias("dst"), F.col("pos").alias("pos_v"))
        offend = g.edges.select("src", "dst").join(a, "src").join(b, "dst", "left").filter("pos_v IS NULL OR pop_u <= pos_v")
        bad = materialize(offend.select("src", "dst").orderBy("src", "dst").limit(batch), "offenders")
        more = bad.count()
        if not more:
            break
        held, size = (held.unionByName(bad), size + more) if held is not None and size + more <= TASK_LIMIT // 2 else (bad, more)
        up = bare.select(F.col("pos").alias("parent_pos"), F.col("vid").alias("src"))
        old = bare.join(up, "parent_pos").select("src", F.col("vid").alias("dst"), F.lit(0).alias("late"), F.col("pos").alias("key"))
        forest = old.unionByName(held.select("src", "dst", F.lit(1).alias("late"), F.col("dst").alias("key")))
        start = bare.filter("parent_pos IS NULL").select("vid", F.col("phase").cast("long").alias("phase"), F.col("pos").alias("rk"))
    else:
        return build_sequence(g, roots, tier="block")
    to = bare.select("vid", "pos", "parent_pos")
    placed = g.edges.join(to.select(F.col("vid").alias("src"), F.col("pos").alias("src_pos")), "src").join(
        to.select(F.col("vid").alias("dst"), F.col("pos").alias("dst_pos"), F.col("parent_pos").alias("up")), "dst"
    )
    is_tree = F.coalesce(F.col("up") == F.col("src_pos"), F.lit(False))
    by = placed.filter(is_tree).select(F.col("dst_pos").alias("pos"), F.col("adj_ord").cast("int").alias("tree_ord"))
    seq = bare.join(by, "pos", "left").select(
        "pos", "vid", "pop", "parent_pos", "depth", "root_pos", "phase", F.coalesce("tree_ord", F.lit(0)).alias("tree_ord"),
        F.lit(True).alias("tedge"), F.lit(True).alias("live"),
    )
    rest = placed.withColumn("mult", F.col("mult") - F.when(is_tree, 1).otherwise(0)).filter("mult > 0").select(
        "src_pos", "dst_pos", F.col("adj_ord").cast("long").alias("adj_ord"), F.col("mult").cast("long").alias("mult"), F.lit("build").alias("origin")
    )
    return Sequence(materialize(seq, "seq"), materialize(rest, "nontree"), "semi_external")


_KEPT: dict[tuple, Sequence] = {}
on_release(_KEPT.clear)


def sequence(spark: SparkSession, sf_dir: str, name: str, **how) -> Sequence:
    """Sequence of a named graph, made once per session, folder and way."""
    key = (spark.sparkContext.applicationId, sf_dir, name, *sorted((k, str(v)) for k, v in how.items()))
    if key not in _KEPT:
        _KEPT[key] = build_sequence(graph(spark, sf_dir, name), **how)
    return _KEPT[key]


def tree_sequence(parents: DataFrame) -> DataFrame:
    """Sequence of a tree given as ``(path, node)`` rows, path being the keys from the root, no iteration.

    Sorting by path is the depth-first order; pop is the position plus the number of rows in the subtree.
    """
    ranked = materialize(dense_rank(parents.select("path", "node"), "path", "pos"), "paths")
    above = ranked.select(F.explode(F.transform(F.sequence(F.lit(1), F.size("path")), lambda k: F.slice("path", F.lit(1), k))).alias("path"))
    size = above.groupBy("path").agg(F.count(F.lit(1)).alias("n"))
    up = ranked.select(F.col("path").alias("pp"), F.col("pos").alias("parent_pos"))
    return ranked.join(size, "path").join(up, F.slice("path", F.lit(1), F.greatest(F.size("path") - 1, F.lit(1))) == F.col("pp"), "left").select(
        "node", "pos", (F.col("pos") + F.col("n")).cast("long").alias("pop"),
        F.when(F.size("path") > 1, F.col("parent_pos")).alias("parent_pos"), (F.size("path") - 1).cast("int").alias("depth"),
    )


# ------------------------------------------------------------------------------- structure


def placed_edges(g: Graph, s: Sequence) -> DataFrame:
    """Edges with both ends' positions and pops and the tree mark."""
    to = s.seq.select("vid", "pos", "pop", "parent_pos")
    return (
        g.edges.join(to.select(F.col("vid").alias("src"), F.col("pos").alias("src_pos"), F.col("pop").alias("src_pop")), "src")
        .join(to.select(F.col("vid").alias("dst"), F.col("pos").alias("dst_pos"), F.col("pop").alias("dst_pop"), F.col("parent_pos").alias("dst_parent")), "dst")
        .withColumn("is_tree", F.coalesce(F.col("dst_parent") == F.col("src_pos"), F.lit(False)))
    )


def split_edges(g: Graph, s: Sequence) -> DataFrame:
    return placed_edges(g, s).select("src", "dst", "src_pos", "dst_pos", "is_tree")


def classify_edges(g: Graph, s: Sequence) -> DataFrame:
    """``(src, dst, cls)``: tree, self, forward, back, cross (to an earlier subtree), forward_cross (to a later one)."""
    sp, so, dp, do = (F.col(c) for c in ("src_pos", "src_pop", "dst_pos", "dst_pop"))
    cls = (
        F.when(F.col("is_tree"), "tree").when(sp == dp, "self").when((sp < dp) & (dp < so), "forward")
        .when((dp < sp) & (sp < do), "back").when(so <= dp, "forward_cross").otherwise("cross")
    )
    return placed_edges(g, s).select("src", "dst", "src_pos", "dst_pos", cls.alias("cls"), "mult")


def coverage(s: Sequence) -> DataFrame:
    n, t = F.count(F.lit(1)), F.sum(F.when(F.col("parent_pos").isNull(), 1).otherwise(0)).cast("long")
    return s.seq.agg(n.alias("n"), t.alias("trees"), (n - t).alias("covered"))


def tree_count_bounds(g: Graph, s: Sequence) -> DataFrame:
    """Vertices without in-edges <= source components <= trees."""
    from stackline.operators.scc import source_components

    zero = g.vertices.join(g.edges.select(F.col("dst").alias("vid")).distinct(), "vid", "left_anti").agg(F.count(F.lit(1)).alias("zero_in"))
    sources = source_components(g).agg(F.count(F.lit(1)).alias("source_scc"))
    return zero.crossJoin(sources).crossJoin(coverage(s).select("trees"))  # three frames of one row


def is_descendant(s: Sequence, pairs: DataFrame) -> DataFrame:
    """``(a, b)`` vertex pairs with ``below``: b lies in the subtree of a."""
    to = s.seq.select("vid", "pos", "pop")
    return (
        pairs.join(to.select(F.col("vid").alias("a"), F.col("pos").alias("pa"), F.col("pop").alias("oa")), "a")
        .join(to.select(F.col("vid").alias("b"), F.col("pos").alias("pb")), "b")
        .select("a", "b", ((F.col("pb") >= F.col("pa")) & (F.col("pb") < F.col("oa"))).alias("below"))
    )


def subtree(s: Sequence, vid: int) -> DataFrame:
    top = s.seq.filter(F.col("vid") == vid).select("pos", "pop").first()
    if top is None:
        return s.seq.limit(0)
    return s.seq.filter((F.col("pos") >= top["pos"]) & (F.col("pos") < top["pop"]))


def next_after(s: Sequence) -> DataFrame:
    """``(vid, next_vid)``: the vertex that is tried after each vertex's subtree is done."""
    nxt = s.seq.select(F.col("pos").alias("pop"), F.col("vid").alias("next_vid"))
    return s.seq.select("vid", "pop").join(nxt, "pop", "left").select("vid", "pop", "next_vid")


def subtree_sizes(s: Sequence) -> DataFrame:
    return s.seq.select("vid", (F.col("pop") - F.col("pos")).alias("size"), "depth")


def derive_parent(s: Sequence) -> DataFrame:
    """Parent of each position from the intervals alone: the last earlier position whose pop reaches as far.

    Runs of positions are scanned with a stack; what is still open at the start of a run comes from the
    intervals that cross its border, found by an interval join on one point per run.
    """
    block = 1 << 16
    rows = s.seq.select("pos", "pop", F.floor(F.col("pos") / block).alias("blk"))
    border = rows.select("blk").distinct().select("blk", (F.col("blk") * block - 1).alias("at")).filter("at >= 0")
    open_ = covering(border, s.seq.select("pos", "pop"), "at").filter(F.col("pop") > F.col("at") + 1).select("blk", "pos", "pop")
    all_rows = rows.select("blk", "pos", "pop", F.lit(True).alias("own")).unionByName(open_.select("blk", "pos", "pop", F.lit(False).alias("own")))

    def scan(t: pa.Table) -> pa.Table:
        t = t.sort_by("pos")
        pos, pop, own = t["pos"].to_pylist(), t["pop"].to_pylist(), t["own"].to_pylist()
        stack: list[int] = []
        out_pos, out_parent = [], []
        for i, p in enumerate(pos):
            while stack and pop[stack[-1]] <= p:
                stack.pop()
            if own[i]:
                out_pos.append(p)
                out_parent.append(pos[stack[-1]] if stack else None)
            stack.append(i)
        return pa.table({"pos": pa.array(out_pos, pa.int64()), "parent_pos": pa.array(out_parent, pa.int64())})

    return all_rows.groupBy("blk").applyInArrow(scan, "pos long, parent_pos long")


def double_clock(s: Sequence) -> DataFrame:
    """Interval of a clock that ticks on every push and every pop, in closed form."""
    return s.seq.select("vid", (2 * F.col("pos") - F.col("depth")).cast("long").alias("left_tick"), (2 * F.col("pop") - 1 - F.col("depth")).cast("long").alias("right_tick"))


def validate(g: Graph, s: Sequence) -> DataFrame:
    """``(law, violations)``: a permutation, nested intervals, parents that enclose and are edges, no forward-cross edge."""
    seq, n = s.seq, s.seq.count()
    one = lambda df, law: df.agg(F.count(F.lit(1)).alias("violations")).select(F.lit(law).alias("law"), "violations")
    up = seq.select(F.col("pos").alias("pp"), F.col("pop").alias("po"), F.col("vid").alias("src"))
    withp = seq.filter("parent_pos IS NOT NULL").join(up, F.col("parent_pos") == F.col("pp"))
    repeated = seq.groupBy("pos").count().filter("count > 1")
    edges = placed_edges(g, s)
    return (
        one(seq.filter((F.col("pos") < 0) | (F.col("pos") >= n)), "position_range").unionByName(one(repeated, "position_unique"))
        .unionByName(one(seq.filter("pop <= pos"), "pop_after_pos"))
        .unionByName(one(withp.filter("NOT (pp < pos AND pop <= po)"), "nested_in_parent"))
        .unionByName(one(withp.withColumnRenamed("vid", "dst").join(g.edges.select("src", "dst"), ["src", "dst"], "left_anti"), "parent_is_edge"))
        .unionByName(one(edges.filter("src_pop <= dst_pos"), "no_forward_cross"))
        .unionByName(one(seq.filter("parent_pos IS NULL AND depth <> 0"), "roots_at_depth_zero"))
    )


def running_example(spark: SparkSession) -> Graph:
    """A ten-vertex graph whose sequence is 0 1 3 8 2 5 6 9 4 and, by itself, 7."""
    tree = [(0, 1), (1, 3), (3, 8), (8, 2), (2, 5), (2, 6), (8, 9), (1, 4)]
    other = [(2, 3), (5, 2), (9, 1)]
    rows = [(a, b, i + 1) for i, (a, b) in enumerate(tree + other)]
    pairs = spark.createDataFrame(rows, "src long, dst long, adj_ord int")
    edges = pairs.select("src", "dst", "adj_ord", F.lit(1.0).alias("w"), F.lit(1).alias("mult"))
    return Graph(spark.range(10).select(F.col("id").alias("vid")), edges)


__all__ = ["Sequence", "build_sequence", "sequence", "normalize", "replace", "Seq"]
