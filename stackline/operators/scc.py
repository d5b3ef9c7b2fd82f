"""Strongly connected components: by replay of a sequence, guarded, classic, and fully distributed."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from stackline.operators import kernels
from stackline.operators.components import wcc
from stackline.operators.sequence import Sequence, build_sequence
from stackline.operators.traverse import TooLarge, on_graph
from stackline.runtime import materialize
from stackline.sources.graphs import Graph


class NotAdmitted(ValueError):
    """The sequence is not one that the unguarded replay is right for."""


def buckets(s: Sequence) -> tuple[DataFrame, DataFrame]:
    """Sequence and list rows with the bucket of their weak component; trees are its vertices."""
    if s.tier == "whole":
        zero = F.lit(0).alias("bucket")
        return s.seq.select("*", zero), s.nontree.select("*", zero)
    tree = s.seq.select("pos", "root_pos")
    links = (
        s.nontree.join(tree.withColumnsRenamed({"pos": "src_pos", "root_pos": "src"}), "src_pos")
        .join(tree.withColumnsRenamed({"pos": "dst_pos", "root_pos": "dst"}), "dst_pos").filter("src <> dst").select("src", "dst").distinct()
    )
    parts = 4 * int(s.spark.conf.get("spark.sql.shuffle.partitions"))
    comp = wcc(tree.select(F.col("root_pos").alias("vid")), links).select(F.col("vid").alias("root_pos"), F.pmod(F.xxhash64("comp"), F.lit(parts)).alias("bucket"))
    seq = materialize(s.seq.join(comp, "root_pos"), "bucketed")
    return seq, s.nontree.join(seq.select(F.col("pos").alias("src_pos"), "bucket"), "src_pos")


def per_bucket(s: Sequence, kernel, schema: str) -> DataFrame:
    """Run ``kernel(pos, seq table, indptr, indices)`` per bucket; indices are places in ``pos``."""
    seq, rest = buckets(s)

    def over(v: pa.Table, e: pa.Table) -> pa.Table:
        v = v.sort_by("pos")
        pos = v["pos"].to_numpy()
        if e.num_rows:
            e = e.sort_by([("src_pos", "ascending"), ("adj_ord", "ascending")])
            times = e["mult"].to_numpy()
            src, dst = (np.repeat(np.searchsorted(pos, e[c].to_numpy()), times) for c in ("src_pos", "dst_pos"))
        else:
            src = dst = np.zeros(0, np.int64)
        indptr, indices = kernels.csr(len(pos), src, dst)
        return kernel(pos, v, kernels.ints(indptr), kernels.ints(indices))

    rest = rest.withColumnRenamed("bucket", "home")  # a name of its own: both sides come from one frame
    return seq.groupBy("bucket").cogroup(rest.groupBy("home")).applyInArrow(lambda v, e: over(v, e), schema)


def local_pops(pos: np.ndarray, v: pa.Table) -> list[int]:
    """Pops as places in ``pos``: subtrees are contiguous there too."""
    return kernels.ints(np.searchsorted(pos, v["pop"].to_numpy()))


def local_parents(pos: np.ndarray, v: pa.Table) -> list[int]:
    up = v["parent_pos"].fill_null(-1).to_numpy()
    return kernels.ints(np.where(up < 0, -1, np.searchsorted(pos, up)))


def admit(s: Sequence) -> None:
    """Raise unless the sequence is as constructed: no patch, no block borders."""
    if s.patched or s.tier == "block":
        raise NotAdmitted(f"replay needs a sequence as constructed; this one is {'patched' if s.patched else 'of block tier'}")


def canonical(rows: DataFrame) -> DataFrame:
    """``(vid, raw)`` -> ``(vid, scc)`` named by the least vid."""
    least = rows.groupBy("raw").agg(F.min("vid").alias("scc"))
    return rows.join(least, "raw").select("vid", "scc")


def scc_replay(s: Sequence) -> DataFrame:
    """``(vid, scc)`` by one scan with no visited test."""
    admit(s)

    def kernel(pos, v, indptr, indices):
        comp = np.array(kernels.replay_scc(local_pops(pos, v), indptr, indices), np.int64)
        return pa.table({"vid": v["vid"], "raw": pos[comp] if len(pos) else pos})

    return canonical(per_bucket(s, kernel, "vid long, raw long"))


def scc_guarded(s: Sequence) -> DataFrame:
    """``(vid, scc)`` on any sequence, patched ones included: both sites test for visited."""

    def kernel(pos, v, indptr, indices):
        cut = (~v["tedge"].to_numpy(zero_copy_only=False).astype(bool)).tolist()
        comp = np.array(kernels.guarded_scc(kernels.SequenceWalker(local_pops(pos, v), indptr, indices, cut), range(len(pos))), np.int64)
        live = v["live"].to_numpy(zero_copy_only=False).astype(bool)
        return pa.table({"vid": v["vid"].to_numpy()[live], "raw": (pos[comp] if len(pos) else pos)[live]})

    return canonical(materialize(per_bucket(s, kernel, "vid long, raw long"), "guarded"))


def scc_classic(g: Graph, perm: DataFrame) -> DataFrame:
    """``(vid, scc)`` by the plain low-link search on a relabelled graph, in one task."""

    def kernel(p):
        comp = kernels.lowlink_scc(len(p.vid), kernels.ints(p.indptr), kernels.ints(p.indices))
        return pa.table({"vid": pa.array(p.vid, pa.int64()), "raw": pa.array(np.asarray(comp, np.int64))})

    return canonical(materialize(on_graph(g, perm, kernel, "vid long, raw long"), "classic"))


def _spread(edges: DataFrame, labels: DataFrame, how, max_rounds: int = 10_000) -> DataFrame:
    """Fixed point of ``label(v) = how(label(v), labels of v's predecessors)`` by joins."""
    now = labels
    for _ in range(max_rounds):
        came = edges.join(now.withColumnsRenamed({"vid": "src", "label": "l"}), "src").groupBy(F.col("dst").alias("vid")).agg(F.max("l").alias("l"))
        nxt = now.join(came, "vid", "left").select("vid", how(F.col("label"), F.col("l")).alias("label"), (F.col("l") > F.col("label")).alias("up"))
        nxt = materialize(nxt, "spread")
        if nxt.filter("up").isEmpty():
            return nxt.select("vid", "label")
        now = nxt.select("vid", "label")
    raise RuntimeError("labels did not settle")


def scc_fwbw(g: Graph, max_rounds: int = 10_000) -> DataFrame:
    """``(vid, scc)`` by trimming and colouring, all in joins.

    Each round trims vertices without a live in- or out-edge, spreads the largest id forwards, and takes
    what reaches back to each colour's owner within the colour as one component.
    """
    live = materialize(g.vertices.select("vid"), "fwbw-v")
    edges = materialize(g.edges.select("src", "dst").filter("src <> dst"), "fwbw-e")
    done: list[DataFrame] = []
    for _ in range(max_rounds):
        inner = live.join(edges.select(F.col("src").alias("vid")).distinct(), "vid", "left_semi").join(edges.select(F.col("dst").alias("vid")).distinct(), "vid", "left_semi")
        inner = materialize(inner, "fwbw-inner")
        single = live.join(inner, "vid", "left_anti")
        if not single.isEmpty():
            done.append(materialize(single.select("vid", F.col("vid").alias("raw")), "fwbw-one"))
            live, edges = inner, _between(edges, inner)
            if inner.isEmpty():
                break
            continue
        colour = _spread(edges, live.select("vid", F.col("vid").alias("label")), lambda a, b: F.greatest(a, b))
        c = colour.select("vid", "label")
        same = materialize(
            edges.join(c.withColumnsRenamed({"vid": "src", "label": "x"}), "src").join(c.withColumnsRenamed({"vid": "dst", "label": "y"}), "dst").filter("x = y").select(F.col("dst").alias("src"), F.col("src").alias("dst")), "fwbw-same"
        )
        owned = c.select("vid", F.when(F.col("vid") == F.col("label"), 1).otherwise(0).alias("label"))
        back = _spread(same, owned, lambda a, b: F.greatest(a, b))
        found = materialize(back.filter("label = 1").select("vid").join(c, "vid").select("vid", F.col("label").alias("raw")), "fwbw-scc")
        done.append(found)
        live = materialize(live.join(found.select("vid"), "vid", "left_anti"), "fwbw-v")
        edges = _between(edges, live)
        if live.isEmpty():
            break
    out = done[0]
    for d in done[1:]:
        out = out.unionByName(d)
    return canonical(out)


def _between(edges: DataFrame, keep: DataFrame) -> DataFrame:
    a, b = keep.withColumnRenamed("vid", "src"), keep.withColumnRenamed("vid", "dst")
    return materialize(edges.join(a, "src", "left_semi").join(b, "dst", "left_semi").select("src", "dst"), "fwbw-e")


def scc_labels(g: Graph) -> DataFrame:
    """``(vid, scc)`` by whichever form fits the graph."""
    s = build_sequence(g)
    try:
        return materialize(scc_replay(s), "scc")
    except (NotAdmitted, TooLarge):
        return materialize(scc_fwbw(g), "scc")


def condense(g: Graph, scc: DataFrame) -> DataFrame:
    """Distinct edges between components: ``(src, dst)``."""
    return (
        g.edges.join(scc.withColumnsRenamed({"vid": "src", "scc": "a"}), "src").join(scc.withColumnsRenamed({"vid": "dst", "scc": "b"}), "dst")
        .filter("a <> b").select(F.col("a").alias("src"), F.col("b").alias("dst")).distinct()
    )


def source_components(g: Graph, scc: DataFrame | None = None) -> DataFrame:
    """``(scc)`` of components that no edge enters."""
    labels = scc if scc is not None else scc_labels(g)
    return labels.select("scc").distinct().join(condense(g, labels).select(F.col("dst").alias("scc")).distinct(), "scc", "left_anti")


def scc_sizes(scc: DataFrame) -> DataFrame:
    return scc.groupBy("scc").agg(F.count(F.lit(1)).alias("size")).groupBy("size").agg(F.count(F.lit(1)).alias("components"))
