"""Near copies by SimHash with an exact check: texts whose runs of five words have a Jaccard similarity of 4/5 or more.

A text is the set of its runs of five words (A-Z lowered); its fingerprint is the SimHash of that set. At a similarity
of 4/5 two fingerprints differ in some 10 of 64 bits, 22 at most among the pairs of the given tables, so fingerprints
within ``REACH`` bits are candidates. No metric tree prunes at that radius (random ones differ in 32), so candidates
are found in two ways and then checked whole:

1. The forest of vantage-point trees of ``simhash`` finds all fingerprints within ``RADIUS`` bits.
2. Farther ones meet at their anchors: the least of the runs under ``ANCHORS`` fixed shuffles, ``PER_KEY`` to a key. Sets
   of similarity s share a key with probability 1 - (1 - s^4)^16: 0.9998 at 4/5, less than 0.002 at 1/10, so what texts
   share by one passage opens few keys. Under each key every text is held against the least one by fingerprint alone.

What these edges connect is a cluster. The texts of a cluster, and no others, are gathered once and compared exactly, all
with all, in blocks of bounded size: a cluster of several blocks is dealt over one task per pair of blocks. So within
clusters no link is lost, and a link is never wrong. What a search by fingerprint can miss is stated in the README.

Documents of equal words are one row from the start. Defined cases: a text of fewer than five words is one run; texts
without words are alike; a null id names a component only if there is no other; repeated rows share a component; an empty
table gives an empty result. Only the id and the text are read.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from stackline.llm.joins import spread_join
from stackline.llm.simhash import _UPPER, RADIUS, shard_links
from stackline.llm.words import WordCache, slices
from stackline.operators.components import star_components
from stackline.runtime import materialize, require_columns

WORDS_PER = 5
REACH = 22
ANCHORS, PER_KEY = 64, 4
BLOCK_TEXTS, BLOCK_RUNS = 768, 1 << 20  # of a cluster, per side of a comparison
_AT_ONCE = 4096  # runs per step, so that long texts take no more memory

_HASHES = WordCache(lambda words: [xxhash.xxh64_intdigest(w, 42) for w in words])
_PRIME = np.uint64(0x9E3779B97F4A7C15)
_SHUFFLES = np.random.default_rng(5).integers(1, 1 << 62, ANCHORS, dtype=np.uint64) * np.uint64(2) + np.uint64(1)


def _words(text: str | None) -> list[bytes]:
    return (text or "").translate(_UPPER).encode("utf-8", "surrogatepass").split()


def word_runs(words: list[bytes]) -> np.ndarray:
    """Distinct hashes of the runs, sorted."""
    if not words:
        return np.zeros(0, np.uint64)
    held = _HASHES.of(words)
    each = np.fromiter((held[w] for w in words), np.uint64, len(words))
    k = min(WORDS_PER, len(words))
    h = np.full(len(words) - k + 1, k, np.uint64)
    for j in range(k):
        h = (h ^ each[j : j + len(h)]) * _PRIME
        h ^= h >> np.uint64(29)
    return np.unique(h)


def fingerprint_of(runs: np.ndarray) -> int:
    """The SimHash of a set of runs: a bit is 1 if set in over half of them."""
    ones = np.zeros(64, np.int64)
    for at in range(0, len(runs), _AT_ONCE):
        part = runs[at : at + _AT_ONCE] * _PRIME
        bits = np.unpackbits((part ^ part >> np.uint64(32)).astype(">u8").view(np.uint8).reshape(-1, 8), axis=1)
        ones += bits.sum(axis=0, dtype=np.int64)
    return int.from_bytes(np.packbits(ones * 2 > len(runs)).tobytes(), "big")


def anchor_keys(runs: np.ndarray) -> np.ndarray:
    """One number per group of ``PER_KEY`` anchors."""
    least = np.full(ANCHORS, np.iinfo(np.uint64).max, np.uint64)
    for at in range(0, len(runs), _AT_ONCE):
        h = runs[None, at : at + _AT_ONCE] * _SHUFFLES[:, None]
        h ^= h >> np.uint64(31)
        np.minimum(least, h.min(axis=1), out=least)
    keys = np.arange(ANCHORS // PER_KEY, dtype=np.uint64)
    for j in range(PER_KEY):
        keys = (keys ^ least[j::PER_KEY]) * _PRIME
        keys ^= keys >> np.uint64(32)
    return keys


def alike(a: int, b: int, both):
    """Whether sets of these sizes with so many in common have a Jaccard similarity of 4/5 or more."""
    return 5 * both >= 4 * (a + b - both)


def in_common(sets: list[np.ndarray]) -> np.ndarray:
    """For each two sets the number of their common members.

    Members of many sets are columns of a matrix that is multiplied with itself; members of few give pairs.
    """
    g = len(sets)
    out = np.zeros((g, g), np.int64)
    member = np.concatenate(sets)
    owner = np.repeat(np.arange(g), [len(s) for s in sets])
    by = np.argsort(member, kind="stable")
    member, owner = member[by], owner[by]
    first = np.flatnonzero(np.concatenate([[True], member[1:] != member[:-1]])) if len(member) else np.zeros(0, np.int64)
    held_by = np.diff(np.append(first, len(member)))
    few = max(8, g // 32)
    for d in np.unique(held_by):
        at = first[held_by == d]
        if d == 1:
            continue
        if d > few:
            break
        step = max(1, (1 << 20) // int(d * d))
        for k in range(0, len(at), step):
            rows = owner[at[k : k + step, None] + np.arange(d)]
            pairs = (rows[:, :, None] * g + rows[:, None, :]).ravel()
            out += np.bincount(pairs, minlength=g * g).reshape(g, g)
    often = np.flatnonzero(held_by > few)
    for k in range(0, len(often), 2048):
        dense = np.zeros((g, min(2048, len(often) - k)), np.float32)
        for c, f in enumerate(often[k : k + 2048]):
            dense[owner[first[f] : first[f] + held_by[f]], c] = 1
        out += (dense @ dense.T).astype(np.int64)
    np.fill_diagonal(out, [len(s) for s in sets])
    return out


def linked(sets: list[np.ndarray], side: np.ndarray | None = None) -> list[tuple[int, int]]:
    """Pairs that connect what is alike; with ``side``, links count between the two sides only."""
    sizes = np.array([len(s) for s in sets])
    link = alike(sizes[:, None], sizes[None, :], in_common(sets))
    if side is not None:
        link &= side[:, None] != side[None, :]
    found, free = [], np.ones(len(sets), bool)
    for s in range(len(sets)):
        line = [s] if free[s] else []
        free[s] = False
        while line:
            u = line.pop()
            near = np.flatnonzero(link[u] & free)
            free[near] = False
            found += [(int(v), s) for v in near]
            line += near.tolist()
    return found


def _read(docs: DataFrame) -> DataFrame:
    """``(doc_id, text, node, fp, runs, keys)`` per document; the node is the key of its words, 0 without any."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            node, fp, size, keys = [], [], [], []
            for text in batch.column(1):
                words = _words(text.as_py())
                runs = word_runs(words)
                node.append(xxhash.xxh3_64_intdigest(b" ".join(words)) if words else 0)
                fp.append(fingerprint_of(runs))
                size.append(len(runs))
                keys.append(anchor_keys(runs).view(np.int64) if words else [])
            made = [pa.array(np.array(x, np.uint64).view(np.int64)) for x in (node, fp)] + [pa.array(size, pa.int64()), pa.array(keys, pa.list_(pa.int64()))]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), *made], names=["doc_id", "text", "node", "fp", "runs", "keys"])

    kind = docs.schema["doc_id"].dataType.simpleString()
    return docs.mapInArrow(run, f"doc_id {kind}, text string, node bigint, fp bigint, runs bigint, keys array<bigint>")


def candidate_edges(nodes: DataFrame) -> DataFrame:
    """``(src, dst)`` nodes from ``(node, fp, keys)``: one edge per node and key, and those of the fingerprint forest."""
    key = nodes.select("node", "fp", F.explode("keys").alias("key"))
    lead = key.groupBy("key").agg(F.min(F.struct("node", "fp")).alias("lead"), F.count(F.lit(1)).alias("n")).filter("n > 1")
    lead = materialize(lead.select("key", F.col("lead.node").alias("dst"), F.col("lead.fp").alias("to"), "n"), "anchors")
    apart = F.bit_count(F.col("fp").bitwiseXOR(F.col("to")))
    near = spread_join(key, lead, "key", "n", by="node").filter((F.col("node") != F.col("dst")) & (apart <= REACH))
    same = materialize(nodes.groupBy("fp").agg(F.min("node").alias("dst"), F.count(F.lit(1)).alias("n")), "same")
    equal = spread_join(nodes.select("node", "fp"), same.filter("n > 1"), "fp", "n", by="node").filter("node <> dst")
    tree = materialize(shard_links(same.select("fp"), same.count(), RADIUS), "tree")
    a, b = (same.select(F.col("fp").alias(end), F.col("dst").alias(name)) for end, name in (("src", "a"), ("dst", "b")))
    forest = tree.join(a, "src").join(b, "dst").select(F.col("a").alias("src"), F.col("b").alias("dst"))
    return near.select(F.col("node").alias("src"), "dst").unionByName(equal.select(F.col("node").alias("src"), "dst")).unionByName(forest)


def checked_links(rows: DataFrame, clusters: DataFrame) -> DataFrame:
    """``(src, dst)`` that connect, within each cluster, the texts that are alike.

    From ``rows(doc_id, text, node)`` and ``clusters(node, comp, least, runs)``. Blocks follow from the node's hash,
    so a cluster needs no order and no task sees more than two blocks of it.
    """
    size = clusters.groupBy("comp").agg(F.count(F.lit(1)).alias("n"), F.sum("runs").alias("all_runs"))
    size = materialize(size.withColumn("blocks", F.ceil(F.greatest(F.col("n") / BLOCK_TEXTS, F.col("all_runs") / BLOCK_RUNS)).cast("int")), "sizes")
    placed = spread_join(clusters, size.select("comp", "n", "blocks"), "comp", "n", by="node").withColumn("mine", F.pmod(F.xxhash64("node"), F.col("blocks")).cast("int"))
    dealt = placed.select("node", "least", "comp", "mine", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("other")).select(
        "node", F.col("least").alias("doc_id"), "comp", "mine", F.least("mine", "other").alias("i"), F.greatest("mine", "other").alias("j")
    )
    one = rows.select("doc_id", "text", "node")
    texts = one.join(dealt.withColumnsRenamed({"doc_id": "__id"}), "node").filter(F.col("doc_id").eqNullSafe(F.col("__id")))
    sorted_ = texts.select("comp", "i", "j", "mine", "node", "text").repartition("comp", "i", "j").sortWithinPartitions("comp", "i", "j", "node")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, nodes, sides, sets = None, [], [], []

        def close() -> pa.RecordBatch:
            cross = np.array(sides) if now[1] != now[2] else None
            ends = np.array([(nodes[a], nodes[b]) for a, b in linked(sets, cross)], np.int64).reshape(-1, 2)
            return pa.RecordBatch.from_arrays([pa.array(ends[:, 0]), pa.array(ends[:, 1])], names=["src", "dst"])

        for batch in slices(batches):
            group = zip(*(batch.column(c).to_pylist() for c in range(5)), strict=True)
            for (comp, i, j, mine, node), text in zip(group, batch.column(5), strict=True):
                if (comp, i, j) != now:
                    if now is not None and len(nodes) > 1:
                        yield close()
                    now, nodes, sides, sets = (comp, i, j), [], [], []
                if not nodes or nodes[-1] != node:  # a repeated row of the same id and words counts once
                    nodes.append(node)
                    sides.append(mine)
                    sets.append(word_runs(_words(text.as_py())))
        if now is not None and len(nodes) > 1:
            yield close()

    return sorted_.mapInArrow(run, "src bigint, dst bigint")


def components(docs: DataFrame, id_col: str = "doc_id") -> DataFrame:
    """``(doc_id, component_id)`` for every document; a component is named after its least id."""
    require_columns(docs, [id_col, "text"])
    rows = materialize(_read(docs.select(F.col(id_col).alias("doc_id"), "text")), "runs")
    first = [F.first(c).alias(c) for c in ("fp", "runs", "keys")]  # the same in all rows of a node
    nodes = materialize(rows.groupBy("node").agg(F.min("doc_id").alias("least"), F.count(F.lit(1)).alias("n"), *first), "nodes")
    cluster = materialize(star_components(candidate_edges(nodes)), "clusters").withColumnRenamed("vid", "node")
    links = materialize(checked_links(rows, cluster.join(nodes.select("node", "least", "runs"), "node")), "links")
    named = nodes.select("node", "least", "n").join(star_components(links).withColumnRenamed("vid", "node"), "node", "left")
    named = materialize(named.select("node", "least", "n", F.coalesce("comp", "node").alias("comp")), "named")
    tops = named.groupBy("comp").agg(F.min("least").alias("component_id"))
    label = materialize(named.join(tops, "comp").select("node", "component_id", "n"), "label")
    return spread_join(rows.select("doc_id", "node"), label, "node", "n", by="doc_id").select("doc_id", "component_id")
