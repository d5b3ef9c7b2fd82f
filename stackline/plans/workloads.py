"""The experiments, as frames: one row per graph and configuration."""

from __future__ import annotations

import time
from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from stackline.operators import cost, dynamic, kernels, orders, scc
from stackline.operators.sequence import build_sequence, coverage, sequence, tree_count_bounds, tree_counts
from stackline.operators.traverse import PackedGraph, ends, measured_runs, on_graph, pack, pack_graph, sample_sources, timed_runs
from stackline.runtime import materialize, on_release
from stackline.sources.graphs import Graph, degrees, graph, normalize, symmetrize

LADDER = ("part_next_sparse", "part_next_mid", "part_next_q10", "part_next_q12", "part_next_q15", "part_next_q20", "part_next")
GRAPHS = (*LADDER, "knn8", "user_handoff")
CONFIGS = ("original", "hub", "community", "window", "sequence_af", "sequence_sf")
#: The published size of a traversal experiment: random sources, and how often the draw is repeated.
SOURCES, REPEATS = 100, 10

_KEPT: dict[tuple, object] = {}
on_release(_KEPT.clear)


def _once(spark: SparkSession, sf_dir: str, what: tuple, make):
    """Intermediate results that several experiments share, once per session and folder."""
    key = (spark.sparkContext.applicationId, sf_dir, *what)
    if key not in _KEPT:
        _KEPT[key] = make()
    return _KEPT[key]


#: Graphs in hand at once: the small jobs of one fill the cores that another leaves idle.
AT_ONCE = 4


def _each(names: tuple[str, ...], make: Callable[[str], list[DataFrame]]) -> DataFrame:
    """The rows of all graphs, in the order of their names; several graphs are worked on at once, the last names, which are the larger graphs, first."""
    with ThreadPoolExecutor(AT_ONCE) as pool:
        made = {name: pool.submit(make, name) for name in reversed(names)}
        return _union([rows for name in names for rows in made[name].result()])


def _union(frames: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, frames)


def _frame(spark: SparkSession, rows: list[tuple], schema: str) -> DataFrame:
    return spark.createDataFrame(rows, schema)


def dataset_stats(spark: SparkSession, sf_dir: str, names: tuple[str, ...] = LADDER) -> DataFrame:
    """n, m, directed mean degree, vertices without in-edges, trees and covered edges of each graph."""
    out = None
    for name in names:
        g, s = graph(spark, sf_dir, name), sequence(spark, sf_dir, name)
        d = degrees(g).agg(
            F.count(F.lit(1)).alias("n"), F.sum("out_deg").cast("long").alias("m"), F.sum(F.when(F.col("in_deg") == 0, 1).otherwise(0)).cast("long").alias("zero_in")
        )
        row = d.crossJoin(coverage(s).select("trees", "covered")).select(
            F.lit(name).alias("graph"), "n", "m", F.round(F.col("m") / F.col("n"), 6).alias("d_avg"), "zero_in", "trees", "covered"
        )
        out = row if out is None else out.unionByName(row)
    return out


def _order_kernels(p: PackedGraph) -> pa.Table:
    """Seconds of each single-task order over the same arrays."""
    n, out_deg = len(p.vid), np.diff(p.indptr)
    entered = np.bincount(p.indices, minlength=n) > 0
    at, to = kernels.ints(p.indptr), kernels.ints(p.indices)
    hub = out_deg * n > len(p.indices)
    ways = {
        "degree": lambda: np.argsort(-out_deg, kind="stable"), "hub_cluster": lambda: np.argsort(~hub, kind="stable"),
        "hub_sort": lambda: np.argsort(np.where(hub, -out_deg, 1), kind="stable"),
        "sequence": lambda: kernels.grow(n, at, to, [(int(entered[v]), v) for v in np.argsort(entered, kind="stable").tolist()]),
        "window": lambda: kernels.window_runs(n, p.indptr, p.indices, 5),
    }
    rows = []
    for name, make in ways.items():
        began = time.perf_counter()
        make()
        rows.append((name, time.perf_counter() - began))
    return pa.table({"config": [r[0] for r in rows], "seconds": [r[1] for r in rows]})


def ordering_times(spark: SparkSession, sf_dir: str, names: tuple[str, ...] = GRAPHS) -> DataFrame:
    """Seconds of each single-task order per graph: of the kernel alone, as the published times are of the method alone."""

    def rows(name: str) -> list[DataFrame]:
        g = graph(spark, sf_dir, name)
        timed = materialize(on_graph(g, materialize(orders.order_original(g), "perm"), _order_kernels, "config string, seconds double"), "orders")
        return [timed.select(F.lit(name).alias("graph"), "config", "seconds")]

    return _each(names, rows)


def community_times(spark: SparkSession, sf_dir: str, names: tuple[str, ...] = GRAPHS) -> DataFrame:
    """Seconds of the community order as a whole frame."""
    rows = [(name, "community", cost.timed(lambda g=graph(spark, sf_dir, name): orders.order_community(g))) for name in names]
    return _frame(spark, rows, "graph string, config string, seconds double")


def configurations(spark: SparkSession, sf_dir: str, name: str, which: tuple[str, ...] = CONFIGS) -> dict:
    """Packed structures of each configuration, and the visit rule that goes with it."""
    g = graph(spark, sf_dir, name)
    held = lambda: _once(spark, sf_dir, ("ends", name), lambda: ends(g))
    made = lambda order: pack_graph(g, order(g), held=held())
    plain = {
        "original": lambda: held().relabelled(held().original()), "hub": lambda: held().relabelled(held().degree()),
        "community": lambda: made(orders.order_community), "window": lambda: made(orders.order_window),
    }

    def packed(c: str):
        return plain[c]() if c in plain else pack(sequence(spark, sf_dir, name))

    return {c: (_once(spark, sf_dir, ("packed", name, c if c in plain else "sequence"), lambda c=c: packed(c)), "classic" if c in plain else c[-2:]) for c in which}


def _sources(spark: SparkSession, sf_dir: str, name: str, k: int, repeats: int) -> DataFrame:
    make = lambda: materialize(sample_sources(graph(spark, sf_dir, name), k, repeats).select("run", "vid"), "sources")
    return _once(spark, sf_dir, ("sources", name, k, repeats), make)


def traversal_times(spark: SparkSession, sf_dir: str, names: tuple[str, ...] = GRAPHS, which: tuple[str, ...] = CONFIGS, k: int = SOURCES, repeats: int = REPEATS) -> DataFrame:
    """Per graph and configuration, for runs from ``k`` random sources: what they do, and seconds (mean of the repeats)."""

    def rows(name: str) -> list[DataFrame]:
        out = []
        src = _sources(spark, sf_dir, name, k, repeats)
        for c, (packed, visit) in configurations(spark, sf_dir, name, which).items():
            runs = _once(spark, sf_dir, ("timed", name, c, k, repeats), lambda p=packed, v=visit, s=src: materialize(timed_runs(p, s, v), "runs"))
            sums = [F.sum(x).cast("long").alias(x) for x in runs.columns if x not in ("run", "seconds")]
            out.append(runs.agg(*sums, (F.sum("seconds") / repeats).alias("seconds")).select(F.lit(name).alias("graph"), F.lit(c).alias("config"), "*"))
        return out

    return _each(names, rows)


def miss_table(spark: SparkSession, sf_dir: str, names: tuple[str, ...] = GRAPHS, which: tuple[str, ...] = CONFIGS, k: int = SOURCES) -> DataFrame:
    """Simulated cache and branch misses over the traces of runs from ``k`` random sources, once."""

    def rows(name: str) -> list[DataFrame]:
        out = []
        src = _sources(spark, sf_dir, name, k, 1)
        for c, (packed, visit) in configurations(spark, sf_dir, name, which).items():
            runs = _once(spark, sf_dir, ("misses", name, c, k), lambda p=packed, v=visit, s=src: materialize(measured_runs(p, s, v), "runs"))
            out.append(runs.agg(*(F.sum(x).cast("long").alias(x) for x in runs.columns if x != "run")).select(F.lit(name).alias("graph"), F.lit(c).alias("config"), "*"))
        return out

    return _each(names, rows)


def condition_table(spark: SparkSession, sf_dir: str, names: tuple[str, ...] = GRAPHS, k: int = SOURCES, repeats: int = REPEATS) -> DataFrame:
    """Percent of true visited tests at the tree and the list site of sequence-first runs."""
    pct = lambda a, b: F.round(F.col(a) * 100.0 / F.greatest(F.col(b), F.lit(1)), 4)
    r = traversal_times(spark, sf_dir, names, ("sequence_sf",), k, repeats)
    return r.select("graph", pct("tree_true", "tree_tests").alias("tree_true_pct"), pct("list_true", "list_tests").alias("nontree_true_pct"))


def _timed_kernel(run, count):
    """A kernel that times ``run(arrays)`` and gives ``count(result)``."""

    def kernel(p: PackedGraph) -> pa.Table:
        at, to = kernels.ints(p.indptr), kernels.ints(p.indices)
        began = time.perf_counter()
        got = run(len(p.vid), at, to)
        spent = time.perf_counter() - began
        return pa.table({"found": pa.array([count(got)], pa.int64()), "seconds": [spent]})

    return kernel


_TIMED = "found long, seconds double"


def _heads(comp) -> int:
    return int(np.count_nonzero(np.asarray(comp) == np.arange(len(comp))))


def _low_bridges(got) -> int:
    number, low, parent = (np.asarray(x) for x in got)
    return int(np.count_nonzero((parent >= 0) & (low == number))) if len(parent) else 0


def _on_sequence(s, ways: dict[str, tuple]) -> dict[str, DataFrame]:
    """``(found, seconds)`` of kernels ``(run, count)`` by name, all over the same arrays of a bucket."""

    def kernel(pos, v, at, to):
        pop, up = scc.local_pops(pos, v), scc.local_parents(pos, v)
        found, spent = [], []
        for run, count in ways.values():
            began = time.perf_counter()
            got = run(pop, up, at, to)
            spent.append(time.perf_counter() - began)
            found.append(count(got, up))
        return pa.table({"config": list(ways), "found": pa.array(found, pa.int64()), "seconds": spent})

    rows = materialize(scc.per_bucket(s, kernel, "config string, " + _TIMED), "applied")
    return {c: rows.filter(F.col("config") == c).agg(F.sum("found").alias("found"), F.sum("seconds").alias("seconds")) for c in ways}


def _applied(name: str, config: str, rows: DataFrame, what: str) -> DataFrame:
    return materialize(rows, "applied").select(F.lit(name).alias("graph"), F.lit(config).alias("config"), F.col("found").alias(what), "seconds")


def scc_experiment(spark: SparkSession, sf_dir: str, names: tuple[str, ...] = GRAPHS) -> DataFrame:
    """Components and seconds of the kernel alone: low-link search on Original and window order, replay on the sequence."""
    out = []
    for name in names:
        g, s = graph(spark, sf_dir, name), sequence(spark, sf_dir, name)
        for c, order in (("original", orders.order_original), ("window", orders.order_window)):
            out.append(_applied(name, c, on_graph(g, materialize(order(g), "perm"), _timed_kernel(kernels.lowlink_scc, _heads), _TIMED), "n_scc"))
        out.append(_applied(name, "sequence", _on_sequence(s, {"sequence": (lambda pop, up, at, to: kernels.replay_scc(pop, at, to), lambda got, up: _heads(got))})["sequence"], "n_scc"))
    return _union(out)


def _both_ways(spark: SparkSession, sf_dir: str, name: str):
    """The symmetrised graph, of the same vertices."""

    def make():
        g = graph(spark, sf_dir, name)
        return Graph(g.vertices, materialize(symmetrize(g).edges, "sym-e"))

    return _once(spark, sf_dir, ("sym", name), make)


def bridge_experiment(spark: SparkSession, sf_dir: str, names: tuple[str, ...] = (*GRAPHS, "cust_supp")) -> DataFrame:
    """Bridges of the symmetrised graphs and seconds of the kernel alone; ``cust_supp`` has none.

    The orders and the sequence of a graph do not wait for each other.
    """
    lows = lambda got, up: int(np.count_nonzero((np.asarray(up) >= 0) & (np.asarray(got) == np.arange(len(up)))))

    low = _timed_kernel(kernels.classic_low, _low_bridges)
    arrays = lambda pop, up, at, to: kernels.prefix_bridges(*map(np.asarray, (pop, up, at, to)))
    both = {"sequence": (kernels.replay_low, lows), "prefix_sums": (arrays, lambda got, up: len(got))}

    def rows(name: str) -> list[DataFrame]:
        g = _both_ways(spark, sf_dir, name)

        def on_sequence() -> list[DataFrame]:
            s = _once(spark, sf_dir, ("sym-sequence", name), lambda: build_sequence(g))
            return [_applied(name, c, rows, "n_bridges") for c, rows in _on_sequence(s, both).items()]

        with ThreadPoolExecutor(3) as pool:
            # Both sides of cust_supp are hubs: the window order takes the square of their degrees, and has nothing to show there.
            parts = [pool.submit(lambda: [_applied(name, "original", on_graph(g, None, low, _TIMED), "n_bridges")])]
            if name != "cust_supp":
                parts.append(pool.submit(lambda: [_applied(name, "window", on_graph(g, materialize(orders.order_window(g), "perm"), low, _TIMED), "n_bridges")]))
            parts.append(pool.submit(on_sequence))
            return [x for part in parts for x in part.result()]

    return _each(names, rows)


def directed_undirected(spark: SparkSession, sf_dir: str, names: tuple[str, ...] = GRAPHS) -> DataFrame:
    """Covered edges of the directed graph and of its symmetrised form: vertices less trees, and less weak components."""
    less = lambda c: F.col("n") - F.col(c)
    return _each(names, lambda name: [tree_counts(graph(spark, sf_dir, name)).select(F.lit(name).alias("graph"), less("trees").alias("covered_dir"), less("components").alias("covered_undir"))])


def maintenance_experiment(spark: SparkSession, sf_dir: str, name: str = "part_next_sparse", k: int = 4) -> DataFrame:
    """Lazy, repaired and rebuilt: insertion of k forward-cross edges, and deletion of k tree edges."""
    s = sequence(spark, sf_dir, name)
    roots = [r["vid"] for r in s.seq.filter("parent_pos IS NULL").orderBy("pos").select("vid").limit(2 * k).collect()]
    added = [(roots[i], roots[2 * k - 1 - i]) for i in range(k)]
    up = s.seq.select(F.col("pos").alias("parent_pos"), F.col("vid").alias("src"))
    inner = s.seq.join(up, "parent_pos").orderBy("pos").select("src", "vid").limit(k).collect()
    return dynamic.compare_maintenance(graph(spark, sf_dir, name), added, [tuple(r) for r in inner])


def update_experiment(spark: SparkSession, sf_dir: str, batches: int = 3) -> DataFrame:
    """Orders as they come by date: vertices and edges from their customers, lazily and with a rebuild at the end."""
    from stackline.streaming.updates import order_updates

    ups = materialize(order_updates(spark, sf_dir), "updates")
    start = build_sequence(normalize(spark.createDataFrame([], "src long, dst long"), spark.range(1).withColumnRenamed("id", "vid")))
    return _replayed(spark, ups, start, batches, every=batches)


def bounds(spark: SparkSession, sf_dir: str, names: tuple[str, ...] = ("part_next_mid", "knn2")) -> DataFrame:
    out = None
    for name in names:
        row = tree_count_bounds(graph(spark, sf_dir, name), sequence(spark, sf_dir, name)).select(F.lit(name).alias("graph"), "zero_in", "source_scc", "trees")
        out = row if out is None else out.unionByName(row)
    return out


def dynamic_experiment(spark: SparkSession, sf_dir: str, batches: int = 3) -> DataFrame:
    """What remains of a sequence as handoff updates, insertions and deletions, arrive in time order."""
    from stackline.streaming.updates import handoff_updates

    ups = materialize(handoff_updates(spark, sf_dir), "updates")
    start = build_sequence(normalize(spark.createDataFrame([], "src long, dst long"), spark.range(1).withColumnRenamed("id", "vid")))
    return _replayed(spark, ups, start, batches, every=2)


def _replayed(spark: SparkSession, ups: DataFrame, start, batches: int, every: int) -> DataFrame:
    """``(batch, vertices, cuts, inserted, appended, share, forward_cross, rebuilt, seconds)`` for batches of equal size in time."""
    from stackline.operators.dynamic import RebuildPolicy
    from stackline.streaming.updates import Maintainer

    at = F.unix_micros("ts")
    cuts = ups.agg(F.percentile(at, [k / batches for k in range(1, batches)]).alias("q")).first()["q"]
    keeper = Maintainer(start, RebuildPolicy(every=every, max_decay=1e9))
    spent = []
    for k in range(batches):
        low, high = (cuts[k - 1] if k else -float("inf")), (cuts[k] if k < len(cuts) else float("inf"))
        began = time.perf_counter()
        keeper(ups.filter((at > low) & (at <= high)), k)
        spent.append(time.perf_counter() - began)
    cols = ["batch", "vertices", "cuts", "inserted", "appended", "share", "forward_cross", "rebuilt"]
    rows = [(*(x[c] for c in cols), t) for x, t in zip(keeper.log, spent, strict=True)]
    return spark.createDataFrame(rows, "batch long, vertices long, cuts long, inserted long, appended long, share double, forward_cross long, rebuilt boolean, seconds double")


def ablation(spark: SparkSession, sf_dir: str, names: tuple[str, ...] = GRAPHS, k: int = SOURCES) -> DataFrame:
    """What the order alone (adjacency-first) and the visit rule on top (sequence-first) change: misses against Original."""
    r = miss_table(spark, sf_dir, names, ("original", "sequence_af", "sequence_sf"), k)
    base = r.filter("config = 'original'").select("graph", *(F.col(c).alias(f"b_{c}") for c in ("lru_1_4", "lru_fixed", "two_bit")))
    delta = lambda c: F.round(F.col(c) / F.greatest(F.lit(1), F.col(f"b_{c}")) - 1, 6)
    return r.filter("config <> 'original'").join(base, "graph").select(
        "graph", "config", delta("lru_1_4").alias("cache_delta"), delta("lru_fixed").alias("fixed_cache_delta"), delta("two_bit").alias("branch_delta")
    )


def density(spark: SparkSession, sf_dir: str, names: tuple[str, ...] = LADDER, k: int = SOURCES) -> DataFrame:
    """Misses along the whole ladder of graphs of growing density, per configuration."""
    r = miss_table(spark, sf_dir, names, ("original", "sequence_af", "sequence_sf"), k)
    mean = _union([graph(spark, sf_dir, n).edges.agg(F.count(F.lit(1)).alias("m")).crossJoin(graph(spark, sf_dir, n).vertices.agg(F.count(F.lit(1)).alias("n")))
                   .select(F.lit(n).alias("graph"), F.round(F.col("m") / F.col("n"), 4).alias("density")) for n in names])  # one row each
    return r.join(mean, "graph").select("graph", "density", "config", "visited", "list_tests", "lru_1_4", "lru_fixed", "two_bit", "forward_steps")


def tree_best_case(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Share of visits that go to the next position when trees are walked from their roots; 1 by construction."""
    from stackline.operators.traverse import traverse_counts

    out = None
    for name in ("commerce_tree", "conv_chain"):
        s = sequence(spark, sf_dir, name)
        roots = s.seq.filter("parent_pos IS NULL").select("vid")
        row = traverse_counts(s, roots, "sf").agg(F.sum("visited").alias("v"), F.sum("forward_steps").alias("f"), F.count(F.lit(1)).alias("r")).select(
            F.lit(name).alias("graph"), F.round(F.col("f") / F.greatest(F.lit(1), F.col("v") - F.col("r")), 6).alias("forward_share")
        )
        out = row if out is None else out.unionByName(row)
    return out
