"""Graphs packed in arrays: the same lists as by joins, a task per core, and large graphs begun first."""

import random

import numpy as np
from pyspark.sql import functions as F

from stackline.operators import kernels as k
from stackline.operators import orders, traverse
from stackline.plans import workloads as w
from stackline.sources.graphs import normalize, relabel


def some_graph(spark, seed=5, n=60, m=240):
    r = random.Random(seed)
    rows = [(r.randrange(n) * 3, r.randrange(n) * 3) for _ in range(m)]
    return normalize(spark.createDataFrame(rows, "src long, dst long"), spark.range(0, 3 * n, 3).withColumnRenamed("id", "vid"), loops=True, simple=False)


def lists(p):
    return [(int(p.vid[u]), [int(v) for v in p.indices[p.indptr[u] : p.indptr[u + 1]]]) for u in range(len(p.vid))]


def test_packed_lists_are_those_of_the_relabelled_graph(spark):
    g = some_graph(spark)
    held = traverse.ends(g)
    for order, rank in ((orders.order_original, held.original()), (orders.order_random, None)):
        perm = order(g)
        vid = [r["vid"] for r in perm.orderBy("rank").collect()]
        want = [(v, []) for v in vid]
        for r in relabel(g, perm).edges.orderBy("src", "adj_ord").collect():
            want[r["src"]][1].append(r["dst"])
        assert lists(traverse.pack_graph(g, perm)) == want
        if rank is not None:
            assert lists(held.relabelled(rank)) == want
    simple = normalize(g.edges.select("src", "dst"), g.vertices)
    assert lists(traverse.ends(simple).relabelled(traverse.ends(simple).degree())) == lists(traverse.pack_graph(simple, orders.order_degree(simple)))


def test_runs_take_a_task_per_core_at_most(spark):
    """Each task unpacks the whole structure (before: as many tasks as shuffle partitions)."""
    g = some_graph(spark)
    before = spark.conf.get("spark.sql.shuffle.partitions")
    spark.conf.set("spark.sql.shuffle.partitions", "64")
    try:
        sources = spark.range(0, 180).select(F.col("id").alias("run"), F.col("id").alias("vid"))
        runs = traverse.timed_runs(traverse.pack_graph(g, orders.order_original(g)), sources, "classic")
        assert runs.rdd.getNumPartitions() <= max(2, spark.sparkContext.defaultParallelism) and runs.count() == 60
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", before)


def test_walkers_hold_their_lists_in_typed_arrays():
    p = traverse.PackedGraph(np.arange(3), np.array([0, 2, 3, 3]), np.array([1, 2, 2]))
    walker = p.walker()
    assert walker.indices.itemsize == 4 and walker.run([0])[0] == [0, 1, 2] and isinstance(k.typed(np.array([1 << 40])).itemsize, int)


def test_the_last_names_are_begun_first(spark):
    begun = []

    def rows(name):
        begun.append(name)
        return [spark.range(1).select(F.lit(name).alias("graph"))]

    names = tuple("abcdefghijkl")
    assert [r["graph"] for r in w._each(names, rows).collect()] == list(names)
    assert "l" in begun[: w.AT_ONCE] and set(begun[: len(names) - w.AT_ONCE]).isdisjoint("a")


def test_kernels_over_one_sequence_share_its_arrays(spark, monkeypatch):
    """Bridges by replay and by prefix sums take one pass over the sequence of a graph (before: one each)."""
    passes = []
    plain = w.scc.per_bucket
    monkeypatch.setattr(w.scc, "per_bucket", lambda *a: passes.append(1) or plain(*a))
    rows = w.bridge_experiment(spark, "/root/testdata/sf0.001", ("part_next_mid",)).collect()
    assert len(passes) == 1 and [r["config"] for r in rows] == ["original", "window", "sequence", "prefix_sums"]
    assert len({r["n_bridges"] for r in rows}) == 1


def test_a_graph_goes_through_its_tables_once(spark, monkeypatch):
    """Vertices come from the written edges (before: the window over all rows ran for vertices and edges each)."""
    from stackline.sources import graphs

    sf = "/root/testdata/sf0.001"
    graphs._KEPT.pop((spark.sparkContext.applicationId, sf, "part_next_mid"), None)
    read = []
    plain = graphs.materialize
    monkeypatch.setattr(graphs, "materialize", lambda df, label: read.append(any("lineitem" in f for f in df.inputFiles())) or plain(df, label))
    g = graphs.graph(spark, sf, "part_next_mid")
    assert sum(read) == 1
    whole = normalize(graphs.raw_edges(spark, sf, "part_next_mid"))
    assert sorted(g.vertices.collect()) == sorted(whole.vertices.collect()) and sorted(g.edges.collect()) == sorted(whole.edges.collect())
