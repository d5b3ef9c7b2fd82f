import pytest
from pyspark.sql import functions as F

from stackline.operators import sequence as sq
from stackline.sources import graphs
from stackline.sources.synthetic import SyntheticGraph
from stackline.streaming import updates

SF = "/root/testdata/sf0.001"


@pytest.mark.parametrize(("kind", "n", "m"), [("path", 50, 49), ("star", 9, 8), ("clique", 6, 30), ("tree", 31, 30)])
def test_synthetic_graphs(spark, kind, n, m):
    spark.dataSource.register(SyntheticGraph)
    df = spark.read.format("synthetic_graph").option("kind", kind).option("n", n).load()
    assert df.count() == m
    assert sq.coverage(sq.build_sequence(graphs.normalize(df))).first()["covered"] == n - 1


def test_random_graph_repeats_itself(spark):
    spark.dataSource.register(SyntheticGraph)
    read = lambda parts: sorted(map(tuple, spark.read.format("synthetic_graph").option("n", 80).option("partitions", parts).load().collect()))
    assert read(1) == read(7)


def test_next_in_ranges_is_the_plain_window(spark):
    rows = [(i % 3, (i * 37) % 101, i) for i in range(200)]
    df = spark.createDataFrame(rows, "g long, t long, k long")
    plain = graphs.edges_from_window(df, "k", ["g"], ["t", "k"])
    cut = graphs.edges_from_window(df, "k", ["g"], ["t", "k"], F.floor(F.col("t") / 7))
    assert sorted(map(tuple, plain.collect())) == sorted(map(tuple, cut.collect()))


def test_shared_lines_across_ranges(spark):
    docs = spark.createDataFrame([(i, "common\n" + ("odd" if i % 2 else "even") + "\n\n") for i in range(40)], "doc_id long, text string")
    got = sorted(map(tuple, graphs.edges_from_shared_line(docs, ids_per_range=4).collect()))
    assert got == sorted({(i, i - 1) for i in range(1, 40)} | {(i, i - 2) for i in range(2, 40)})


def test_stream_joins(spark, tmp_path):
    ups = updates.handoff_updates(spark, SF)
    updates.write_files(ups, str(tmp_path / "u"), 3)
    s = sq.build_sequence(graphs.graph(spark, SF, "user_handoff"))
    live = updates._memory(spark, updates.live_forward_cross(s, updates.read_updates(spark, str(tmp_path / "u"))), "append")
    assert live.count() == ups.filter("op = 'insert_edge'").count() and not live.filter("forward_cross").count()
    stream = updates.read_updates(spark, str(tmp_path / "u"), 3)
    pairs = updates._memory(spark, updates.insert_delete_pairs(stream.filter("op = 'insert_edge'"), stream.filter("op = 'delete_edge'"), "10 days"), "append")
    a = ups.filter("op = 'insert_edge'").select(F.col("src").alias("s"), F.col("dst").alias("d"), F.col("ts").alias("born"))
    b = ups.filter("op = 'delete_edge'").select("src", "dst", F.col("ts").alias("died"))
    want = a.join(b, F.expr("s = src AND d = dst AND died >= born AND died <= born + INTERVAL 10 days")).count()
    assert pairs.count() == want
    seen = updates._memory(spark, updates.deduplicated(stream.unionByName(stream)), "append")
    assert seen.count() == ups.count()
