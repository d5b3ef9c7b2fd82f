import random

import pytest
from pyspark.sql import functions as F

from stackline.functions import udfs
from stackline.operators import cost, orders, relational, traverse
from stackline.operators import sequence as sq
from stackline.operators.components import star_components, wcc
from stackline.operators.scans import covering, running
from stackline.sources import graphs

from .reference import closure, random_digraph
from .test_kernels import naive_score
from .test_sequence import make


@pytest.mark.parametrize("how", ["sum", "max", "xor"])
def test_running_in_blocks(spark, how):
    r = random.Random(2)
    values = [r.randrange(1000) if r.random() < 0.8 else None for _ in range(200)]
    df = spark.createDataFrame(list(enumerate(values)), "pos long, v long")
    got = {x["pos"]: x["o"] for x in running(df, "v", "o", how, block=16).collect()}
    acc = None
    for i, v in enumerate(values):
        if v is not None:
            acc = v if acc is None else {"sum": acc + v, "max": max(acc, v), "xor": acc ^ v}[how]
        assert got[i] == (acc if acc is not None or how == "max" else 0)


def test_covering_pairs(spark):
    r = random.Random(4)
    spans = [(i, a, a + r.randrange(0, 90)) for i, a in enumerate(r.randrange(200) for _ in range(60))]
    points = [r.randrange(300) for _ in range(80)]
    got = covering(spark.createDataFrame([(p,) for p in points], "at long"), spark.createDataFrame(spans, "i long, pos long, pop long"), "at")
    want = sorted((p, i) for p in points for i, a, b in spans if a <= p < b)
    assert sorted((x["at"], x["i"]) for x in got.collect()) == want
    assert covering(spark.range(3).withColumnRenamed("id", "at"), spark.createDataFrame([], "pos long, pop long"), "at").count() == 0


def test_components(spark):
    n, edges = random_digraph(8, 80, 0.012)
    und = edges + [(v, u) for u, v in edges]
    want = {u: min(c) for u, c in closure(n, und).items()}
    g = make(spark, n, edges)
    assert {r["vid"]: r["comp"] for r in wcc(g.vertices, g.edges).collect()} == want
    chain = spark.range(200).select((F.col("id") + 1).alias("src"), F.col("id").alias("dst"))
    assert {r["comp"] for r in star_components(chain).collect()} == {0}
    assert star_components(chain.limit(0)).count() == 0


def test_reachable_pairs(spark):
    n, edges = random_digraph(9, 25, 0.06)
    reach = closure(n, edges)
    s = sq.build_sequence(make(spark, n, edges))
    pairs = spark.createDataFrame([(a, b) for a in range(0, n, 2) for b in range(n)], "a long, b long")
    assert all(r["reaches"] == (r["b"] in reach[r["a"]]) for r in relational.reachable(s, pairs).collect())


def test_every_order_is_a_permutation(spark):
    n, edges = random_digraph(3, 50, 0.06)
    g = make(spark, n, edges)
    for name, make_order in orders.ORDERS.items():
        rows = make_order(g).collect()
        assert sorted(r["vid"] for r in rows) == list(range(n)) == sorted(r["rank"] for r in rows), name
    blocks = orders.order_window(g, blocks=3).collect()
    assert sorted(r["rank"] for r in blocks) == list(range(n))


def test_communities_are_contiguous(spark):
    groups = [range(0, 6), range(6, 12), range(12, 18)]
    edges = [(a, b) for grp in groups for a in grp for b in grp if a != b] + [(0, 6), (6, 12)]
    r = random.Random(1)
    name = list(range(18))
    r.shuffle(name)
    g = make(spark, 18, [(name[a], name[b]) for a, b in edges])
    rank = {x["vid"]: x["rank"] for x in orders.order_community(g).collect()}
    for grp in groups:
        at = sorted(rank[name[a]] for a in grp)
        assert at == list(range(at[0], at[0] + 6))


def test_window_scores(spark):
    n, edges = random_digraph(6, 30, 0.1)
    g = make(spark, n, edges)
    perm = orders.order_window(g, 3)
    order = [r["vid"] for r in sorted(perm.collect(), key=lambda r: r["rank"])]
    assert cost.pair_window_score(g, perm, 3).first()["score"] == naive_score(order, edges, 3)


def naive_window(n, edges, window):
    """The greedy order by its definition: all scores anew at every step."""
    out = {u: {b for a, b in edges if a == u} for u in range(n)}
    pair = lambda x, w: ((x, w) in edges) + ((w, x) in edges) + sum(x in o and w in o for o in out.values())
    order, left = [], set(range(n))
    while left:
        score = {w: sum(pair(x, w) for x in order[-window:]) for w in left}
        entered = {w: sum(b == w for _, b in edges) for w in left}
        order.append(min(left, key=lambda w: (-score[w], 0 if score[w] else -entered[w], w)))
        left.remove(order[-1])
    return order


def test_window_order_does_not_depend_on_the_size(spark):
    """The order by components is that of the whole graph, edges of all parts counted (before: hashed blocks beyond a size)."""
    some = [random_digraph(seed, 14, 0.12) for seed in range(6)]
    n, edges = 0, []
    for k, more in some:
        edges += [(a + n, b + n) for a, b in more]
        n += k
    name = list(range(n))
    random.Random(3).shuffle(name)
    edges = {(name[a], name[b]) for a, b in edges}
    g = make(spark, n, sorted(edges))
    want = list(enumerate(naive_window(n, edges, 3)))
    for whole in (0, orders.WINDOW_LIMIT):
        got = orders.order_window(g, 3, whole=whole).collect()
        assert sorted((r["rank"], r["vid"]) for r in got) == want, whole


def test_tree_walk_is_read_forward(spark):
    paths = spark.createDataFrame([(["a"], "a"), (["a", "b"], "b"), (["a", "b", "c"], "c"), (["a", "d"], "d"), (["e"], "e")], "path array<string>, node string")
    seq = sq.tree_sequence(paths)
    assert [(r["node"], r["pop"], r["parent_pos"]) for r in sorted(seq.collect(), key=lambda r: r["pos"])] == [("a", 4, None), ("b", 3, 0), ("c", 3, 1), ("d", 4, 0), ("e", 5, None)]
    walked = traverse.traverse_tree(seq, spark.createDataFrame([("b",)], "node string")).collect()
    assert sorted((r["step"], r["node"]) for r in walked) == [(0, "b"), (1, "c")]


def test_sql_surface(spark, tmp_path):
    g = sq.running_example(spark)
    s = sq.build_sequence(g)
    udfs.register(spark, g, s, "ex")
    assert spark.sql("SELECT count(*) FROM ex_seq WHERE interval_contains(1L, 9L, pos)").first()[0] == 8
    assert spark.sql("SELECT count(*) FROM ex_edges_classified WHERE cls = 'back'").first()[0] == 3
    assert [r["pos"] for r in spark.sql("SELECT * FROM subtree(4, 7)").collect()] == [4, 5, 6]
    assert spark.sql("""SELECT href FROM parse_links('<a href="x">y</a><a href="z">')""").count() == 2
    assert spark.sql("SELECT gap_stats(cast(pos AS double)) AS g FROM ex_seq").first()["g"] == 1.0
    (tmp_path / "edges.txt").write_text("# a comment\n1 2\n2 3 0.5\n\n")
    assert sorted(map(tuple, graphs.read_edge_list(spark, str(tmp_path / "edges.txt")).collect())) == [(1, 2, 1.0), (2, 3, 0.5)]


def test_measures_shape(spark):
    """Replay makes every tree test true and every list test false; a path is read strictly forward."""
    n, edges = random_digraph(21, 30, 0.08)
    s = sq.build_sequence(make(spark, n, edges))
    p = traverse.pack(s)
    _, c = p.walker().run(range(n), "sf")
    assert c.tree_true == c.tree_tests and c.list_true == 0
    path = sq.build_sequence(make(spark, 20, [(i, i + 1) for i in range(19)]))
    row = cost.sequential_share(traverse.trace(path, [0])).first()
    assert row["forward"] == row["visits"] - 1 == 19


@pytest.mark.parametrize("name", ["knn2", "nav_next", "part_next_mid"])
def test_community_order_is_the_same_by_joins_and_in_a_task(spark, name):
    from stackline.operators import orders
    from stackline.sources.graphs import graph

    g = graph(spark, "/root/testdata/sf0.001", name)
    ranks = lambda in_task: sorted(map(tuple, orders.order_community(g, in_task=in_task).select("vid", "rank").collect()))
    assert ranks(True) == ranks(False)
