import pytest

from stackline.operators import bridges, dynamic, relational, scc, traverse
from stackline.operators import sequence as sq
from stackline.operators.components import wcc
from stackline.sources.graphs import Graph, graph, normalize, symmetrize

from .reference import bridges_of, closure, random_digraph, scc_of


def make(spark, n, edges, **how):
    pairs = spark.createDataFrame(edges, "src long, dst long") if edges else spark.createDataFrame([], "src long, dst long")
    return normalize(pairs, spark.range(n).withColumnRenamed("id", "vid"), **how)


@pytest.fixture(scope="module")
def example(spark):
    g = sq.running_example(spark)
    return g, sq.build_sequence(g)


def test_running_example_sequence(example):
    _, s = example
    rows = sorted(s.seq.collect(), key=lambda r: r["pos"])
    assert [r["vid"] for r in rows] == [0, 1, 3, 8, 2, 5, 6, 9, 4, 7]
    assert [r["pop"] for r in rows] == [9, 9, 8, 8, 7, 6, 7, 8, 9, 10]
    names = {r["pos"]: r["vid"] for r in rows}
    assert [names.get(r["parent_pos"]) for r in rows] == [None, 0, 1, 3, 8, 2, 2, 8, 1, None]
    assert sum(a["pos"] == b["parent_pos"] for a, b in zip(rows, rows[1:])) == 5


def test_running_example_visits(example):
    _, s = example
    walk = lambda v, how: [r["vid"] for r in sorted(traverse.traverse(s, [v], how).collect(), key=lambda r: r["step"])]
    assert walk(1, "sf") == [1, 3, 8, 2, 5, 6, 9, 4]
    assert walk(8, "sf") == [8, 2, 5, 6, 3, 9, 1, 4]
    assert walk(8, "af") == [8, 2, 3, 5, 6, 9, 1, 4]
    c = traverse.traverse_counts(s, [1], "sf").first()
    assert (c["tree_true"], c["tree_tests"], c["list_true"], c["list_tests"]) == (7, 7, 0, 3)


def test_running_example_clock_and_forward_cross(spark, example):
    _, s = example
    clock = {r["vid"]: (r["left_tick"], r["right_tick"]) for r in sq.double_clock(s).collect()}
    assert clock[9][1] == 11 and clock[4][0] == 14
    new = spark.createDataFrame([(9, 4), (4, 9)], "src long, dst long")
    assert {(r["src"], r["dst"]): r["forward_cross"] for r in dynamic.forward_cross(s, new).collect()} == {(9, 4): True, (4, 9): False}


def test_minimum_tree_count_is_of_source_components(spark):
    g = make(spark, 2, [(0, 1), (1, 0)])
    r = sq.tree_count_bounds(g, sq.build_sequence(g)).first()
    assert (r["zero_in"], r["source_scc"], r["trees"]) == (0, 1, 1)
    # A descendant is labelled before its source component: one tree more than the least.
    g = make(spark, 3, [(1, 0), (1, 2), (2, 1), (0, 0)])
    s = sq.build_sequence(g)
    assert sq.tree_count_bounds(g, s).first()["trees"] == 2
    assert sq.coverage(sq.build_sequence(g, roots="source_scc")).first()["trees"] == 1


def test_parallel_edges_and_loops_stay_in_lists(spark):
    pairs = spark.createDataFrame([(0, 1), (0, 1), (1, 1)], "src long, dst long")
    g = normalize(pairs, simple=False, loops=True)
    s = sq.build_sequence(g)
    assert sorted((r["src_pos"], r["dst_pos"], r["mult"]) for r in s.nontree.collect()) == [(0, 1, 1), (1, 1, 1)]


def test_tiers_agree_on_reach(spark):
    n, edges = random_digraph(11, 60, 0.03)
    g = make(spark, n, edges)
    whole = sq.build_sequence(g, tier="whole")
    comp = sq.build_sequence(g, tier="component")
    key = lambda s: sorted(map(tuple, s.seq.select("pos", "vid", "pop", "parent_pos", "depth").collect()), key=lambda r: r[0])
    assert key(whole) == key(comp)
    want = set().union(*(closure(n, edges)[v] for v in (0, 3)))
    sources = spark.createDataFrame([(0,), (3,)], "vid long")
    for s in (whole, comp, sq.build_sequence(g, tier="block", blocks=4), sq.build_sequence(g, tier="semi_external", batch=20)):
        assert {r["vid"] for r in relational.reach(s, sources).collect()} == want
        bad = {r["law"]: r["violations"] for r in sq.validate(g, s).collect() if r["violations"]}
        assert not bad or (s.tier == "block" and set(bad) == {"no_forward_cross"})
    assert {r["vid"] for r in relational.reach_bfs(g, sources).collect()} == want


def test_replay_is_refused_where_it_would_be_wrong(spark, example):
    g, s = example
    with pytest.raises(scc.NotAdmitted):
        scc.scc_replay(sq.build_sequence(g, tier="block", blocks=2))
    patched = dynamic.insert_edges(s, spark.createDataFrame([(9, 4)], "src long, dst long"))
    with pytest.raises(scc.NotAdmitted):
        scc.scc_replay(patched)
    assert scc.scc_guarded(patched).count() == 10


def test_components_and_bridges(spark):
    n, edges = random_digraph(5, 40, 0.05)
    g = make(spark, n, edges)
    want = scc_of(n, edges)
    got = lambda df: {r["vid"]: r["scc"] for r in df.collect()}
    for tier in ("whole", "component"):
        assert got(scc.scc_replay(sq.build_sequence(g, tier=tier))) == want
    assert got(scc.scc_fwbw(g)) == want
    und = symmetrize(g)
    s = sq.build_sequence(und)
    pairs = lambda df: {(r["u"], r["v"]) for r in df.collect()}
    b = bridges_of(n, edges)
    assert pairs(bridges.bridges_replay(s)) == pairs(bridges.bridges_prefix(s)) == pairs(bridges.bridges_xor(s)) == b
    assert pairs(bridges.bridges_certificate(g, buckets=4)) == b
    with pytest.raises(scc.NotAdmitted):
        bridges.bridges_xor(sq.build_sequence(und, tier="block", blocks=3))


def test_empty_graph(spark):
    g = make(spark, 0, [])
    s = sq.build_sequence(g)
    assert s.seq.count() == 0 and s.nontree.count() == 0


def test_closed_forms(spark):
    star = make(spark, 9, [(0, i) for i in range(1, 9)])
    assert sq.coverage(sq.build_sequence(star)).first()["covered"] == 8
    clique = make(spark, 6, [(a, b) for a in range(6) for b in range(6) if a != b])
    assert {r["scc"] for r in scc.scc_replay(sq.build_sequence(clique)).collect()} == {0}
    assert bridges.bridges_prefix(sq.build_sequence(clique)).count() == 0
    assert bridges.bridges_prefix(sq.build_sequence(symmetrize(star))).count() == 8
    assert isinstance(star, Graph)


def test_tiers_beyond_one_task(spark):
    g = graph(spark, "/root/testdata/sf0.01", "part_next_q15")
    whole = sq.coverage(sq.sequence(spark, "/root/testdata/sf0.01", "part_next_q15")).first()
    assert sq.plan_tier(g, whole=10, task=100)[0] == "semi_external"
    assert sq.plan_tier(g, whole=10, task=100, vertices=50)[0] == "block"
    assert sq.plan_tier(g, whole=10, task=1_000_000)[0] == "component"
    blocks = sq.build_sequence(g, tier="block")
    assert sq.coverage(blocks).first()["covered"] >= 0.6 * whole["covered"]
    semi = sq.build_sequence(g, tier="semi_external")
    assert semi.tier == "semi_external" and sq.coverage(semi).first()["covered"] == whole["covered"]
    assert all(r["violations"] == 0 for r in sq.validate(g, semi).collect())


def test_blocks_by_a_key_of_one_s_own(spark):
    g = graph(spark, "/root/testdata/sf0.001", "conv_chain")
    comp = wcc(g.vertices, g.edges)
    s = sq.build_sequence(g, tier="block", place=comp.selectExpr("vid", "cast(pmod(comp, 3) AS int) AS bucket"))
    assert s.nontree.count() == 0 and sq.coverage(s).first() == sq.coverage(sq.build_sequence(g)).first()


@pytest.mark.parametrize("whole", [0, sq.COUNT_LIMIT])
def test_tree_counts_are_those_of_the_sequences(spark, whole):
    for seed, density in ((31, 0.02), (32, 0.05), (33, 0.0)):
        n, edges = random_digraph(seed, 60, density)
        g = make(spark, n, edges)
        got = sq.tree_counts(g, whole).first()
        directed, both = (sq.coverage(sq.build_sequence(x)).first() for x in (g, symmetrize(g)))
        assert tuple(got) == (n, directed["trees"], both["trees"])
        assert got["components"] == wcc(g.vertices, g.edges).select("comp").distinct().count()
