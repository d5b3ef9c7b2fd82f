import random

import pytest

from stackline.operators import dynamic, relational, traverse
from stackline.operators import sequence as sq
from stackline.sources.graphs import Graph
from stackline.streaming import updates

from .reference import closure, random_digraph
from .test_sequence import make


def reached(s, source):
    return {r["vid"] for r in traverse.traverse(s, [source], "sf").select("vid").collect()}


@pytest.mark.parametrize("seed", [1, 2, 3])
def test_lazy_updates_keep_reach_right(spark, seed):
    n, edges = random_digraph(seed, 9, 0.25)
    s = sq.build_sequence(make(spark, n, edges))
    r, now = random.Random(seed), set(edges)
    frame = lambda es: spark.createDataFrame(list(es), "src long, dst long")
    new = {(r.randrange(n), r.randrange(n)) for _ in range(4)}
    new = {e for e in new if e not in now and e[0] != e[1]} or {(0, n - 1)}
    s = dynamic.insert_edges(s, frame(new))
    now |= new
    gone = set(r.sample(sorted(now), min(3, len(now))))
    s = dynamic.delete_edges(s, frame(gone))
    # A tree edge that went and comes again is a list entry; the old mark stays.
    back = {next(iter(gone))}
    s = dynamic.insert_edges(s, frame(back))
    now = (now - gone) | back
    s = dynamic.insert_vertices(s, spark.createDataFrame([(50,)], "vid long"))
    s = dynamic.insert_edges(s, frame({(0, 50), (50, n - 1)}))
    now |= {(0, 50), (50, n - 1)}
    want = closure(51, now)
    for v in (0, n - 1, 50):
        assert reached(s, v) == want[v]
        assert {x["vid"] for x in relational.reach(s, spark.createDataFrame([(v,)], "vid long")).collect()} == want[v]
    assert {(e["src"], e["dst"]) for e in dynamic.current_edges(s).collect()} == now
    s = dynamic.delete_vertices(s, spark.createDataFrame([(50,)], "vid long"))
    now = {e for e in now if 50 not in e}
    assert reached(s, 0) == closure(51, now)[0]
    fresh = dynamic.rebuild(s)
    assert {(e["src"], e["dst"]) for e in dynamic.current_edges(fresh).collect()} == now and not fresh.patched


@pytest.mark.parametrize("seed", [4, 5, 6, 7])
def test_repairs_leave_a_depth_first_forest(spark, seed):
    n, edges = random_digraph(seed, 9, 0.2)
    g = make(spark, n, edges)
    s = sq.build_sequence(g)
    rows = {r["vid"]: r for r in s.seq.collect()}
    crossing = [(a, b) for a in rows for b in rows if rows[a]["pop"] <= rows[b]["pos"]]
    laws = lambda graph, q: {r["law"]: r["violations"] for r in sq.validate(graph, q).collect() if r["violations"]}
    if crossing:
        e = crossing[seed % len(crossing)]
        more = Graph(g.vertices, g.edges.unionByName(spark.createDataFrame([(*e, 99, 1.0, 1)], g.edges.schema)))
        fixed = dynamic.repair(s, e)
        assert laws(more, fixed) == {}
        assert {(x["src"], x["dst"]) for x in dynamic.current_edges(fixed).collect()} == {*edges, e}
        assert dynamic.shift_cost(s, fixed).first()["moved"] >= 0
    tree = [(next(a for a in rows if rows[a]["pos"] == rows[b]["parent_pos"]), b) for b in rows if rows[b]["parent_pos"] is not None]
    if tree:
        e = tree[seed % len(tree)]
        less = make(spark, n, [x for x in edges if x != e])
        assert laws(less, dynamic.repair_delete(s, e)) == {}


def test_policy_rebuilds(spark):
    s = sq.build_sequence(make(spark, 6, [(0, 1), (1, 2), (3, 4)]))
    batch = lambda rows: spark.createDataFrame(rows, "op string, src long, dst long, vid long, seqno long")
    batches = [batch([("insert_edge", 2, 3, None, 1)]), batch([("delete_edge", 0, 1, None, 2), ("insert_edge", 0, 1, None, 3), ("insert_edge", 7, 8, None, 4)])]
    s, log = dynamic.maintain(s, batches, dynamic.RebuildPolicy(every=2, max_decay=9.0))
    assert [x["rebuilt"] for x in log] == [False, True] and not s.patched
    assert {(e["src"], e["dst"]) for e in dynamic.current_edges(s).collect()} == {(0, 1), (1, 2), (3, 4), (2, 3), (7, 8)}


def test_stream_of_updates_equals_batch(spark, tmp_path):
    ups = updates.handoff_updates(spark, "/root/testdata/sf0.001")
    updates.write_files(ups, str(tmp_path / "in"))
    start = sq.build_sequence(make(spark, 1, []))
    keeper = updates.Maintainer(start, dynamic.RebuildPolicy(every=2, max_decay=100.0))
    keeper.start(updates.read_updates(spark, str(tmp_path / "in")), str(tmp_path / "cp")).awaitTermination()
    assert len(keeper.log) == 5
    now = set()
    for r in sorted(ups.collect(), key=lambda r: (r["ts"], r["seqno"])):
        (now.add if r["op"] == "insert_edge" else now.discard)((r["src"], r["dst"]))
    assert {(e["src"], e["dst"]) for e in dynamic.current_edges(keeper.state).collect()} == now
    keeper(None, 3)  # a batch that comes again is passed over
