"""The experiments on the smallest tables: every configuration does the same work, and kept frames go with their tables."""

import pytest

from stackline import runtime
from stackline.operators import sequence as sq
from stackline.plans import workloads as w
from stackline.sources.graphs import graph

SF = "/root/testdata/sf0.001"
NAMES = ("part_next_q15", "knn8")


def by_graph(rows, *cols):
    out = {}
    for r in rows:
        out.setdefault(r["graph"], set()).add(tuple(r[c] for c in cols))
    return out


def test_every_configuration_visits_the_same(spark):
    rows = w.traversal_times(spark, SF, NAMES, k=20, repeats=3).collect()
    assert {(r["graph"], r["config"]) for r in rows} == {(g, c) for g in NAMES for c in w.CONFIGS}
    assert all(len(x) == 1 for x in by_graph(rows, "visited").values()) and all(r["seconds"] >= 0 for r in rows)
    for r in rows:
        tests = r["list_tests"] + r["tree_tests"]
        assert tests >= r["list_true"] + r["tree_true"] == r["visited"] - 60
    rates = w.condition_table(spark, SF, NAMES, k=20, repeats=3).collect()
    assert all(r["tree_true_pct"] > r["nontree_true_pct"] for r in rates)


def test_misses_follow_the_published_order(spark):
    rows = {(r["graph"], r["config"]): r for r in w.miss_table(spark, SF, NAMES, k=20).collect()}
    for g in NAMES:
        sf, plain = rows[g, "sequence_sf"], rows[g, "original"]
        assert sf["two_bit"] < plain["two_bit"] and sf["lru_1_8"] >= sf["lru_1_4"] >= sf["lru_1_2"]
        assert sf["forward_steps"] > rows[g, "window"]["forward_steps"]
    deltas = w.ablation(spark, SF, NAMES, 20).collect()
    assert {r["config"] for r in deltas} == {"sequence_af", "sequence_sf"} and len(deltas) == 4


@pytest.mark.parametrize("make, found", [(w.scc_experiment, "n_scc"), (w.bridge_experiment, "n_bridges")])
def test_applications_agree_over_configurations(spark, make, found):
    rows = make(spark, SF, (*NAMES, "cust_supp")).collect()
    assert all(len(x) == 1 for x in by_graph(rows, found).values())
    if found == "n_bridges":
        assert {r[found] for r in rows if r["graph"] == "cust_supp"} == {0}


def test_order_kernels_and_maintenance(spark):
    assert {r["config"] for r in w.ordering_times(spark, SF, NAMES).collect()} == {"degree", "hub_cluster", "hub_sort", "sequence", "window"}
    rows = {(r["op"], r["way"]): r for r in w.maintenance_experiment(spark, SF, "part_next_sparse", 2).collect()}
    assert set(rows) == {(o, x) for o in ("insert", "delete") for x in ("lazy", "repair", "rebuild")}
    assert all(rows[o, "lazy"]["moved"] == 0 and rows[o, "rebuild"]["share"] == 0 for o in ("insert", "delete"))


def test_release_forgets_what_reads_the_tables(spark):
    before = sq.coverage(sq.sequence(spark, SF, "nav_next")).first()
    assert runtime.release(spark) > 0
    assert sq.coverage(sq.sequence(spark, SF, "nav_next")).first() == before and graph(spark, SF, "nav_next").edges.count() > 0


def test_several_graphs_are_in_hand_at_once_and_keep_their_order(spark):
    import threading

    both = threading.Barrier(2, timeout=20)

    def make(name):
        both.wait()  # breaks if one graph waits for the end of another
        return [spark.createDataFrame([(name, c) for c in "xy"], "graph string, config string")]

    assert [tuple(r) for r in w._each(("a", "b"), make).collect()] == [("a", "x"), ("a", "y"), ("b", "x"), ("b", "y")]
