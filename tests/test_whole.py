"""Queries that read every row, held against brute force."""

from collections import Counter, defaultdict
from itertools import combinations

from stackline.plans import catalog
from stackline.runtime import table
from stackline.sources.graphs import raw_edges

SF = "/root/testdata/sf0.001"


def test_two_bit_misses_reads_every_step(spark):
    rows = table(spark, SF, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_linestatus", "l_returnflag").collect()
    state, tests, misses = defaultdict(lambda: 1), Counter(), Counter()
    for r in sorted(rows, key=lambda r: r[:4]):
        run, taken = r["l_suppkey"] % 5, r["l_returnflag"] == "R"
        at = run, r["l_linestatus"] == "F"
        tests[run] += 1
        misses[run] += (state[at] >= 2) != taken
        state[at] = min(state[at] + 1, 3) if taken else max(state[at] - 1, 0)
    got = catalog.queries()["two_bit_misses"](spark, SF).collect()
    assert {(r["run"], r["tests"], r["misses"]) for r in got} == {(k, tests[k], misses[k]) for k in tests}
    assert sum(tests.values()) == len(rows)


def test_shared_neighbours_of_all_sources(spark):
    lists = defaultdict(set)
    for r in raw_edges(spark, SF, "user_handoff").collect():
        lists[r["src"]].add(r["dst"])
    shared = Counter(p for l in lists.values() for p in combinations(sorted(l), 2))
    got = catalog.queries()["rel_shared_neighbours"](spark, SF).collect()
    assert {(r["x"], r["y"]): r["shared"] for r in got} == {p: n for p, n in shared.items() if n >= 5}
    assert any(k % 10 for k in lists)
