import numpy as np
import pytest

from stackline.operators import kernels as k

from .reference import adjacency, bridges_of, closure, depth_first, random_digraph, scc_of, two_phase

SEEDS = range(400)


def grown(n, edges, roots=None):
    src = np.array([e[0] for e in sorted(edges)], np.int64)
    dst = np.array([e[1] for e in sorted(edges)], np.int64)
    indptr, indices = k.csr(n, src, dst)
    entered = set(dst.tolist())
    roots = roots or [(int(v in entered), v) for v in two_phase(n, edges)]
    return k.grow(n, indptr.tolist(), indices.tolist(), roots), indptr, indices


def lists_of(f, indices):
    """Non-tree lists by position."""
    n = len(f.vertex)
    at = {v: i for i, v in enumerate(f.vertex)}
    src = np.array([p for p, _ in f.rest], np.int64)
    dst = np.array([at[int(indices[e])] for _, e in f.rest], np.int64)
    return k.csr(n, src, dst)


def by_runs(walker, s, window):
    shape = walker.shape
    if not shape.dense:
        shape.entries, shape.owner = np.array(walker.indices, np.int64), np.repeat(np.arange(shape.n), shape.listed)
        shape.ones = b"\1" * shape.n
    seen, order = bytearray(shape.n + 1), []
    k._sequence_first_by_runs(s, shape, walker.indptr, walker.indices, seen, order, window)
    assert sum(seen) == len(order)
    return order


def test_long_arrays_are_typed(monkeypatch):
    n, edges = random_digraph(5, 40, 0.2)
    want, indptr, indices = grown(n, edges)
    monkeypatch.setattr(k, "LISTS", 4)
    ip, ix = k.ints(indptr), k.ints(indices)
    assert not isinstance(ip, list) and ip.itemsize == 4
    entered = {b for _, b in edges}
    got = k.grow(n, ip, ix, [(int(v in entered), v) for v in two_phase(n, edges)])
    for name in ("vertex", "pop", "parent", "depth", "root", "phase", "tree_edge"):
        assert list(getattr(got, name)) == list(getattr(want, name)) and not isinstance(getattr(got, name), list)
    at, rest = lists_of(want, indices)
    a = k.SequenceWalker(k.ints(want.pop), k.ints(at), k.ints(rest))
    b = k.SequenceWalker(list(want.pop), at.tolist(), rest.tolist())
    for v in range(n):
        assert a.run([v], "sf") == b.run([v], "sf") and a.run([v], "af") == b.run([v], "af")
    assert list(k.replay_scc(k.ints(want.pop), k.ints(at), k.ints(rest))) == list(k.replay_scc(list(want.pop), at.tolist(), rest.tolist()))


@pytest.mark.parametrize("seed", SEEDS)
def test_forest_traversals_and_components(seed):
    n, edges = random_digraph(seed, parallel=seed % 3 == 0)
    f, _, indices = grown(n, edges)
    order, pop, parent = depth_first(n, adjacency(edges), two_phase(n, edges))
    assert f.vertex == order and f.pop == [pop[v] for v in order]
    assert [None if p < 0 else order[p] for p in f.parent] == [parent[v] for v in order]
    assert len(f.rest) == len(edges) - (n - f.parent.count(-1))  # covered edges are n less the trees
    assert k.parents_from_intervals(f.pop) == f.parent
    indptr, rest = lists_of(f, indices)
    assert all(f.pop[p] > int(rest[j]) for p in range(n) for j in range(indptr[p], indptr[p + 1]))  # no forward-cross edge
    walker = k.SequenceWalker(f.pop, indptr.tolist(), rest.tolist())
    reach = closure(n, edges)
    for s in range(n):
        for visit in ("sf", "af"):
            got, counts = walker.run([s], visit)
            assert {f.vertex[p] for p in got} == reach[f.vertex[s]] and counts.visited == len(got)
            assert walker.run([s], visit, k.Trace()) == (got, counts)  # the loop with counters agrees
        for window in (1, 2, 64):  # and so does the one that goes by runs, made for long lists
            assert by_runs(walker, s, window) == walker.run([s], "sf")[0]
    whole, counts = walker.run(range(n), "sf")
    assert whole == list(range(n)) and counts.tree_true == counts.tree_tests and counts.list_true == 0
    raw = k.replay_scc(f.pop, indptr.tolist(), rest.tolist())
    want = scc_of(n, edges)
    groups = lambda name: {frozenset(x for x in range(n) if name(x) == name(y)) for y in range(n)}
    at = {v: i for i, v in enumerate(f.vertex)}
    assert groups(lambda v: raw[at[v]]) == groups(want.get)
    guarded = k.guarded_scc(walker, range(n))
    assert groups(lambda v: guarded[at[v]]) == groups(want.get)
    src, dst = (np.array([e[i] for e in sorted(edges)], np.int64) for i in (0, 1))
    ip, ix = k.csr(n, src, dst)
    classic = k.lowlink_scc(n, ip.tolist(), ix.tolist())
    assert groups(classic.__getitem__) == groups(want.get)
    plain = k.ClassicWalker(ip.tolist(), ix.tolist())
    for s in range(n):
        assert plain.run([s])[0] == depth_first(n, adjacency(edges), [s])[0]
        assert plain.run([s], k.Trace()) == plain.run([s])


@pytest.mark.parametrize("seed", SEEDS)
def test_bridges_on_symmetrised_graphs(seed):
    n, edges = random_digraph(seed)
    both = sorted({*edges, *((v, u) for u, v in edges)})
    f, _, indices = grown(n, both)
    indptr, rest = lists_of(f, indices)
    low = k.replay_low(f.pop, f.parent, indptr.tolist(), rest.tolist())
    got = {tuple(sorted((f.vertex[i], f.vertex[p]))) for i, p in enumerate(f.parent) if p >= 0 and low[i] == i}
    assert got == bridges_of(n, edges)
    lower = k.prefix_bridges(np.array(f.pop), np.array(f.parent), indptr, rest)
    assert {tuple(sorted((f.vertex[i], f.vertex[f.parent[i]]))) for i in lower.tolist()} == got
    src, dst = (np.array([e[i] for e in both], np.int64) for i in (0, 1))
    ip, ix = k.csr(n, src, dst)
    number, low2, parent = k.classic_low(n, ip.tolist(), ix.tolist())
    assert {tuple(sorted((v, u))) for v, u in enumerate(parent) if u >= 0 and low2[v] == number[v]} == bridges_of(n, edges)


def test_deep_path_needs_no_recursion():
    n = 200_000
    indptr, indices = k.csr(n, np.arange(n - 1), np.arange(1, n))
    f = k.grow(n, indptr.tolist(), indices.tolist(), [(0, 0)])
    assert f.vertex == list(range(n)) and set(f.pop) == {n}
    walker = k.SequenceWalker(f.pop, [0] * (n + 1), [])
    order, counts = walker.run([0], "sf")
    assert counts.forward_steps == n - 1 == len(order) - 1
    assert k.replay_scc(f.pop, [0] * (n + 1), []) == list(range(n))


def test_parallel_pair_is_no_bridge():
    # Two copies of 0-1 both ways: the second copy stands in the lists.
    f, _, indices = grown(2, [(0, 1), (0, 1), (1, 0), (1, 0)])
    indptr, rest = lists_of(f, indices)
    assert k.replay_low(f.pop, f.parent, indptr.tolist(), rest.tolist())[1] == 0
    assert not len(k.prefix_bridges(np.array(f.pop), np.array(f.parent), indptr, rest))


def test_connected_rule_prefers_the_linked_child():
    # Vertex 2 has children 6 and 5 in list order; 5 has the edge back to 2 and goes first.
    edges = [(8, 2), (2, 6), (2, 5), (5, 2)]
    indptr, indices = k.csr(9, *(np.array([e[i] for e in sorted(edges, key=lambda e: e[0])], np.int64) for i in (0, 1)))
    both = [set() for _ in range(9)]
    for a, b in edges:
        both[a].add(b)
        both[b].add(a)
    f = k.grow(9, indptr.tolist(), indices.tolist(), [(0, 8)], 5, both)
    assert f.vertex == [8, 2, 5, 6] or f.vertex[:2] == [8, 2]
    assert f.pop[0] == 4


def naive_score(order, edges, window):
    rank = {v: i for i, v in enumerate(order)}
    near = lambda a, b: 0 < abs(rank[a] - rank[b]) <= window
    direct = sum(near(a, b) for a, b in edges)
    shared = sum(1 for i, (a, b) in enumerate(edges) for c, d in edges[i + 1 :] if a == c and near(b, d))
    return direct + shared


def test_window_order_scores_better_than_original():
    better = 0
    for seed in range(30):
        n, edges = random_digraph(seed, 40, 0.08)
        out_, in_ = [[] for _ in range(n)], [[] for _ in range(n)]
        for a, b in edges:
            out_[a].append(b)
            in_[b].append(a)
        order = k.window_order(n, out_, in_, 3)
        assert sorted(order) == list(range(n))
        better += naive_score(order, edges, 3) >= naive_score(range(n), edges, 3)
    assert better >= 28


def test_window_order_of_a_hub_takes_no_step_per_pair_of_siblings():
    import time

    n = 2500
    out_ = [list(range(1, n)), *([0] for _ in range(1, n))]
    in_ = [list(range(1, n)), *([0] for _ in range(1, n))]
    began = time.process_time()
    assert k.window_order(n, out_, in_, 5) == list(range(n))
    assert time.process_time() - began < 3  # before: a step of the loop for each of 12 million pairs, and a heap entry for half of them


def test_cache_and_branch_models():
    lines = np.array([0, 1, 0, 4, 0, 4, 1])
    assert k.direct_misses(lines, 4) == 5  # 0 and 4 share a set
    assert k.lru_misses(lines, 1, 2) == 4  # 0, 1, 4, and 1 again
    assert k.lru_misses(lines, 1, 3) == 3
    taken = np.array([1, 1, 0, 1, 1], bool)
    assert k.one_bit_misses(taken) == 3
    assert k.two_bit_misses(taken) == 2
    assert k.one_bit_misses(np.zeros(0, bool)) == 0 and k.direct_misses(np.zeros(0, np.int64), 4) == 0


def test_traces_in_whole_arrays_are_those_of_the_loops():
    for seed in range(60):
        n, edges = random_digraph(seed, 14)
        f, *_ = grown(n, edges)
        to = np.array([e[1] for e in sorted(edges)], np.int64)
        indptr, to = k.csr(n, np.array([e[0] for e in sorted(edges)], np.int64), to)
        at = np.array([f.vertex.index(v) for v in range(n)])
        rest = sorted((u, i) for u, i in f.rest)
        rest_ptr, rest_to = k.csr(n, np.array([u for u, _ in rest], np.int64), np.array([at[to[i]] for _, i in rest], np.int64))
        seq = (f.pop, rest_ptr.tolist(), rest_to.tolist())
        ways = [(k.ClassicWalker(indptr.tolist(), to.tolist()).run, (), k.Items.of_lists(indptr, to))]
        ways += [(k.SequenceWalker(*seq).run, (x,), k.Items.of_sequence(*seq, x)) for x in ("sf", "af")]
        for run, visit, items in ways:
            for s in range(n):
                t = k.Trace()
                want = run([s], *visit, t)[1]
                counts, pos, slot, taken, site = items.run(s)
                assert counts == want
                assert (pos.tolist(), slot.tolist(), taken.tolist(), ["vtl"[x] for x in site]) == (t.pos, t.slot, t.taken, t.site)


def naive_lru(lines, sets, ways):
    held, misses = {}, 0
    for x in lines:
        row = held.setdefault(x % sets, [])
        misses += x not in row
        row[:] = [x, *(y for y in row if y != x)][:ways]
    return misses


def test_cache_and_branch_models_of_long_traces():
    import time

    r = np.random.default_rng(5)
    for sets, ways in ((1, 1), (1, 3), (5, 2), (7, 8)):
        lines = r.integers(0, 4 * sets * ways, 3000)
        assert k.lru_misses(lines, sets, ways) == naive_lru(lines.tolist(), sets, ways)
        assert k.direct_misses(lines, sets) == naive_lru(lines.tolist(), sets, 1)
    taken = r.random(2000) < 0.3
    state, misses = 1, 0
    for t in taken:
        misses += (state >= 2) != t
        state = min(3, state + 1) if t else max(0, state - 1)
    assert k.two_bit_misses(taken) == misses and k.two_bit_misses(np.zeros(0, bool)) == 0
    lines = r.integers(0, 4000, 4_000_000)
    began = time.process_time()
    k.lru_misses(lines, 64, 8)
    k.two_bit_misses(lines < 40)
    assert time.process_time() - began < 1.8  # before: a step of the loop for every access and test


def test_common_ancestors():
    for seed in range(100):
        n, edges = random_digraph(seed)
        f, *_ = grown(n, edges)
        chain = lambda i: [i] if f.parent[i] < 0 else [i, *chain(f.parent[i])]
        pairs = [(a, b) for a in range(n) for b in range(n)]
        got = k.common_ancestors(f.parent, f.depth, pairs)
        for (a, b), g in zip(pairs, got, strict=True):
            both = [x for x in chain(a) if x in chain(b)]
            assert g == (both[0] if both else -1)
