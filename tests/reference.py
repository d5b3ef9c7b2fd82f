"""Brute-force versions for small graphs, written for clarity only."""

import random


def random_digraph(seed, n_max=9, density=None, parallel=False):
    r = random.Random(seed)
    n = r.randint(1, n_max)
    p = density if density is not None else r.choice([0.1, 0.2, 0.35])
    edges = [(u, v) for u in range(n) for v in range(n) if u != v and r.random() < p]
    if parallel:
        edges += [(u, u) for u in range(n) if r.random() < 0.2]
    return n, edges


def closure(n, edges):
    out = {u: set() for u in range(n)}
    for u, v in edges:
        out[u].add(v)
    reach = {}
    for s in range(n):
        seen, line = {s}, [s]
        while line:
            for v in out[line.pop()]:
                if v not in seen:
                    seen.add(v)
                    line.append(v)
        reach[s] = seen
    return reach


def scc_of(n, edges):
    r = closure(n, edges)
    return {u: min(v for v in r[u] if u in r[v]) for u in range(n)}


def depth_first(n, lists, roots):
    """(order, pop, parent) by recursion-free textbook search."""
    order, pop, parent, seen = [], {}, {}, set()
    for r in roots:
        if r in seen:
            continue
        seen.add(r)
        order.append(r)
        parent[r] = None
        stack = [(r, iter(lists.get(r, ())))]
        while stack:
            u, it = stack[-1]
            v = next((x for x in it if x not in seen), None)
            if v is None:
                pop[u] = len(order)
                stack.pop()
            else:
                seen.add(v)
                order.append(v)
                parent[v] = u
                stack.append((v, iter(lists.get(v, ()))))
    return order, pop, parent


def adjacency(edges):
    lists = {}
    for u, v in sorted(edges):
        lists.setdefault(u, []).append(v)
    return lists


def two_phase(n, edges):
    entered = {v for _, v in edges}
    return [v for v in range(n) if v not in entered] + [v for v in range(n) if v in entered]


def bridges_of(n, edges):
    und = {(min(e), max(e)) for e in edges if e[0] != e[1]}
    both = lambda es: [*es, *((v, u) for u, v in es)]
    return {e for e in und if e[1] not in closure(n, both(und - {e}))[e[0]]}
