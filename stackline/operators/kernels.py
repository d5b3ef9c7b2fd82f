"""Single-task depth-first kernels over dense integer arrays, with explicit stacks and local cursors.

A graph is ``(n, indptr, indices)``; a sequence is ``(pop, indptr, indices)`` where list entries are
positions. Loops are plain Python over lists, which is faster than numpy for one element at a time; beyond
``LISTS`` entries they run over typed arrays of 4 or 8 bytes an entry, so that memory and not speed sets the limit.
"""

from __future__ import annotations

from array import array
from collections.abc import Iterable, Sequence
from dataclasses import dataclass, field

import numpy as np


LISTS = 8_000_000


def ints(a) -> Sequence[int]:
    """A whole-number array for a loop: a list, or a typed array if it is long."""
    a = np.asarray(a)
    return a.tolist() if len(a) <= LISTS else typed(a)


def typed(a) -> array:
    """Whole numbers as a typed array: for rows that a loop takes as slices, each read once from front to end."""
    a = np.asarray(a)
    small = len(a) == 0 or (-(1 << 31) <= int(a.min()) and int(a.max()) < 1 << 31)
    return array("i" if small else "q", np.ascontiguousarray(a, np.int32 if small else np.int64).tobytes())


def marks(n: int):
    """Marks of what a loop has seen; a list is read fastest."""
    return [False] * n if n <= LISTS else bytearray(n)


def filled(n: int, value: int):
    """``n`` times the value, to be written by a loop."""
    return [value] * n if n <= LISTS else array("q", [value]) * n


def growing(n: int):
    """An empty sequence that will get some ``n`` entries."""
    return [] if n <= LISTS else array("q")


def csr(n: int, src: np.ndarray, *cols: np.ndarray) -> tuple[np.ndarray, ...]:
    """``indptr`` and the columns grouped by ``src``; the given order stays within a vertex."""
    order = np.argsort(src, kind="stable")
    indptr = np.zeros(n + 1, np.int64)
    np.cumsum(np.bincount(src, minlength=n), out=indptr[1:])
    return (indptr, *(c[order] for c in cols))


@dataclass
class Forest:
    """A depth-first forest in visit order: everything is indexed by position."""

    vertex: Sequence[int] = field(default_factory=list)
    pop: Sequence[int] = field(default_factory=list)
    parent: Sequence[int] = field(default_factory=list)
    depth: Sequence[int] = field(default_factory=list)
    root: Sequence[int] = field(default_factory=list)
    phase: Sequence[int] = field(default_factory=list)
    tree_edge: Sequence[int] = field(default_factory=list)  # number of the edge from the parent, -1 at roots
    rest_pos: np.ndarray = field(default_factory=lambda: np.zeros(0, np.int64))  # source positions of the other edges, ascending
    rest_edge: np.ndarray = field(default_factory=lambda: np.zeros(0, np.int64))  # and their numbers, in list order

    @property
    def rest(self) -> list[tuple[int, int]]:
        return list(zip(self.rest_pos.tolist(), self.rest_edge.tolist(), strict=True))


def grow(n: int, indptr: list[int], indices: list[int], roots: Iterable[tuple[int, int]], window: int | None = None,
         both: list[set[int]] | None = None) -> Forest:
    """Depth-first forest from ``roots`` of (phase, vertex); every edge that is not a tree edge is filed in ``rest``.

    With ``window``, the next child is the unvisited neighbour with most edges, either way, to the last
    ``window`` vertices of the sequence; ``both`` holds neighbours in both directions.

    The loop keeps three things per vertex (order, parent, tree edge) and passes over visited targets;
    depth, root, phase and the other edges follow from those in whole arrays.
    """
    out = Forest(growing(n), parent=growing(n), tree_edge=growing(n))
    where = filled(n, -1)
    order, parent, tree_edge, heads = out.vertex, out.parent, out.tree_edge, []
    pop = filled(n, 0)
    step = _step_connected(indptr, indices, where, order, window, both) if window else None
    cursor, ends = indptr[:n], indptr[1:]
    for phase, r in roots:
        if where[r] >= 0:
            continue
        heads.append((len(order), phase))
        where[r] = len(order)
        order.append(r)
        parent.append(-1)
        tree_edge.append(-1)
        stack = [r]
        while stack:
            u = stack[-1]
            if step:
                k = step(u)
                found = k >= 0
            else:
                k, end = cursor[u], ends[u]
                while k < end and where[indices[k]] >= 0:
                    k += 1
                found = k < end
                cursor[u] = k + 1
            if found:
                v = indices[k]
                where[v] = len(order)
                order.append(v)
                parent.append(where[u])
                tree_edge.append(k)
                stack.append(v)
            else:
                pop[where[u]] = len(order)
                stack.pop()
    out.pop = pop[: len(order)]
    depth = growing(n)
    for p in parent:
        depth.append(depth[p] + 1 if p >= 0 else 0)
    out.depth = depth
    if order:
        lengths = np.diff([*(h for h, _ in heads), len(order)])
        out.root, out.phase = (ints(np.repeat(np.array(x, np.int64), lengths)) for x in zip(*heads, strict=True))
        at, up_to = np.asarray(indptr), np.asarray(order)
        first, last = at[:n][up_to], at[1:][up_to]
        source = np.repeat(np.arange(len(order)), last - first)
        edge = np.arange(len(source)) - np.repeat(np.cumsum(last - first) - (last - first), last - first) + np.repeat(first, last - first)
        tree = np.zeros(max(1, len(indices)), bool)
        taken = np.asarray(tree_edge)
        tree[taken[taken >= 0]] = True
        beside = ~tree[edge] if len(edge) else np.zeros(0, bool)
        out.rest_pos, out.rest_edge = source[beside], edge[beside]
    return out


def count_trees(n: int, src: np.ndarray, dst: np.ndarray) -> tuple[int, int]:
    """Trees of the two-phase forest, and weak components: trees less the edges between them that join two groups of trees."""
    entered = np.zeros(n, bool)
    entered[dst] = True
    at, to = csr(n, src, dst)
    f = grow(n, ints(at), ints(to), ((int(entered[v]), v) for v in np.argsort(entered, kind="stable").tolist()))
    trees = int(np.count_nonzero(np.asarray(f.parent) < 0))
    root = np.zeros(n, np.int64)
    root[np.asarray(f.vertex, np.int64)] = np.asarray(f.root, np.int64)
    a, b = root[src], root[dst]
    between = np.unique(a[a != b] * n + b[a != b])
    up = list(range(n)) if len(between) else []
    components = trees
    for x, y in zip((between // max(n, 1)).tolist(), (between % max(n, 1)).tolist(), strict=True):
        while up[x] != x:
            up[x] = x = up[up[x]]
        while up[y] != y:
            up[y] = y = up[up[y]]
        if x != y:
            up[max(x, y)] = min(x, y)
            components -= 1
    return trees, components


def _step_connected(indptr, indices, where, order, window, both):
    """The next edge of a vertex by the most-connected rule, or -1."""

    def step(u: int) -> int:
        fresh = [e for e in range(indptr[u], indptr[u + 1]) if where[indices[e]] < 0]
        if not fresh:
            return -1
        recent = order[-window:]
        return max(fresh, key=lambda e: (sum(x in both[indices[e]] for x in recent), -e))

    return step


@dataclass
class Counts:
    """What one run did: tests at the tree and list sites, how many were true, steps to the next position."""

    visited: int = 0
    tree_tests: int = 0
    tree_true: int = 0
    list_tests: int = 0
    list_true: int = 0
    forward_steps: int = 0


@dataclass
class Trace:
    """Events in program order. site: v visit, t tree test, l list test; slot: list index or -1."""

    site: list[str] = field(default_factory=list)
    pos: list[int] = field(default_factory=list)
    taken: list[bool] = field(default_factory=list)
    slot: list[int] = field(default_factory=list)

    def add(self, site: str, pos: int, taken: bool, slot: int = -1) -> None:
        self.site.append(site)
        self.pos.append(pos)
        self.taken.append(taken)
        self.slot.append(slot)


class SequenceWalker:
    """Runs on one packed sequence; the visited marks are cleared by the list of what was touched."""

    def __init__(self, pop: Sequence[int], indptr: Sequence[int], indices: Sequence[int], cut: list[bool] | None = None,
                 tree_ord: Sequence[int] | None = None, list_ord: Sequence[int] | None = None) -> None:
        self.pop, self.indptr, self.indices = pop, indptr, indices
        self.cut, self.tree_ord, self.list_ord = cut, tree_ord, list_ord
        self.seen = bytearray(len(pop) + 1)
        self.marks = None
        self.shape: _Shape | None = None

    def run(self, sources: Iterable[int], visit: str = "sf", trace: Trace | None = None) -> tuple[list[int], Counts]:
        """Visit order from the sources, one after the other. visit: sf, af or ordered."""
        if visit in ("sf", "af") and trace is None and self.cut is None:
            return self._plain(sources, visit)
        pop, indptr, indices, cut, seen, n = self.pop, self.indptr, self.indices, self.cut, self.seen, len(self.pop)
        order: list[int] = []
        c = Counts()
        at: list[int] = []
        tree: list[int] = []
        rest: list[int] = []
        pending: list[int] = []
        for s in sources:
            if seen[s]:
                continue
            pending.append(s)
            while pending or at:
                if pending:
                    u = pending.pop()
                    seen[u] = 1
                    if order and u == order[-1] + 1:
                        c.forward_steps += 1
                    order.append(u)
                    at.append(u)
                    tree.append(u + 1)
                    rest.append(indptr[u])
                    if trace:
                        trace.add("v", u, True)
                u, t, k = at[-1], tree[-1], rest[-1]
                tree_live = t < n and pop[t] <= pop[u]
                list_live = k < indptr[u + 1]
                if tree_live and list_live:
                    by_tree = visit == "sf" or (visit == "ordered" and self.tree_ord[t] < self.list_ord[k])
                else:
                    by_tree = tree_live
                if by_tree:
                    tree[-1] = pop[t]
                    if cut is not None and cut[t]:
                        continue
                    fresh = not seen[t]
                    c.tree_tests += 1
                    c.tree_true += fresh
                    if trace:
                        trace.add("t", t, fresh)
                    if fresh:
                        pending.append(t)
                elif list_live:
                    rest[-1] = k + 1
                    v = indices[k]
                    fresh = not seen[v]
                    c.list_tests += 1
                    c.list_true += fresh
                    if trace:
                        trace.add("l", v, fresh, k)
                    if fresh:
                        pending.append(v)
                else:
                    at.pop()
                    tree.pop()
                    rest.pop()
        for u in order:
            seen[u] = 0
        c.visited = len(order)
        return order, c


    def prepare(self) -> None:
        if self.shape is None:
            self.shape = _Shape(self.pop, self.indptr, self.indices)
            self.marks = marks(len(self.pop) + 1)

    def _plain(self, sources: Iterable[int], visit: str) -> tuple[list[int], Counts]:
        """The same runs in loops without counters; the counts follow from what was visited.

        Every child and list entry of a visited vertex is tested exactly once.
        """
        self.prepare()
        shape, order, started, by_list = self.shape, [], 0, 0
        search = _adjacency_first if visit == "af" else _sequence_first_by_runs if shape.dense else _sequence_first
        seen = self.seen if search is _sequence_first_by_runs else self.marks
        for s in sources:
            if not seen[s]:
                started += 1
                by_list += search(s, shape, self.indptr, self.indices, seen, order)
        _clear(seen, order)
        o = np.array(order, np.int64)
        tests = int(shape.children[o].sum())
        forward = int(np.count_nonzero(np.diff(o) == 1))
        return order, Counts(len(order), tests, len(order) - started - by_list, int(shape.listed[o].sum()), by_list, forward)


def _clear(seen, order: list[int]) -> None:
    if len(order) > len(seen) // 64:
        seen[:] = bytes(len(seen)) if isinstance(seen, bytearray) else [False] * len(seen)
    else:
        for u in order:
            seen[u] = False


class _Shape:
    """What the loops look up in a sequence; it depends on the intervals and the lengths of the lists alone."""

    def __init__(self, pop: Sequence[int], indptr: Sequence[int], indices: Sequence[int]) -> None:
        n = self.n = len(pop)
        p, self.listed = np.asarray(pop, np.int64), np.diff(np.asarray(indptr, np.int64))
        beyond = np.append(p, n + 1)  # a place after the last, below no vertex
        after = beyond[1:]
        inner = after <= p  # the next position is a child
        several = inner & (beyond[np.minimum(after, n)] <= p)
        self.far = ints(beyond)
        self.several = bytearray(several.astype(np.uint8).tobytes())  # has a second child
        self.busy = bytearray((several | (self.listed > 0)).astype(np.uint8).tobytes())  # has something to test after its first child
        leaves = np.flatnonzero(~inner)
        #: Where the run of first children that begins at a position ends.
        self.run_end = ints(leaves[np.searchsorted(leaves, np.arange(n))] + 1) if n else []
        up = np.array(parents_from_intervals(pop), np.int64)
        self.children = np.bincount(up[up >= 0], minlength=n)
        self.dense = len(indices) >= 4 * n
        if self.dense:  # entries lie in the order of positions, so those of a run are one slice
            self.entries = np.asarray(indices)
            self.owner = np.repeat(np.arange(n), self.listed)
            self.ones = b"\1" * n


def _sequence_first(s: int, shape: _Shape, indptr, indices, seen, order: list[int]) -> int:
    """Tree children first, vertex by vertex; a vertex with nothing left to test is not stacked. Returns visits by list."""
    far, busy, n = shape.far, shape.busy, shape.n
    visit = order.append
    frames: list[tuple] = []  # vertex, next child, what is left of its list once that is begun
    push, back = frames.append, frames.pop
    by_list = 0
    seen[s] = True
    visit(s)
    u, t, rest = s, s + 1, None
    while True:
        if rest is None:
            end = far[u]
            while far[t] <= end:
                if seen[t]:
                    t = far[t]
                else:
                    end = far[t]
                    if busy[u]:
                        push((u, end, None))
                    u = t
                    seen[t] = True
                    visit(t)
                    t += 1
            rest = iter(indices[indptr[u] : indptr[u + 1]])
        for v in rest:
            if not seen[v]:
                push((u, n, rest))
                by_list += 1
                u = v
                seen[u] = True
                visit(u)
                t, rest = u + 1, None
                break
        else:
            if not frames:
                return by_list
            u, t, rest = back()


def _sequence_first_by_runs(s: int, shape: _Shape, indptr, indices, seen: bytearray, order: list[int], window: int = 64) -> int:
    """The same order, run by run, for sequences with long lists.

    A run of first children is one stretch of positions: it is visited as far as it is unvisited in one step, and
    stacked as one frame ``(lowest, present, child, list place)``. On the way back the lists of up to ``window``
    vertices of a run, one slice of the entries, are looked through at once for the last one with an unvisited
    target; vertices above that one, unless they have a second child, are done. Returns visits by list.
    """
    far, several, run_end, n = shape.far, shape.several, shape.run_end, shape.n
    entries, owner, ones = shape.entries, shape.owner, shape.ones
    marks = np.frombuffer(seen, np.uint8)
    visit, extend = order.append, order.extend
    first_seen, last_several = seen.find, several.rfind
    frames: list[tuple[int, int, int, int]] = []
    push, back = frames.append, frames.pop
    by_list = 0
    seen[s] = 1
    visit(s)
    low = u = s
    t, k = s + 1, indptr[s]
    while True:
        end = far[u]
        while far[t] <= end:
            if seen[t]:
                t = far[t]
                continue
            push((low, u, far[t], k))
            stop = run_end[t]
            to = first_seen(1, t + 1, stop)
            if to < 0:
                to = stop
            seen[t:to] = ones[t:to]
            extend(range(t, to))
            low, u = t, to - 1
            t, k, end = (far[to] if to < stop else n), indptr[u], far[u]
        while True:
            last = indptr[u + 1]
            while k < last and seen[indices[k]]:
                k += 1
            if k < last:
                push((low, u, n, k + 1))
                low = u = indices[k]
                by_list += 1
                seen[u] = 1
                visit(u)
                t, k = u + 1, indptr[u]
                break
            if u > low:
                bottom = max(low, u - window)
                begin = indptr[bottom]
                at = marks[entries[begin : indptr[u]]].tobytes().rfind(0)
                left = max(int(owner[begin + at]) if at >= 0 else -1, last_several(1, bottom, u))
                if left >= 0:
                    u = left
                    k = indptr[u]
                    if several[u]:
                        t = far[u + 1]
                        break
                    continue
                if bottom > low:
                    u = bottom
                    k = indptr[u + 1]
                    continue
            if not frames:
                return by_list
            low, u, t, k = back()
            if far[t] <= far[u]:
                break


def _adjacency_first(s: int, shape: _Shape, indptr, indices, seen, order: list[int]) -> int:
    """List entries first, then tree children. Returns visits by list."""
    far = shape.far
    visit = order.append
    frames: list[tuple] = []  # vertex, next child, what is left of its list
    push, back = frames.append, frames.pop
    by_list = 0
    seen[s] = True
    visit(s)
    u, t, rest = s, s + 1, iter(indices[indptr[s] : indptr[s + 1]])
    while True:
        for v in rest:
            if not seen[v]:
                push((u, t, rest))
                u = v
                by_list += 1
                break
        else:
            end = far[u]
            while far[t] <= end and seen[t]:
                t = far[t]
            if far[t] > end:
                if not frames:
                    return by_list
                u, t, rest = back()
                continue
            if far[far[t]] <= end:  # a later child is left
                push((u, far[t], rest))
            u = t
        seen[u] = True
        visit(u)
        t, rest = u + 1, iter(indices[indptr[u] : indptr[u + 1]])


class ClassicWalker:
    """Plain depth-first search over adjacency lists, vertices named by their rank."""

    def __init__(self, indptr: Sequence[int], indices: Sequence[int]) -> None:
        self.indptr, self.indices = indptr, indices
        self.seen = marks(len(indptr) - 1)
        self.listed: np.ndarray | None = None

    def prepare(self) -> None:
        if self.listed is None:
            self.listed = np.diff(np.asarray(self.indptr))

    def run(self, sources: Iterable[int], trace: Trace | None = None) -> tuple[list[int], Counts]:
        if trace is None:
            return self._plain(sources)
        indptr, indices, seen = self.indptr, self.indices, self.seen
        order: list[int] = []
        c = Counts()
        for s in sources:
            if seen[s]:
                continue
            stack, cursor, enter = [], [], s
            while True:
                if enter >= 0:
                    seen[enter] = 1
                    if order and enter == order[-1] + 1:
                        c.forward_steps += 1
                    order.append(enter)
                    stack.append(enter)
                    cursor.append(indptr[enter])
                    if trace:
                        trace.add("v", enter, True)
                    enter = -1
                if not stack:
                    break
                k = cursor[-1]
                if k < indptr[stack[-1] + 1]:
                    cursor[-1] = k + 1
                    v = indices[k]
                    fresh = not seen[v]
                    c.list_tests += 1
                    c.list_true += fresh
                    if trace:
                        trace.add("l", v, fresh, k)
                    if fresh:
                        enter = v
                else:
                    stack.pop()
                    cursor.pop()
        for u in order:
            seen[u] = 0
        c.visited = len(order)
        return order, c


    def _plain(self, sources: Iterable[int]) -> tuple[list[int], Counts]:
        """The same search in a loop without counters."""
        indptr, indices, seen = self.indptr, self.indices, self.seen
        order: list[int] = []
        visit = order.append
        frames: list = []  # what is left of the list of each open vertex
        push, back = frames.append, frames.pop
        started = 0
        for s in sources:
            if seen[s]:
                continue
            started += 1
            seen[s] = True
            visit(s)
            rest = iter(indices[indptr[s] : indptr[s + 1]])
            while True:
                for u in rest:
                    if not seen[u]:
                        push(rest)
                        seen[u] = True
                        visit(u)
                        rest = iter(indices[indptr[u] : indptr[u + 1]])
                        break
                else:
                    if not frames:
                        break
                    rest = back()
        _clear(seen, order)
        self.prepare()
        o = np.array(order, np.int64)
        return order, Counts(len(order), 0, 0, int(self.listed[o].sum()), len(order) - started, int(np.count_nonzero(np.diff(o) == 1)))


class Items:
    """What each vertex tests, in order, as one list per vertex: ``(target, tree or list site, list place or -1)``.

    A run is then a plain search over these lists, and its whole trace follows from the visit order and the item by
    which each vertex was entered, in whole arrays.
    """

    def __init__(self, n: int, indptr, target: np.ndarray, tree: np.ndarray, slot: np.ndarray) -> None:
        self.n, self.target, self.tree, self.slot = n, target, tree, slot
        self.first = np.asarray(indptr, np.int64)
        self.owner = np.repeat(np.arange(n), np.diff(self.first))
        self.at, self.to, self.seen = ints(indptr), ints(target), bytearray(n)

    @classmethod
    def of_lists(cls, indptr, indices) -> Items:
        target = np.asarray(indices)
        return cls(len(indptr) - 1, indptr, target, np.zeros(len(target), bool), np.arange(len(target)))

    @classmethod
    def of_sequence(cls, pop, indptr, indices, visit: str) -> Items:
        """Tree children first (``sf``), or list entries first (``af``)."""
        n, listed = len(pop), np.asarray(indices, np.int64)
        up = np.array(parents_from_intervals(ints(pop)), np.int64)
        child = np.flatnonzero(up >= 0)
        source = np.concatenate([up[child], np.repeat(np.arange(n), np.diff(np.asarray(indptr, np.int64)))])
        tree = np.arange(len(source)) < len(child)
        by = np.lexsort((tree if visit == "af" else ~tree, source))  # a stable sort: children by position, entries by place
        at, target, tree, slot = csr(n, source[by], np.concatenate([child, listed])[by], tree[by], np.concatenate([np.full(len(child), -1), np.arange(len(listed))])[by])
        return cls(n, at, target, tree, slot)

    def _search(self, s: int) -> tuple[list[int], list[int]]:
        """Visit order, and the item by which each vertex was entered."""
        at, to, seen = self.at, self.to, self.seen
        order, entry, frames = [s], [-1], []
        visit, enter, push, back = order.append, entry.append, frames.append, frames.pop
        seen[s] = 1
        k, last = at[s], at[s + 1]
        while True:
            while k < last and seen[to[k]]:
                k += 1
            if k < last:
                u = to[k]
                enter(k)
                k += 1
                if k < last:
                    push((k, last))
                seen[u] = 1
                visit(u)
                k, last = at[u], at[u + 1]
            elif frames:
                k, last = back()
            else:
                break
        _clear(seen, order)
        return order, entry

    def run(self, s: int) -> tuple[Counts, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """Counts, and per event in program order: vertex, list place or -1, true or not, and site (0 visit, 1 tree, 2 list)."""
        visited, entered = self._search(s)
        order, entry = np.array(visited), np.array(entered)
        place = np.empty(self.n, np.int64)
        place[order] = np.arange(len(order))
        parent = np.append(-1, place[self.owner[entry[1:]]])
        size = [1] * len(order)
        up = parent.tolist()
        for i in range(len(order) - 1, 0, -1):
            size[up[i]] += size[i]
        end = np.arange(len(order)) + np.array(size)
        tests = self.first[order + 1] - self.first[order]
        before = np.cumsum(tests) - tests
        # Of the tests of vertices visited before, those behind the item that leads down to a vertex come later.
        left = np.append(0, self.first[self.owner[entry[1:]] + 1] - entry[1:] - 1)
        later = np.cumsum(left - np.bincount(end, left, len(order) + 1)[: len(order)].astype(np.int64))
        when = np.arange(len(order)) + before - later
        # Events below each vertex: its subtree's visits and tests.
        all_tests = np.append(before, before[-1] + tests[-1])
        below = np.array(size) + all_tests[end] - before
        item = np.arange(int(tests.sum())) - np.repeat(before - self.first[order], tests)
        true = np.zeros(len(item), bool)
        led = before[parent[1:]] + entry[1:] - self.first[order[parent[1:]]]
        true[led] = True
        longer = np.zeros(len(item) + 1, np.int64)
        longer[led + 1] = below[1:]
        longer = np.cumsum(longer)  # events of the subtrees that earlier items of all vertices, in visit order, led to
        tested = np.repeat(when + 1 - before - longer[before], tests) + np.arange(len(item)) + longer[:-1]
        many = len(order) + len(item)
        vertex, slot, taken, site = np.empty(many, np.int64), np.full(many, -1, np.int64), np.ones(many, bool), np.zeros(many, np.int8)
        vertex[when], vertex[tested] = order, self.target[item]
        slot[tested], taken[tested], site[tested] = self.slot[item], true, np.where(self.tree[item], 1, 2)
        tree = self.tree[item]
        n_tree, true_tree = int(tree.sum()), int((true & tree).sum())
        counts = Counts(len(order), n_tree, true_tree, len(item) - n_tree, int(true.sum()) - true_tree, int(np.count_nonzero(np.diff(order) == 1)))
        return counts, vertex, slot, taken, site


def replay_scc(pop: list[int], indptr: list[int], indices: list[int]) -> list[int]:
    """Component of each position, named by its least position; no visited test at all.

    Valid for a sequence straight from construction: a vertex's number is its position, and its
    subtree is finished once the scan reaches its pop. Only entries that point backwards can lower a
    vertex's least position, so the others are left out in one pass over the arrays.
    """
    n = len(pop)
    at, to = np.asarray(indptr, np.int64), np.asarray(indices, np.int64)
    source = np.repeat(np.arange(n), np.diff(at)) if n else np.zeros(0, np.int64)
    back = to < source
    starts = ints(np.concatenate([[0], np.cumsum(np.bincount(source[back], minlength=n))])) if n else [0]
    targets = ints(to[back])
    low = ints(np.arange(n))
    comp = filled(n, -1)  # -1 as long as the position is on the side stack
    side: list[int] = []
    open_: list[int] = []

    def finish() -> None:
        u = open_.pop()
        least = low[u]
        a, b = starts[u], starts[u + 1]
        if a < b:
            for v in targets[a:b]:
                if v < least and comp[v] < 0:
                    least = v
        if least == u:
            v = side.pop()
            comp[v] = u
            while v != u:
                v = side.pop()
                comp[v] = u
        elif open_ and least < low[open_[-1]]:
            low[open_[-1]] = least

    for i in range(n):
        while open_ and pop[open_[-1]] <= i:
            finish()
        open_.append(i)
        side.append(i)
    while open_:
        finish()
    return comp


def lowlink_scc(n: int, indptr: list[int], indices: list[int], order: Iterable[int] | None = None) -> list[int]:
    """Classic low-link components over adjacency lists; the name is the first vertex numbered."""
    number, low, comp = [-1] * n, [0] * n, [-1] * n
    side: list[int] = []
    clock = 0
    for r in order if order is not None else range(n):
        if number[r] >= 0:
            continue
        stack, cursor = [r], [indptr[r]]
        number[r] = low[r] = clock
        clock += 1
        side.append(r)
        while stack:
            u, k = stack[-1], cursor[-1]
            if k < indptr[u + 1]:
                cursor[-1] = k + 1
                v = indices[k]
                if number[v] < 0:
                    number[v] = low[v] = clock
                    clock += 1
                    side.append(v)
                    stack.append(v)
                    cursor.append(indptr[v])
                elif comp[v] < 0:
                    low[u] = min(low[u], number[v])
            else:
                stack.pop()
                cursor.pop()
                if low[u] == number[u]:
                    while True:
                        v = side.pop()
                        comp[v] = u
                        if v == u:
                            break
                if stack:
                    low[stack[-1]] = min(low[stack[-1]], low[u])
    return comp


def guarded_scc(walker: SequenceWalker, roots: Iterable[int]) -> list[int]:
    """Low-link components on a sequence that may be patched: both sites test for visited."""
    pop, indptr, indices, cut, n = walker.pop, walker.indptr, walker.indices, walker.cut, len(walker.pop)
    number, low, comp = [-1] * n, [0] * n, [-1] * n
    side: list[int] = []
    clock = 0
    for r in roots:
        if number[r] >= 0:
            continue
        enter = r
        at: list[int] = []
        tree: list[int] = []
        rest: list[int] = []
        while True:
            if enter >= 0:
                number[enter] = low[enter] = clock
                clock += 1
                side.append(enter)
                at.append(enter)
                tree.append(enter + 1)
                rest.append(indptr[enter])
                enter = -1
            if not at:
                break
            u, t, k = at[-1], tree[-1], rest[-1]
            if t < n and pop[t] <= pop[u]:
                tree[-1] = pop[t]
                v = -1 if cut is not None and cut[t] else t
            elif k < indptr[u + 1]:
                rest[-1] = k + 1
                v = indices[k]
            else:
                at.pop()
                tree.pop()
                rest.pop()
                if low[u] == number[u]:
                    while True:
                        v = side.pop()
                        comp[v] = u
                        if v == u:
                            break
                if at:
                    low[at[-1]] = min(low[at[-1]], low[u])
                continue
            if v >= 0:
                if number[v] < 0:
                    enter = v
                elif comp[v] < 0:
                    low[u] = min(low[u], number[v])
    return comp


def replay_low(pop: list[int], parent: list[int], indptr: list[int], indices: list[int]) -> list[int]:
    """Least position met from each subtree of an undirected sequence by one edge besides its own tree edge.

    One copy of the reverse of the tree edge is passed over; a parallel copy counts.
    """
    n = len(pop)
    low = list(range(n))
    for u in range(n - 1, -1, -1):  # children come after their parents
        skip = parent[u]
        least = low[u]
        for k in range(indptr[u], indptr[u + 1]):
            v = indices[k]
            if v == skip:
                skip = -1
            elif v < least:
                least = v
        low[u] = least
        if parent[u] >= 0 and least < low[parent[u]]:
            low[parent[u]] = least
    return low


def prefix_bridges(pop: np.ndarray, parent: np.ndarray, indptr: np.ndarray, indices: np.ndarray) -> np.ndarray:
    """Lower ends of the bridges of an undirected sequence, in whole arrays without a loop.

    Both copies of an edge beside the tree are in the lists, so each pair (lower, upper) counts from its lower end;
    one copy of the reverse of the tree edge is passed over.
    """
    n = len(pop)
    source = np.repeat(np.arange(n), np.diff(indptr))
    up = indices < source
    low, high = source[up], indices[up]
    reverse = parent[low] == high
    # Of several entries from a vertex to its parent the first is the tree edge itself.
    first = np.zeros(len(low), bool)
    rows = np.flatnonzero(reverse)
    first[rows[np.unique(low[rows], return_index=True)[1]]] = True
    low, high = low[~first], high[~first]
    delta = np.bincount(low, minlength=n + 1) - np.bincount(high, minlength=n + 1)
    total = np.concatenate([[0], np.cumsum(delta)])
    return np.flatnonzero((total[pop] - total[np.arange(n)] == 0) & (parent >= 0))


def classic_low(n: int, indptr: list[int], indices: list[int]) -> tuple[list[int], list[int], list[int]]:
    """(number, low, parent) of an undirected graph stored both ways, by plain low-link search."""
    number, low, parent = [-1] * n, [0] * n, [-1] * n
    clock = 0
    for r in range(n):
        if number[r] >= 0:
            continue
        stack, cursor, skipped = [r], [indptr[r]], [True]
        number[r] = low[r] = clock
        clock += 1
        while stack:
            u, k = stack[-1], cursor[-1]
            if k < indptr[u + 1]:
                cursor[-1] = k + 1
                v = indices[k]
                if number[v] < 0:
                    number[v] = low[v] = clock
                    clock += 1
                    parent[v] = u
                    stack.append(v)
                    cursor.append(indptr[v])
                    skipped.append(False)
                elif v == parent[u] and not skipped[-1]:
                    skipped[-1] = True
                else:
                    low[u] = min(low[u], number[v])
            else:
                stack.pop()
                cursor.pop()
                skipped.pop()
                if stack:
                    low[stack[-1]] = min(low[stack[-1]], low[u])
    return number, low, parent


def parents_from_intervals(pop: list[int]) -> list[int]:
    """Parent position of each position, from the intervals alone."""
    parent, open_ = [-1] * len(pop), []
    for i, p in enumerate(pop):
        while open_ and pop[open_[-1]] <= i:
            open_.pop()
        if open_:
            parent[i] = open_[-1]
        open_.append(i)
        assert p > i
    return parent


def window_runs(n: int, indptr: np.ndarray, indices: np.ndarray, window: int, max_degree: int | None = None) -> tuple[list[int], list[int]]:
    """Greedy order: next the vertex that scores best with the last ``window`` placed ones; and where its runs begin.

    The score of a pair is its edges plus its shared in-neighbours; ties go to the lower vertex. Where nothing scores, a
    new run begins with the vertex of largest in-degree that is left. Siblings through a vertex of more than ``max_degree``
    out-neighbours are passed over. What a vertex adds to the scores is one array, taken off when the vertex leaves the
    window, and only what the window touches can score.
    """
    out_ = np.asarray(indices, np.int64)
    in_at, in_ = csr(n, out_, np.repeat(np.arange(n), np.diff(np.asarray(indptr))))
    fresh = iter(np.argsort(-np.diff(in_at), kind="stable").tolist())
    at, back = ints(indptr), ints(in_at)
    score = np.zeros(n, np.int64)
    order: list[int] = []
    heads: list[int] = []
    recent: list[np.ndarray] = []
    while len(order) < n:
        near = np.concatenate(recent) if recent else out_[:0]
        worth = score[near]
        if len(near) and (best := worth.max()) > 0:
            v = int(near[worth == best].min())
        else:
            v = next(u for u in fresh if score[u] >= 0)
            heads.append(len(order))
        order.append(v)
        score[v] = -(1 << 60)  # placed: no sum brings it back
        above = in_[back[v] : back[v + 1]]
        rows = [out_[at[v] : at[v + 1]], above]
        rows += [out_[at[u] : at[u + 1]] for u in above.tolist() if max_degree is None or at[u + 1] - at[u] <= max_degree]
        recent.append(np.concatenate(rows))
        np.add.at(score, recent[-1], 1)
        if len(recent) > window:
            np.subtract.at(score, recent.pop(0), 1)
    return order, heads


def window_order(n: int, out_: list[list[int]], in_: list[list[int]], window: int, max_degree: int | None = None) -> list[int]:
    """The greedy order of lists of neighbours."""
    indptr = np.cumsum([0, *map(len, out_)])
    return window_runs(n, indptr, np.array([w for row in out_ for w in row], np.int64), window, max_degree)[0]


def _by_set(lines: np.ndarray, sets: int) -> np.ndarray:
    """The trace set by set, in order within a set."""
    place = lines % sets
    return lines[np.argsort(place.astype(np.uint16) if sets <= 1 << 16 else place, kind="stable")]


def lru_misses(lines: np.ndarray, sets: int, ways: int) -> int:
    """Misses of a set-associative cache with least-recently-used replacement along a trace of lines.

    One pass of whole arrays per way: an access that misses the first ``d`` places of its set pushes what is in place ``d``
    to the next one, so place ``d + 1`` holds what place ``d`` held at the previous such access. Sets lie end to end: what
    the set before left in a place is a line of that set, so it never hits, and is as good as an empty place.
    """
    now = _by_set(lines, sets)
    held = now
    for _ in range(ways):
        if not len(now):
            break
        held = np.concatenate([np.full(1, -1, held.dtype), held[:-1]])
        missed = now != held
        now, held = now[missed], held[missed]
    return len(now)


def direct_misses(lines: np.ndarray, sets: int) -> int:
    """Misses of a direct-mapped cache: a miss where the set's previous line is another one."""
    return lru_misses(lines, sets, 1)


def one_bit_misses(taken: np.ndarray) -> int:
    """Mispredictions of a predictor that repeats the last outcome and starts at not taken."""
    return int(np.count_nonzero(np.diff(np.concatenate([[0], taken.astype(np.int8)]))))


def two_bit_misses(taken: Iterable[bool]) -> int:
    """Mispredictions of a saturating two-bit counter that starts at 1 and says taken from 2 on; one step per run of equal outcomes."""
    taken = np.asarray(taken if isinstance(taken, np.ndarray) else list(taken), bool)
    state, misses = 1, 0
    starts = np.flatnonzero(np.concatenate([[True], taken[1:] != taken[:-1]])) if len(taken) else np.zeros(0, np.int64)
    for up, length in zip(taken[starts].tolist(), np.diff(np.append(starts, len(taken))).tolist(), strict=True):
        if up:
            misses += min(length, max(0, 2 - state))
            state = min(3, state + length)
        else:
            misses += min(length, max(0, state - 1))
            state = max(0, state - length)
    return misses


def touched_lines(trace: Trace, n: int, line_bytes: int = 64, vertex_bytes: int = 16, slot_bytes: int = 8) -> np.ndarray:
    """Cache lines along a trace: the vertex record per test and visit, the list entry per list read."""
    return lines_of(np.array(trace.pos, np.int64), np.array(trace.slot, np.int64), n, line_bytes, vertex_bytes, slot_bytes)


def lines_of(pos: np.ndarray, slot: np.ndarray, n: int, line_bytes: int = 64, vertex_bytes: int = 16, slot_bytes: int = 8) -> np.ndarray:
    """The same of the columns of a trace."""
    vertex = pos * vertex_bytes // line_bytes
    entry = (n * vertex_bytes + slot * slot_bytes) // line_bytes
    out = np.empty(2 * len(pos), np.int64)
    out[0::2], out[1::2] = np.where(slot >= 0, entry, -1), vertex
    out = out[out >= 0]
    return out.astype(np.int32) if len(out) and out.max() < 1 << 31 else out


def common_ancestors(parent: list[int], depth: list[int], pairs: Iterable[tuple[int, int]]) -> list[int]:
    """Lowest common ancestors by climbing a doubling table; -1 for positions of different trees."""
    n = len(parent)
    up = [np.where(np.array(parent) < 0, np.arange(n), parent)] if n else []
    while up and len(up) < max(1, max(depth, default=0).bit_length()):
        up.append(up[-1][up[-1]])
    out = []
    for a, b in pairs:
        if depth[a] < depth[b]:
            a, b = b, a
        gap = depth[a] - depth[b]
        for k in range(gap.bit_length()):
            if gap >> k & 1:
                a = int(up[k][a])
        if a != b:
            for table in reversed(up):
                if table[a] != table[b]:
                    a, b = int(table[a]), int(table[b])
            a = parent[a] if parent[a] == parent[b] else -1
        out.append(a)
    return out

