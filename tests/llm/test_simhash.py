import random

import numpy as np
import pytest
import xxhash

from stackline.llm import simhash as sh

from .helpers import documents, odd_rows, prose, with_clashes


def slow_fingerprint(text):
    t = "".join(c.lower() if "A" <= c <= "Z" else c for c in text or "")
    words = t.encode().split()
    if not words:
        return 0
    k = min(3, len(words))
    hs = [xxhash.xxh64_intdigest(b" ".join(words[i : i + k]), seed=42) for i in range(len(words) - k + 1)]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hs) > len(hs))


def slow_components(prints, radius=3):
    up = list(range(len(prints)))

    def root(i):
        while up[i] != i:
            i = up[i]
        return i

    for i in range(len(prints)):
        for j in range(i):
            if bin(prints[i] ^ prints[j]).count("1") <= radius:
                up[root(i)] = root(j)
    return [root(i) for i in range(len(prints))]


def test_fingerprints():
    for t in [None, "", "One", "one TWO", "É a b C d", prose(3, 400), prose(4, 9)]:
        assert sh.fingerprint_text(t) == slow_fingerprint(t)


def clusters(seed, n):
    r = random.Random(seed)
    out = set()
    while len(out) < n:
        base = r.getrandbits(64)
        for _ in range(r.randint(1, 12)):
            out.add(base)
            base ^= sum(1 << b for b in r.sample(range(64), r.randint(1, 4)))
    return sorted(out)[:n]


@pytest.mark.parametrize("depth", [0, 2, 5])
def test_rows_visit_the_homes_of_their_ball_and_no_other_shard(depth):
    r = np.random.default_rng(depth)
    half = r.integers(0, 1 << 32, 3000, dtype=np.uint32)
    tree = sh.UpperTree(half[::7], depth)
    row, shard, home = tree.route(half, 1)
    own = shard[home]
    want = set()
    for b in range(32):
        other = tree.home(half ^ np.uint32(1 << b))[0]
        want |= {(int(i), int(other[i])) for i in np.flatnonzero(other > own)}
    assert {(int(i), int(k)) for i, k, h in zip(row, shard, home, strict=True) if not h} == want
    assert len(row) <= 33 * len(half)


def test_visits_grow_slowly():
    r = np.random.default_rng(1)
    half = r.integers(0, 1 << 32, 4000, dtype=np.uint32)
    visits = {depth: len(sh.UpperTree(half, depth).route(half, 1)[0]) / len(half) for depth in (4, 8, 12, 16, 20)}
    steps = [np.log2(visits[d + 4] / visits[d]) / 4 for d in (4, 8, 12, 16)]
    assert steps == sorted(steps, reverse=True) and steps[-1] < 0.1 and visits[20] < 17, visits


def test_crowded_shards_are_dealt_in_blocks(spark, monkeypatch):
    fps = clusters(11, 1500)
    prints = spark.createDataFrame([(f - (1 << 64) if f >> 63 else f,) for f in fps], "fp long")
    monkeypatch.setattr(sh, "MOST_ROWS", 64)
    up = {f: f for f in fps}

    def root(x):
        while up[x] != x:
            x = up[x]
        return x

    for e in sh.shard_links(prints, len(fps)).collect():
        up[root(e["src"] % (1 << 64))] = root(e["dst"] % (1 << 64))
    want = slow_components(fps)
    groups = lambda c: {frozenset(i for i, x in enumerate(c) if x == y) for y in set(c)}
    assert groups([root(f) for f in fps]) == groups(want)


def test_many_fingerprints_of_equal_halves():
    r = np.random.default_rng(2)
    fps = np.unique(np.concatenate([r.integers(0, 1 << 32, 5000, dtype=np.uint64), np.uint64(7) ^ (np.uint64(1) << np.arange(40, dtype=np.uint64))]))
    got = sh.link_shard(fps, sh._half(fps, 1), np.ones(len(fps), bool))
    d = np.bitwise_count(fps[:, None] ^ fps[None, :]) <= 3
    for i in range(0, len(fps), 50):
        for j in np.flatnonzero(d[i]):
            assert got.root(i) == got.root(int(j))
    assert all(got.root(i) == i or d[i].sum() > 1 for i in range(len(fps)))


@pytest.mark.parametrize("depth", [0, 2, 5])
def test_every_link_is_found_through_shards(depth):
    fps = np.array(clusters(depth, 700), np.uint64)
    up = {int(f): int(f) for f in fps}

    def root(x):
        while up[x] != x:
            x = up[x]
        return x

    edges = 0
    for w in (0, 1):
        tree = sh.UpperTree(sh._half(fps[::3], w), depth)
        row, shard, home = tree.route(sh._half(fps, w), 1)
        assert home.sum() == len(fps)
        for k in np.unique(shard):
            at = shard == k
            mine = fps[row[at]]
            f = sh.link_shard(mine, sh._half(mine, w), home[at])
            for i in range(len(mine)):
                if f.up[i] != i:
                    edges += 1
                    up[root(int(mine[i]))] = root(int(mine[f.root(i)]))
    want = slow_components([int(f) for f in fps])
    pairs = lambda c: {frozenset(i for i, x in enumerate(c) if x == y) for y in set(c)}
    assert pairs([root(int(f)) for f in fps]) == pairs(want)
    assert edges <= 2 * len(fps) * 2**depth


def test_tight_cluster_is_not_expanded():
    base = 0x0123456789ABCDEF
    fps = np.array(sorted({base ^ (1 << a) ^ (1 << b) for a in range(40) for b in range(40)}), np.uint64)
    f = sh.link_shard(fps, sh._half(fps, 0), np.ones(len(fps), bool))
    assert len({f.root(i) for i in range(len(fps))}) == 1


def test_components_of_documents(spark):
    r = random.Random(5)
    rows = []
    for i in range(60):
        words = prose(i, 400).split()
        rows.append((len(rows), " ".join(words)))
        if i % 3 == 0:
            words[r.randrange(400)] = "changed"
            rows.append((len(rows), " ".join(words)))
            rows.append((len(rows), " ".join(words)))
    rows += [(d + 1000, t, *x) for d, t, *x in odd_rows()]
    docs = documents(spark, rows)
    got = {(r["doc_id"], r["fingerprint"]): r["component_id"] for r in sh.components(with_clashes(docs)).collect()}
    prints = [slow_fingerprint(t) for _, t, *_ in rows]
    comp = slow_components(prints)
    least = {}
    for c, (d, *_) in zip(comp, rows, strict=True):
        least[c] = min(least.get(c, 1 << 60), d)
    assert got == {(d, f"{p:016x}"): least[c] for (d, *_), p, c in zip(rows, prints, comp, strict=True)}
    kept = sh.keep_one_of_each(docs)
    assert kept.columns == docs.columns and sorted(x["doc_id"] for x in kept.collect()) == sorted(set(least.values()))


def test_empty_table(spark):
    assert sh.components(documents(spark, [])).count() == 0
    assert sh.keep_one_of_each(documents(spark, [])).count() == 0
