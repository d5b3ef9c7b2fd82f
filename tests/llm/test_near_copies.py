import random

import numpy as np

from corpus_pipeline import near_copies as stage
from stackline.llm import near_copies as nc

from .helpers import documents, odd_rows, prose, with_clashes


def runs(text):
    words = "".join(c.lower() if "A" <= c <= "Z" else c for c in text or "").encode().split()
    k = min(5, len(words))
    return {tuple(words[i : i + k]) for i in range(len(words) - k + 1)} if k else set()


def slow_least(rows):
    """Least id of each row's component, by comparing all pairs."""
    sets = [runs(t) for _, t, *_ in rows]
    up = list(range(len(rows)))

    def root(i):
        while up[i] != i:
            i = up[i]
        return i

    for i, a in enumerate(sets):
        for j, b in enumerate(sets[:i]):
            if 5 * len(a & b) >= 4 * len(a | b):
                up[root(i)] = root(j)
    least = {}
    for i, (d, *_) in enumerate(rows):
        least[root(i)] = min(least.get(root(i), 1 << 60), d)
    return [least[root(i)] for i in range(len(rows))]


def edited():
    r = random.Random(8)
    rows, line = [], prose(7, 30)
    for i in range(40):
        words = prose(i, 200 + i).split()
        rows.append((10 * i + 100, " ".join(words) + " " + line))
        for j in range(1, 5):
            at = r.sample(range(200), 2 * j - 1)  # from one to seven words, on both sides of the limit
            rows.append((10 * i + 100 + j, " ".join("changed" if k in at else w for k, w in enumerate(words)) + " " + line.upper()))
    return rows


def test_every_similar_pair_is_linked(spark):
    rows = edited() + [(d + 1000, t, *x) for d, t, *x in odd_rows()]
    want = slow_least(rows)
    got = {r["doc_id"]: r["component_id"] for r in nc.components(documents(spark, rows)).collect()}
    assert got == {d: c for (d, *_), c in zip(rows, want, strict=True)}
    assert 48 < len(set(want)) < 200


def test_stage_drops_copies_that_fingerprints_miss(spark):
    rows = edited()
    docs = documents(spark, rows)
    want = sorted(set(slow_least(rows)))
    kept = stage(spark, docs, "")
    assert kept.columns == docs.columns and sorted(r["doc_id"] for r in kept.collect()) == want


def test_chain_and_group_in_one_bucket(spark):
    base = prose(1, 300).split()
    r = random.Random(3)
    rows = [(0, " ".join(base))] + [(i, " ".join("new" if k in at else w for k, w in enumerate(base))) for i in range(1, 60) for at in [r.sample(range(300), 5)]]
    got = {x["doc_id"]: x["component_id"] for x in nc.components(documents(spark, rows)).collect()}
    assert got == {d: c for (d, *_), c in zip(rows, slow_least(rows), strict=True)}


def test_empty_table(spark):
    assert nc.components(documents(spark, [])).count() == 0


def test_common_members_equal_set_intersections():
    r = random.Random(4)
    sets = [np.unique(np.array([r.randrange(60 if i % 3 else 4000) for _ in range(r.randrange(1, 90))], np.uint64)) for i in range(300)]
    got = nc.in_common(sets)
    for i in range(0, 300, 7):
        for j in range(300):
            assert got[i, j] == len(np.intersect1d(sets[i], sets[j]))


def test_links_in_blocks_equal_links_in_one(spark, monkeypatch):
    rows = edited()
    want = {r["doc_id"]: r["component_id"] for r in nc.components(documents(spark, rows)).collect()}
    monkeypatch.setattr(nc, "BLOCK_TEXTS", 2)
    assert {r["doc_id"]: r["component_id"] for r in nc.components(documents(spark, rows)).collect()} == want


def test_null_and_repeated_ids_and_clashing_columns(spark):
    text = prose(3, 120)
    rows = [(None, text), (None, text + " more"), (7, prose(4, 90)), (7, prose(4, 90) + " more"), (7, prose(5, 40)), (8, text.upper() + " more")]
    got = sorted(((r["doc_id"], r["component_id"]) for r in nc.components(with_clashes(documents(spark, rows))).collect()), key=str)
    assert got == sorted([(None, 8), (None, 8), (8, 8), (7, 7), (7, 7), (7, 7)], key=str)


def test_long_texts_take_their_runs_in_steps():
    words = prose(1, 30_000).encode().split()
    got = nc.word_runs(words)
    whole = np.minimum.reduce([((got * s) ^ (got * s) >> np.uint64(31)).min() for s in nc._SHUFFLES[:4]])
    assert len(nc.anchor_keys(got)) == nc.ANCHORS // nc.PER_KEY and whole >= 0
    assert nc.fingerprint_of(got) == nc.fingerprint_of(got[::-1])
