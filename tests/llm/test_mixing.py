import re

import pytest

from stackline.llm import mixing as m

from .helpers import documents, odd_rows, prose, with_clashes


def slow_targets(size):
    order = sorted(size, key=lambda s: (s is None, (s or "").encode()))
    weight = {s: (5, 2, 1)[i % 3] for i, s in enumerate(order)}
    target, open_, left = {}, set(order), 1.5 * sum(size.values())
    while open_:
        total = sum(weight[s] for s in open_)
        over = {s for s in open_ if left * weight[s] / total >= 2 * size[s]}
        if not over:
            target |= {s: left * weight[s] / total for s in open_}
            break
        for s in over:
            target[s] = 2.0 * size[s]
        left -= sum(target[s] for s in over)
        open_ -= over
    return target


def corpus():
    return [(i, prose(i, 20 + (i * 7) % 90), "en", None if i % 11 == 0 else f"s{(i * i) % 7}") for i in range(400)]


def test_targets_and_words_taken(spark):
    rows = corpus()
    got = m.mix(documents(spark, rows)).collect()
    size = {}
    for _, t, _, s in rows:
        size[s] = size.get(s, 0) + len(re.findall(r"\S+", t))
    want = slow_targets(size)
    taken = {}
    for r in got:
        assert r["target"] == pytest.approx(want[r["source"]]) and r["source_size"] == size[r["source"]]
        assert 0 <= r["taken"] <= 2 * r["size"]
        taken[r["source"]] = taken.get(r["source"], 0) + r["taken"]
    for s, t in taken.items():
        assert abs(t - want[s]) < 1
    assert sorted(map(tuple, got)) == sorted(map(tuple, m.mix(documents(spark, rows[::-1])).collect()))


def test_positions_follow_the_schedule(spark):
    got = m.mix(documents(spark, corpus())).filter("taken > 0").collect()
    heavy = [r for r in got if r["cls"] == 0]
    light = [r for r in got if r["cls"] == 2]
    early = lambda rows: sum(r["size"] for r in rows if r["position"] < 0.5) / sum(r["size"] for r in rows)
    assert early(heavy) > 0.5 > early(light) * 0.9
    assert all(0 <= r["position"] <= 1 for r in got)


def test_every_taking_has_its_position_and_rows_are_range_sorted(spark):
    out = m.mix(documents(spark, corpus()))
    got = out.collect()
    for r in got:
        again = r["taken"] > r["size"] or (r["position_again"] is not None and r["taken"] == r["size"])
        assert (r["position"] is None) == (r["taken"] == 0)
        assert (r["position_again"] is not None) == (r["taken"] > r["size"]) or again
        assert r["position_again"] is None or r["position_again"] > r["position"]
    placed = [(r["position"], r["doc_id"]) for r in got if r["position"] is not None]
    assert placed == sorted(placed) and [r["position"] for r in got[len(placed) :]] == [None] * (len(got) - len(placed))
    assert any(r["position_again"] is not None for r in got)


def test_repeated_ids_are_placed_one_by_one(spark):
    rows = [(i % 7, prose(i, 20 + i % 5), "en", f"s{i % 2}") for i in range(60)] + [(None, prose(i, 30), "en", None) for i in range(20)]
    text = lambda rs: sorted(r["text"] for r in rs)
    a, b = (m.arrange(documents(spark, x)).collect() for x in (rows, rows[::-1]))
    assert text(a) == text(b) and {r["text"] for r in a} <= {r[1] for r in rows} and len(a) > 80


def test_arranged_documents(spark):
    rows = corpus()
    df = with_clashes(documents(spark, rows))
    out = m.arrange(df)
    assert out.columns == df.columns
    got = [r["doc_id"] for r in out.collect()]
    facts = {r["doc_id"]: r for r in m.mix(documents(spark, rows)).collect()}
    for d, r in facts.items():
        want = sum(2 * (r["target"] - r["at"] - e * r["source_size"]) >= r["size"] for e in range(2))
        assert got.count(d) == want
    first = [facts[d]["position"] for d in dict.fromkeys(got) if facts[d]["at"] < facts[d]["target"] and facts[d]["position"] is not None]
    assert first == sorted(first)


def test_odd_rows(spark):
    got = m.mix(with_clashes(documents(spark, odd_rows()))).collect()
    assert len(got) == 8 and all(r["taken"] == 0 for r in got if r["size"] == 0)
    assert m.arrange(documents(spark, odd_rows())).count() > 0
    assert m.mix(documents(spark, [])).count() == 0 and m.arrange(documents(spark, [])).count() == 0
