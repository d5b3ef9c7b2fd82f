import hashlib

from pyspark.sql import functions as F

from stackline.llm import exact_dedup as x
from stackline.llm import joins

from .helpers import documents, odd_rows, prose, with_clashes


def expected(rows):
    groups = {}
    for d, t, *_ in rows:
        groups.setdefault(t or "", []).append(d)
    return {(d, max(groups[t or ""]), len(groups[t or ""])) for d, t, *_ in rows}


def weak(text):
    """One hex digit: most texts share their digest with others."""
    return F.substring(F.sha2(text.cast("binary"), 256), 1, 1)


def test_matches_brute_force_even_with_a_weak_digest(spark):
    rows = [(i, prose(i % 40, 20 + i % 3)) for i in range(300)] + odd_rows()[:4]
    for digest in (x.sha256_hex, weak):
        got = x.decide(documents(spark, rows), digest=digest).collect()
        assert {(r["doc_id"], r["keep_id"], r["group_size"]) for r in got} == expected(rows)
        assert len(got) == len(rows)
        assert all(r["kept"] == (r["doc_id"] == r["keep_id"]) for r in got)
        assert {r["text_sha256"] for r in got} == {hashlib.sha256((t or "").encode()).hexdigest() for _, t, *_ in rows}


def test_a_hot_group_is_dealt_over_tasks(spark, monkeypatch):
    rows = [(i, "the same text" if i % 3 else prose(i, 20)) for i in range(600)]
    monkeypatch.setattr(joins, "SMALL", 0)
    got = x.decide(documents(spark, rows)).collect()
    assert {(r["doc_id"], r["keep_id"], r["group_size"]) for r in got} == expected(rows) and len(got) == 600


def test_repeated_rows_leave_one(spark):
    df = documents(spark, odd_rows())
    got = x.decide(df).collect()
    assert sum(r["kept"] for r in got) == len({r["text_sha256"] for r in got})
    wide = with_clashes(df)
    left = x.drop_exact_copies(wide)
    assert left.columns == wide.columns
    assert sorted(r["doc_id"] for r in left.collect()) == [2, 3, 5, 6, 7]


def test_repeated_winner_is_kept_once(spark):
    df = documents(spark, [(9, "same"), (9, "same"), (3, "same"), (None, "alone"), (None, "alone")])
    assert sum(r["kept"] for r in x.decide(df).collect()) == 2
    assert x.drop_exact_copies(df).count() == 2


def test_empty_table(spark):
    assert x.decide(documents(spark, [])).count() == 0
    assert x.drop_exact_copies(documents(spark, [])).count() == 0
