"""What a wrapper decides rests on counts over all pages of its host."""

import json
from math import comb

import pytest

from stackline.llm import joins
from stackline.llm import wrapper as w

from .helpers import prose

PAGES = "page_id long, url string, html string"


def noted(host, i, n=120):
    """A note on 45 % of the pages is content, a call on 55 % is template."""
    body = f"{prose(1000 * host + i, 40)}"
    note = "Corrected since it was first printed" if i * 7 % n < 0.45 * n else ""
    call = "Subscribe now and read on" if i * 11 % n < 0.55 * n else ""
    html = f"<body><article><h1>Title {host} {i}</h1><p>{body}</p>{note and f'<p>{note}</p>'}{call and f'<p>{call}</p>'}</article></body>"
    return (1000 * host + i, f"http://h{host}.example.com/{i}", html), " ".join(filter(None, [f"Title {host} {i}", body, note]))


@pytest.mark.parametrize("small", [joins.SMALL, -1])
def test_shares_are_those_of_all_pages(spark, monkeypatch, small):
    monkeypatch.setattr(joins, "SMALL", small)
    pages = [noted(host, i) for host in range(8) for i in range(120)]
    got = {r["page_id"]: r["text"] for r in w.extract(spark.createDataFrame([p for p, _ in pages], PAGES)).collect()}
    assert got == {p[0]: text for p, text in pages}


def test_titles_of_near_copies_are_no_pool(spark):
    def page(i):
        title = f"Title {0 if i % 25 < 9 else i}"
        parts = [title, f"{prose(0 if i % 25 < 9 else i, 20)} {i}", prose(i + 500, 20)]
        return (i, "http://n.example.com/", f"<body><article><h1>{title}</h1><p>{parts[1]}</p><p>{parts[2]}</p></article></body>"), " ".join(parts)

    pages = [page(i) for i in range(100)]
    got = {r["page_id"]: r["text"] for r in w.extract(spark.createDataFrame([p for p, _ in pages], PAGES)).collect()}
    assert got == {p[0]: text for p, text in pages}


def test_the_same_texts_in_several_trees(spark):
    """Each tree is in the wrapper, and a page counts once in a slot however many trees it comes in."""
    forms = ["<body><div class=x>Name</div><div class={}>{}</div></body>", "<body><section>Name</section><article class={}>{}</article></body>"]
    rows = [(10 * i + k, "http://c.example.com/", forms[k % 2].format("abcde"[k // 2], prose(0 if i < 2 else i, 30))) for i in range(12) for k in range(10 if i < 2 else 2)]
    got = {r["page_id"]: r["text"] for r in w.extract(spark.createDataFrame(rows, PAGES)).collect()}
    assert got == {10 * i + k: prose(0 if i < 2 else i, 30) for i in range(12) for k in range(10 if i < 2 else 2)}
    standing = w.wrappers_of(spark.createDataFrame(rows, PAGES)).collect()
    assert {pages for _, pages, *_ in json.loads(standing[0]["wrapper"])[1]} <= {1, 11}


def test_counts_in_spark_equal_those_of_one_merged_wrapper(spark):
    html = [f"<body><ul><li>{prose(i % 7, 2)}<li>home</ul><div><h1>{prose(i % 40, 3)}</h1><p>{prose(i, 9)}<p>{prose(i // 2, 5)}</div></body>" for i in range(90)]
    rows = [(i, "http://c.example.com/", html[i % 90]) for i in range(130)]
    whole = None
    for h in html:
        own = w.skeleton(*w.parse(h))[0]
        whole = own if whole is None else w.merge(whole, own)
    nodes = list(w._in_order(whole))
    assert max(len(n[2]) for n in nodes) == 90
    got = w.wrappers_of(spark.createDataFrame(rows, PAGES)).collect()
    assert [(r["host"], r["pages"]) for r in got] == [("c.example.com", 130)]
    tree, tallies = json.loads(got[0]["wrapper"])
    assert tree == w.bare(whole)
    found = {}
    for n, t in enumerate(w.tally(n[2], w.LEAST_PAGES) for n in nodes):
        if t.pages:
            found[n] = [t.pages, t.often, t.texts, t.chars, t.varying, *t.common, *sorted(t.recurring)]
    for n, pages, often, texts, chars, varying, common, recurring in tallies:
        assert found.pop(n) == pytest.approx([pages, often, texts, chars, varying, *common, *sorted(recurring)])
    assert not found


def test_means_over_all_choices_of_pages():
    for pages in (1, 5, 24, 25, 90, 4000):
        n = min(pages, w.SCALE)
        for on in {1, 2, pages // 2 + 1, pages}:
            if on <= pages:
                assert w.met(pages, on) == pytest.approx(1 - comb(pages - on, n) / comb(pages, n), abs=1e-9)
