import json
import random
import time

from stackline.llm import wrapper as w

from .helpers import prose, with_clashes

PAGES = "page_id long, url string, html string"


def page(i, extra=""):
    return (
        f"<!DOCTYPE html><html><head><title>T {i}</title><style>p{{}}</style><script>var t='</p>';</script></head><body>"
        f"<nav><ul><li><a href='/x{i}'>menu {i}</a></li></ul></nav><div class='cookie-notice'>We use cookies {i}</div><div class=\"ad\">Buy {i}</div>"
        f"<article><h1>Title &amp; {i}</h1><p><b>First {prose(i, 5)}<br>second\n line<p>Un<b>bro</b>ken &lt;{i}&gt;</p>{extra}</article>"
        f"<div id='comments'><p>reader {i}</p></div><aside>side {i}</aside><form><p>mail {i}</p></form><footer>&copy; {i}</footer></body></html>"
    )


def want(i):
    return f"Title & {i} First {prose(i, 5)} second line Unbroken <{i}>"


def test_articles(spark):
    rows = [(i, f"http://h{i % 2}.example.com/{i}", page(i)) for i in range(30)]
    got = {r["page_id"]: r for r in w.extract(with_clashes(spark.createDataFrame(rows, PAGES))).collect()}
    assert {i: r["text"] for i, r in got.items()} == {i: want(i) for i in range(30)}
    assert all(r["n_chars"] == len(r["text"]) for r in got.values())


def test_constant_slots_are_template(spark):
    rows = [(i, "http://t.example.com/", f"<body><div class=x>Site name</div><div class=y>{prose(i, 9)}</div><div class=z>All rights</div></body>") for i in range(12)]
    got = w.extract(spark.createDataFrame(rows, PAGES)).collect()
    assert {r["page_id"]: r["text"] for r in got} == {i: prose(i, 9) for i in range(12)}


def test_members_of_one_slot_are_judged_one_by_one(spark):
    rows = [(i, "http://t.example.com/", f"<body><div>Site name</div><div>{prose(i, 9)}</div><div>All rights</div></body>") for i in range(12)]
    rows += [(100 + i, "http://u.example.com/", f"<body><article><p>{prose(i, 30)}</p><p>Subscribe now</p></article></body>") for i in range(4)]
    got = {r["page_id"]: r["text"] for r in w.extract(spark.createDataFrame(rows, PAGES)).collect()}
    assert got == {i: prose(i, 9) for i in range(12)} | {100 + i: prose(i, 30) for i in range(4)}


def test_few_or_equal_pages_lose_nothing(spark):
    few = [(i, "http://f.example.com/", f"<div class=x>Name</div><div class=y>{i} text</div>") for i in range(2)]
    same = [(100 + i, "http://s.example.com/", "<div class=x>Name</div><div class=y>body</div>") for i in range(20)]
    got = {r["page_id"]: r["text"] for r in w.extract(spark.createDataFrame(few + same, PAGES)).collect()}
    assert got[1] == "Name 1 text" and got[105] == "Name body"


def test_copies_of_an_article_are_no_template(spark):
    body = "<body><div class=x>Name</div><div class=y><p>{}</p></div></body>"
    rows = [(i, "http://c.example.com/", body.format(prose(0 if i < 20 else i, 40))) for i in range(30)]
    got = {r["page_id"]: r["text"] for r in w.extract(spark.createDataFrame(rows, PAGES)).collect()}
    assert got == {i: prose(0 if i < 20 else i, 40) for i in range(30)}


def test_the_wrapper_alone_finds_the_articles(spark):
    """No element or class name is looked at: menu, advert and footer differ from page to page, and all go."""
    rows = [(i, f"http://h{i % 2}.example.com/{i}", page(i, f"<p>{prose(i + 500, 60)}</p>").replace("<form>", "<section>")) for i in range(30)]
    got = {r["page_id"]: r["text"] for r in w.extract(spark.createDataFrame(rows, PAGES), w.NO_NAMES).collect()}
    assert got == {i: f"{want(i)} {prose(i + 500, 60)}" for i in range(30)}


def leaf(label, *marks):
    return [label, 0, [[m, m] for m in marks], []]


def test_tree_matching_aligns_inserted_siblings():
    a = ["b", 0, [], [leaf("x", 5), leaf("y", 5), leaf("z", 1)]]
    b = ["b", 0, [], [leaf("x", 5), leaf("q", 5), leaf("y", 6), leaf("z", 1)]]
    size, pairs = w.match(a, b)
    assert size == 4 and pairs == [(0, 0), (1, 2), (2, 3)]
    m = w.merge(a, b)
    assert [c[0] for c in m[3]] == ["x", "q", "y", "z"] and [c[2] for c in m[3]] == [[[5, 5]], [[5, 5]], [[5, 5], [6, 6]], [[1, 1]]]
    assert json.loads(json.dumps(m)) == m


def random_tree(r, depth):
    return [r.choice("abc"), 0, [], [random_tree(r, depth - 1) for _ in range(r.randrange(4))] if depth else []]


def most_matched(a, b):
    """Every way to pair children in order, tried out."""
    if a[0] != b[0]:
        return 0

    def of(x, y):
        if not x or not y:
            return 0
        return max(of(x[1:], y), of(x, y[1:]), most_matched(x[0], y[0]) + of(x[1:], y[1:]))

    return 1 + of(a[3], b[3])


def test_tree_matching_equals_trying_all_alignments():
    r = random.Random(3)
    for _ in range(150):
        a, b = random_tree(r, 2), random_tree(r, 2)
        b[0] = a[0]
        size, pairs = w.match(a, b)
        assert size == most_matched(a, b)
        assert pairs == sorted(pairs) and len({p for p, _ in pairs}) == len(pairs) == len({q for _, q in pairs})
        assert size == 1 + sum(most_matched(a[3][p], b[3][q]) for p, q in pairs)
        found = w.align(a, b)
        assert sum(x is not None for x in found) == size


def test_sketches_do_not_depend_on_the_order_of_merging():
    r = random.Random(5)
    pages = [w.skeleton(*w.parse(f"<body><div>{prose(r.randrange(60), 4)}</div><p>{prose(i, 9)}</p></body>"))[0] for i in range(80)]
    whole = None
    for p in pages:
        whole = p if whole is None else w.merge(whole, p)
    halves = [None, None]
    for i, p in enumerate(reversed(pages)):
        halves[i % 2] = p if halves[i % 2] is None else w.merge(p, halves[i % 2])
    assert w.merge(*halves) == whole


def test_wide_and_deep_pages_keep_all_text():
    wide = "".join(f"<div class=c{chr(97 + i % 26)}{chr(97 + i // 26)}><p>{i}</p></div>" for i in range(200))
    assert w.Extractor().text(wide, None) == " ".join(map(str, range(200)))
    own = w.skeleton(*w.parse(wide))[0]
    assert len(own[3]) <= w.WIDE
    both = w.merge(own, w.skeleton(*w.parse("<div class=ca><p>7</p></div>"))[0])
    assert len(both[3]) <= w.WIDE and all(x is not None for x in w.align(both, own))
    deep = "<main>" + "".join(f"<div>{i}" for i in range(500)) + "</main><div class=sidebar>" + "<div>" * 70 + "a" + "</div>" * 70 + "later</div>"
    assert w.Extractor().text(deep, None) == " ".join(map(str, range(500)))


def test_open_quotes_cost_no_second_search():
    began = time.perf_counter()
    assert w.Extractor().text("<p>before</p>" + "<a '" * 250_000, None).startswith("before")
    assert w.Extractor().text("<a \"'>x" * 120_000 + "y", None).endswith("x y"[-1])
    assert w.Extractor().text("<div></p></li>" * 60_000 + "end", None) == "end"
    assert time.perf_counter() - began < 6


def test_odd_pages(spark):
    rows = [(1, None, None), (2, "http://x/", ""), (3, "http://x/", "plain text only"), (4, "http://x/", "<p>cut of"), (5, "http://x/", "<div>" * 3000 + "deep"),
            (6, "http://x/", "<p>a&nbsp;b</p><!-- no <p>c --><script>x<y"), (6, "http://x/", "<p>a&nbsp;b</p><!-- no <p>c --><script>x<y")]
    got = sorted((r["page_id"], r["text"]) for r in w.extract(spark.createDataFrame(rows, PAGES)).collect())
    assert got == [(1, ""), (2, ""), (3, "plain text only"), (4, "cut of"), (5, "deep"), (6, "a b"), (6, "a b")]
    assert w.extract(spark.createDataFrame([], PAGES)).count() == 0
