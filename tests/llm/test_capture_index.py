import hashlib

from pyspark.sql import functions as F

from stackline.llm import capture_index as ci
from stackline.llm import joins

from .helpers import prose, with_clashes

PAGES = "page_id long, url string, html string"


def pages(spark, rows):
    return spark.createDataFrame(rows, PAGES)


def corpus():
    big, other = "<p>" + prose(1, 400), "<p>" + prose(2, 400)
    rows = [(i, f"http://h{i % 3}.example.com/a/{i}?x=1", f"<p>{prose(i, 30)}") for i in range(40)]
    rows += [(100, "https://b.example.org/x", big), (105, "https://a.example.org/x", big), (103, "https://a.example.org/y", big), (104, "http://a.example.org:80/y", other)]
    rows += [(200, None, None), (201, "http://c.example.net/", ""), (202, "no url at all", "tiny"), (203, "http://c.example.net/", "tiny"), (204, "http://c.example.net/é x", other), (None, "http://n.example.net/", "x")]
    return rows


def test_round_trip(spark):
    rows = corpus()
    got = {r["page_id"]: r for r in ci.round_trip(with_clashes(pages(spark, rows))).collect()}
    assert len(got) == len(rows)
    for p, _, h in rows:
        raw = (h or "").encode()
        r = got[p]
        assert (r["payload_bytes"], r["payload_digest"]) == (len(raw), hashlib.sha1(raw).hexdigest())
        same = [q for q, _, g in rows if len(raw) >= 1000 and (g or "").encode() == raw and q is not None]
        top = max(same) if len(same) > 1 else None
        assert r["record_type"] == ("revisit" if top is not None and p != top else "response")
        assert r["refers_to"] == (top if r["record_type"] == "revisit" else None)


def test_very_long_and_hot_payloads(spark, monkeypatch):
    long_, hot = "<p>" + "longer " * 400_000, "<p>" + prose(5, 300)
    rows = [(1, "http://l.example.com/", long_), (2, "http://l.example.com/2", long_)] + [(10 + i, f"http://h.example.com/{i}", hot) for i in range(120)]
    monkeypatch.setattr(joins, "SMALL", 0)
    got = {r["page_id"]: r for r in ci.round_trip(pages(spark, rows)).collect()}
    assert got[1]["refers_to"] == 2 and got[2]["record_type"] == "response" and got[1]["payload_bytes"] == len(long_)
    assert sum(r["record_type"] == "revisit" and r["refers_to"] == 129 for r in got.values()) == 119


def test_lookup_by_url_reads_few_blocks(spark):
    rows = [(i, f"http://h{i % 7}.example.com/p/{i:04d}", f"<p>{i}") for i in range(900)]
    store = ci.CaptureStore.build(pages(spark, rows), block=16)
    asked = spark.createDataFrame([("http://h3.example.com/p/0003",), ("http://nowhere.example/",)], "url string")
    got = store.lookup(asked).collect()
    assert [(r["page_id"], bytes(r["payload"])) for r in got] == [(3, b"<p>3")]
    index = ci.Index(store.uri + "/index", store.shards)
    key = spark.range(1).select(ci.sort_key(F.lit("http://h3.example.com/p/0003"), F.lit(3))).first()[0]
    assert len(list(index.find(key, key))) == 1 and index.reads <= 6


def test_one_url_over_many_blocks(spark):
    rows = [(i, "http://one.example.com/", f"<p>{i}") for i in range(300)]
    store = ci.CaptureStore.build(pages(spark, rows), block=8)
    asked = spark.createDataFrame([("http://one.example.com/",)], "url string")
    assert sorted(r["page_id"] for r in store.lookup(asked, False).collect()) == list(range(300))


def test_repeated_rows_and_empty(spark):
    big = "<p>" + prose(1, 400)
    got = ci.round_trip(pages(spark, [(1, "u", big), (1, "u", big), (0, "v", big)])).collect()
    assert sorted((r["page_id"], r["record_type"]) for r in got) == [(0, "revisit"), (1, "response"), (1, "response")]
    assert ci.round_trip(pages(spark, [])).count() == 0


def test_record_form():
    raw = ci.record_bytes(7, "http://x/", b"<p>hi", hashlib.sha1(b"<p>hi").hexdigest(), 5, None, False)
    assert raw.startswith(b"WARC/1.1\r\nWARC-Type: response\r\n") and raw.endswith(b"<p>hi\r\n\r\n")
    assert ci.parse_record(raw)["payload"] == b"<p>hi" and ci.parse_record(raw)["url"] == "http://x/"


def test_keys(spark):
    keys = spark.createDataFrame([("HTTP://User@WWW.Example.com/A?b",), (None,), ("x y",)], "url string").select(ci.url_key(F.col("url"))).collect()
    assert [k[0] for k in keys] == ["HTTP://User@WWW.Example.com/A?b".replace("HTTP://User@WWW.Example.com", "com,example,www)"), "", "x%20y"]
