import re
from collections import Counter

from stackline.llm import quality_rules as q

from .helpers import documents, odd_rows, prose, with_clashes


def slow(text):
    text = text or ""
    words = re.findall(r"[^\x20\x09-\x0D]+", text)
    lines = [x for x in text.split("\n") if re.search(r"[^\x20\x09-\x0D]", x)]
    seen, dup = set(), 0
    for x in lines:
        dup += x in seen
        seen.add(x)
    windows = [tuple(words[i : i + 3]) for i in range(len(words) - 2)]
    often = Counter(windows)
    covered = {i + j for i, w in enumerate(windows) if often[w] > 1 for j in range(3)}
    return (len(words), sum(map(len, words)), sum(c in "#*$%&|<>" for c in text), dup, len(covered), len(lines))


def test_measures_match_a_slow_version():
    texts = ["", "a", "a b c a b c d", "x x x x", "one\ntwo\n\none\n one", "a#b **c** | d", prose(1, 300) + "\n" + prose(1, 300), "é ü z q"]
    for t in [None, *texts]:
        assert q.measure_text(t) == slow(t)


def test_bucket_floor_inverts_bucket(spark):
    rows = spark.range(5000).selectExpr("id AS v").select("v", q.bucket_of("v").alias("b")).select("v", "b", q.bucket_floor("b").alias("f")).collect()
    last = -1
    for r in sorted(rows, key=lambda r: r["v"]):
        assert r["f"] <= r["v"] and (r["v"] < 64 or r["v"] - r["f"] <= r["v"] / 32)
        assert r["b"] >= last
        last = r["b"]


def test_junk_goes_and_prose_stays(spark):
    clean = [(i, prose(i, 120), "en", f"src{i % 2}") for i in range(60)]
    junk = [(100 + i, " ".join(w + "###" for w in prose(i, 120).split()), "en", "src0") for i in range(5)]
    loops = [(200 + i, "same words here " * 60, "en", "src1") for i in range(3)]
    got = {r["doc_id"]: r for r in q.judge(documents(spark, clean + junk + loops)).collect()}
    assert all(got[i]["kept"] for i, *_ in clean)
    assert not any(got[i]["kept"] for i, *_ in junk + loops)
    assert all(got[i]["base_failed"] for i, *_ in loops) and not any(got[i]["base_failed"] for i, *_ in junk)


def limits_of(spark, rows):
    facts = q.measured(documents(spark, rows), ["lang", "source"])
    return {(r["lang"], r["source"]): r.asDict() for r in q.thresholds(q.sketches(facts)).collect()}


def group(source, n, symbols=0, letters=0, loops=0, base=0):
    """n documents of 100 words: symbols in every fifth, longer words, repeated windows."""
    out = []
    for i in range(n):
        words = [w + "x" * letters for w in prose(base + i, 100).split()]
        if i % 5 == 0:
            words = [w + "#" * (k < symbols) for k, w in enumerate(words)]
            words[50 : 50 + loops] = words[:loops]
        out.append((base + i, " ".join(words), "en", source))
    return out


def test_limits_follow_the_distribution_of_their_group(spark):
    rest = [r for g in range(8) for r in group(f"s{g}", 150, base=1000 * g)]
    plain = limits_of(spark, rest + group("own", 300, base=50_000))
    moved = limits_of(spark, rest + group("own", 300, symbols=12, letters=3, loops=20, base=50_000))
    a, b = plain["en", "own"], moved["en", "own"]
    assert b["up_symbols"] > a["up_symbols"] and b["up_repeats"] > a["up_repeats"]
    assert b["up_word_length"] > a["up_word_length"] and b["low_word_length"] > a["low_word_length"]
    for c in ("up_symbols", "up_word_length", "low_word_length"):
        others = [abs(plain["en", f"s{g}"][c] - moved["en", f"s{g}"][c]) for g in range(8)]
        assert abs(a[c] - b[c]) > max(others)


def test_small_groups_take_the_wider_limit_and_bad_ones_do_not_make_their_own(spark):
    rest = [r for g in range(8) for r in group(f"s{g}", 150, base=1000 * g)]
    bad = [(90_000 + i, " ".join(w + "####" for w in prose(i, 100).split()), "en", "bad") for i in range(60)]
    got = limits_of(spark, rest + bad + group("few", 3, symbols=100, base=70_000))
    assert got["en", "few"]["up_symbols"] <= 1.3 * got["en", "s0"]["up_symbols"]
    assert got["en", "bad"]["up_symbols"] <= 2.1 * got["en", "s0"]["up_symbols"]
    kept = {r["doc_id"]: r["kept"] for r in q.judge(documents(spark, rest + bad)).collect()}
    assert not any(kept[d] for d, *_ in bad) and all(kept[d] for d, *_ in rest)


def test_odd_rows_and_columns(spark):
    df = documents(spark, odd_rows())
    got = q.judge(with_clashes(df)).collect()
    assert len(got) == 8 and all(r["base_failed"] for r in got if r["doc_id"] != 6)
    kept = q.reject_low_quality(with_clashes(df))
    assert kept.columns == with_clashes(df).columns
    assert [r["doc_id"] for r in kept.collect()] == [r["doc_id"] for r in got if r["kept"]]


def test_empty_table(spark):
    df = documents(spark, [])
    assert q.judge(df).count() == 0 and q.reject_low_quality(df).count() == 0
