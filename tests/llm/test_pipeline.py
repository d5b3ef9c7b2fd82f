import corpus_pipeline as cp
from stackline.llm import mixing, packing, quality_rules

from .helpers import documents, odd_rows, prose, with_clashes
from .test_simhash import slow_components, slow_fingerprint


def corpus():
    rows = [(i, prose(i, 80 + i % 50), "en", f"src{i % 4}") for i in range(90)]
    rows += [(200 + i, prose(i, 80 + i % 50), "en", "src0") for i in range(20)]  # exact copies
    for i in range(10):
        words = prose(300 + i, 600).split()
        rows += [(400 + i, " ".join(words), "en", "src1"), (500 + i, " ".join([*words[:-1], "changed"]), "en", "src2")]
    rows += [(600 + i, " ".join(x + "$$$" for x in prose(i, 90).split()), "en", "src3") for i in range(8)]
    return rows + [(d + 1000, t, *x) for d, t, *x in odd_rows()]


def test_stages_against_brute_force(spark, tmp_path):
    rows = corpus()
    docs = documents(spark, rows)
    docs.write.parquet(str(tmp_path / "documents.parquet"))
    kept = {r["doc_id"] for r in quality_rules.judge(docs).collect() if r["kept"]}
    left = [r for r in rows if r[0] in kept]
    best = {}
    for d, t, *_ in left:
        best[t] = max(best.get(t, -1), d)
    unique = sorted((d, t) for t, d in best.items())
    comp = slow_components([slow_fingerprint(t) for _, t in unique])
    least = {}
    for c, (d, _) in zip(comp, unique, strict=True):
        least[c] = min(least.get(c, 1 << 60), d)
    survivors = set(least.values())
    df = spark.read.parquet(str(tmp_path / "documents.parquet"))
    seen = []
    for _, stage in cp.STAGES[:3]:
        before = df
        df = stage(spark, df, str(tmp_path))
        assert df.columns == before.columns
        seen.append(sorted(r["doc_id"] for r in df.collect()))
    assert seen == [sorted(d for d, *_ in left), [d for d, _ in unique], sorted(survivors)]
    mixed = mixing.arrange(df)
    assert mixed.columns == docs.columns
    pieces = packing.pack_documents(mixed).collect()
    got = cp.run(spark, str(tmp_path)).collect()
    total = lambda rs: sorted((r["doc_id"], r["doc_tokens"]) for r in rs if r["start"] == 0)
    assert total(got) == total(pieces) and sum(r["length"] for r in got) == sum(r["length"] for r in pieces)


def test_clashing_columns_nulls_and_repeated_rows(spark, tmp_path):
    rows = corpus()
    rows += [(None, prose(900, 70), "en", None), (None, prose(901, 70), None, "src0"), (77, prose(77, 80 + 77 % 50), "en", "src1")]
    plain, wide = tmp_path / "plain", tmp_path / "wide"
    documents(spark, rows).write.parquet(str(plain / "documents.parquet"))
    with_clashes(documents(spark, rows)).write.parquet(str(wide / "documents.parquet"))
    df = spark.read.parquet(str(wide / "documents.parquet"))
    for _, stage in cp.STAGES[:-1]:
        before, df = df, stage(spark, df, str(wide))
        assert df.columns == before.columns
    facts = lambda path: sorted((str(r["doc_id"]), r["start"], r["length"], r["ids_crc32"]) for r in cp.run(spark, str(path)).collect())
    a, b = facts(plain), facts(wide)
    assert sum(r[2] for r in a) == sum(r[2] for r in b) and {r[0] for r in a} == {r[0] for r in b}


def test_empty_table(spark, tmp_path):
    documents(spark, []).write.parquet(str(tmp_path / "documents.parquet"))
    assert cp.run(spark, str(tmp_path)).count() == 0
