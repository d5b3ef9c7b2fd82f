from stackline.llm import joins


def test_hot_keys_are_dealt_and_nothing_is_lost(spark, monkeypatch):
    rows = spark.createDataFrame([("hot" if i % 3 == 0 else f"k{i % 500}", i, "x") for i in range(3000)] + [(None, -1, "x")], "key string, i long, extra string")
    side = rows.groupBy("key").count().selectExpr("key", "coalesce(key, '-') AS label", "count AS n").filter("key is null or key <> 'k7'")
    want = sorted((r["i"], r["key"]) for r in rows.collect() if r["key"] not in (None, "k7"))
    for small in (joins.SMALL, 0):
        monkeypatch.setattr(joins, "SMALL", small)
        got = joins.spread_join(rows, side, "key", "n", by="i")
        assert sorted((r["i"], r["label"]) for r in got.collect()) == want and sorted(got.columns) == ["extra", "i", "key", "label"]
        left = joins.spread_join(rows, side, "key", "n", by="i", how="left")
        assert left.count() == rows.count() and left.filter("label is null").count() == rows.count() - len(want)
    monkeypatch.setattr(joins, "SMALL", 0)
    plan = joins.spread_join(rows, side, "key", "n", by="i")
    spread = plan.sparkSession.conf.get("spark.sql.shuffle.partitions")
    assert int(spread) > 1 and "__salt" in plan._jdf.queryExecution().toString()
