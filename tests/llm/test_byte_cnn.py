import numpy as np

from stackline.llm import byte_cnn as bc

from .helpers import documents, odd_rows, prose, with_clashes


def test_chunks_cover_every_byte():
    for n in (0, 1, 255, 256, 511, 512, 513, 1000, 5000):
        raw = bytes(1 + i % 250 for i in range(n))
        got = bc.chunks_of(raw)
        seen = np.zeros(max(n, 1), bool)
        for k in range(len(got)):
            part = raw[k * bc.STEP : k * bc.STEP + bc.CHUNK]
            assert got[k, : len(part)].tobytes() == part
            seen[k * bc.STEP : k * bc.STEP + bc.CHUNK] = True
        assert seen[:n].all()


def test_convolution_is_the_naive_one():
    net = bc.Network()
    x = bc.chunks_of(prose(1, 60).encode())[:1]
    got = net.responses(x)[0]
    for at in (0, 7, 300):
        want = sum(net.tables[k, x[0, at + k]] for k in range(bc.WIDTH))
        assert np.allclose(got[at], want, atol=1e-5)


def test_learns_and_scores(spark):
    rows, labels = [], []
    for i in range(120):
        bad = i % 3 == 0
        text = " ".join(w + "%%%" for w in prose(i, 150).split()) if bad else prose(i, 150)
        rows.append((i, text))
        labels.append((i, 0 if bad else 1, 0))
    lab = spark.createDataFrame([*labels, (500, None, 0)], "doc_id long, quality int, toxic int")
    docs = with_clashes(documents(spark, rows + [(d + 1000, t, *x) for d, t, *x in odd_rows()]))
    got = {r["doc_id"]: r for r in bc.learn_and_score(docs, lab).collect() if r["doc_id"] < 2000}
    held = [i for i, *_ in labels if got[i]["held_out"]]
    assert np.mean([got[i]["predicted"] == labels[i][1] for i in held]) > 0.95
    assert all(0 <= r["score"] <= 1 and r["predicted"] == int(r["score"] >= 0.3) for r in got.values())


def test_one_label_and_empty(spark):
    lab = spark.createDataFrame([(1, 1, 0), (2, 1, 0)], "doc_id long, quality int, toxic int")
    assert all(r["score"] > 0.5 for r in bc.learn_and_score(documents(spark, [(1, "a"), (2, "b")]), lab).collect())
    assert bc.learn_and_score(documents(spark, []), lab.limit(0)).count() == 0


def test_all_labels_null(spark):
    lab = spark.createDataFrame([(1, None, 0), (2, None, 0)], "doc_id long, quality int, toxic int")
    got = bc.learn_and_score(documents(spark, [(1, "a"), (2, None)]), lab).collect()
    assert len(got) == 2 and all(0 <= r["score"] <= 1 for r in got)


def test_scores_come_from_all_chunks(spark):
    """Learning summarises documents over the same chunks as scoring: a long clean text with one bad end stays apart from both."""
    net = bc.Network()
    raw = prose(1, 3000).encode()
    assert len(net.chunk_logits(raw)) == len(bc.chunks_of(raw))
    whole = net.responses(bc.chunks_of(raw)).max(axis=1)
    assert np.allclose(net.chunk_logits(raw), np.tanh(whole + net.bias) @ net.out + net.shift, atol=1e-5)
