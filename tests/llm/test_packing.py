import zlib

import numpy as np
from stackline import _tokenizer_assets
from hypothesis import given, settings
from hypothesis import strategies as st
from tokenizers import Tokenizer

from stackline.llm import packing as p

from .helpers import documents, odd_rows, prose, with_clashes

PATH = _tokenizer_assets.path("word_bpe_49k.json")


def reference():
    return Tokenizer.from_file(PATH)  # as it comes


def test_ids_are_the_tokenizer_s():
    own, ref = p.WordBpe(PATH), reference()
    odd = ["", "It's DON'T 'Re we'll 12a3 !!'s", "ﬁ Σίσυφοςς İstanbul ß²½", "日本語 text\x1c\x85\xa0x", "<|endoftext|> hi", "a <|endoftext|> b<|startoftext|>c <|ENDOFTEXT|> <| x", "x\x0by\x0cz\x1fw\x7fv", "a\u2003b", "K \u212a \u212b \u1e9e", "'s's 'sx a's", "é ÀÉ× ÷"]
    for t in [*odd, *(r[1] or "" for r in odd_rows()[:5]), prose(1, 500), prose(2, 500).upper()]:
        assert np.frombuffer(own.ids(t), "<u4").tolist() == ref.encode(t, add_special_tokens=False).ids


def test_every_character_between_words():
    own, ref = p.WordBpe(PATH), reference()
    for c in [*range(0x250), *range(0x2000, 0x2070), *range(0x2120, 0x2130), 0x1E9E, 0x3000, 0xFB01, 0x1F600]:
        t = f"Ab{chr(c)}cd {chr(c)} x"
        assert np.frombuffer(own.ids(t), "<u4").tolist() == ref.encode(t, add_special_tokens=False).ids, hex(c)


def slow_pack(lengths, capacity):
    """Lowest cost among the sequences with room, by looking at all of them."""
    room, size = p.layout(sum(lengths), capacity), p.layout(sum(lengths), capacity)
    cost, out = [0.0] * len(room), []
    line = sorted((-min(n - at, capacity), i, at) for i, n in enumerate(lengths) for at in range(0, n, capacity))
    while line:
        n, i, at = line.pop(0)
        n = -n
        may = [k for k in range(len(room)) if room[k] >= n]
        if may:
            k = min(may, key=lambda k: (cost[k], k))
        else:
            k = max(range(len(room)), key=lambda k: (room[k], -k))
            line = sorted([*line, (room[k] - n, i, at + room[k])])
            n = room[k]
        out.append((i, at, n, k, size[k] - room[k]))
        room[k] -= n
        cost[k] += p.LINEAR * n + p.QUADRATIC * n * n
    return out


@settings(max_examples=80, deadline=None)
@given(st.lists(st.integers(1, 300), min_size=1, max_size=60))
def test_heaps_choose_as_a_full_search_does(lengths):
    assert p.pack(lengths, 128) == slow_pack(lengths, 128)


def test_ids_of_any_type_stay(spark):
    docs = spark.createDataFrame([("x", "alpha"), (None, "beta"), ("y", None)], "doc_id string, text string")
    got = p.pack_documents(docs)
    assert got.schema["doc_id"].dataType.simpleString() == "string"
    assert sorted((r["doc_id"] or "", r["doc_tokens"] > 0) for r in got.collect() if r["start"] == 0) == [("", True), ("x", True), ("y", True)]


@settings(max_examples=60, deadline=None)
@given(st.lists(st.integers(1, 12_000), min_size=1, max_size=40))
def test_pieces_fill_sequences(lengths):
    rows = p.pack(lengths, 4096)
    got = [0] * len(lengths)
    for i, at, n, _, _ in sorted(rows):
        assert at == got[i] and n > 0
        got[i] += n
    assert got == lengths
    by = {}
    for _, _, n, k, off in rows:
        by.setdefault(k, []).append((off, n))
    for k, parts in by.items():
        end = 0
        for off, n in sorted(parts):
            assert off == end
            end += n
        assert end <= 4096 and (end == 4096 or end & (end - 1) == 0), k


def test_descending_pieces_balance_cost():
    lengths = [3000] * 4 + [1000] * 4 + [500] * 1
    rows = p.pack(lengths)
    whole = [r for r in rows if r[2] == lengths[r[0]]]
    assert len({r[3] for r in whole if r[2] == 3000}) == 4


def test_documents_round_trip(spark):
    rows = [(i, prose(i, 30 + 40 * (i % 30))) for i in range(80)] + [(d + 1000, t, *x) for d, t, *x in odd_rows()]
    got = p.pack_documents(with_clashes(documents(spark, rows)), group_tokens=20_000).collect()
    ref = reference()
    want = {}
    for d, t, *_ in rows:
        want.setdefault(d, []).append([*ref.encode(t or "", add_special_tokens=False).ids, 2])
    pieces = {}
    for r in got:
        pieces.setdefault(r["doc_id"], []).append(r)
    assert set(pieces) == set(want)
    for d, ids in want.items():
        copies = len(ids)
        for r in pieces[d]:
            part = np.array(ids[0][r["start"] : r["start"] + r["length"]], "<u4")
            assert r["doc_tokens"] == len(ids[0]) and r["ids_crc32"] == zlib.crc32(part.tobytes())
        assert sum(r["length"] for r in pieces[d]) == copies * len(ids[0])
    ends = {}
    for r in got:
        ends.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    total = pad = 0
    for parts in ends.values():
        at = 0
        for off, n in sorted(parts):
            assert off == at
            at += n
        total += at
        pad += 0 if at & (at - 1) == 0 else 4096 - at
    assert pad == 0 and total == sum(len(i) for x in want.values() for i in x)


def test_empty_table(spark):
    assert p.pack_documents(documents(spark, [])).count() == 0
