import math
import random

import numpy as np

from stackline.llm import langid as li

from .helpers import documents, odd_rows, with_clashes


def all_segmentations(word, probs):
    """Sum of products over every segmentation, by plain recursion."""
    if not word:
        return 1.0
    total = 0.0
    for n in range(1, len(word) + 1):
        p = probs.get(word[:n], li.UNKNOWN if n == 1 else 0.0)
        if p:
            total += p * all_segmentations(word[n:], probs)
    return total


def test_forward_sums_all_segmentations():
    pieces = sorted(["▁", "a", "b", "c", "ab", "bc", "abc", "▁a", "▁ab", "ca"])
    rng = np.random.default_rng(1)
    probs = rng.random((len(pieces) + 1, 2))
    probs[-1] = li.UNKNOWN
    model = li.Model(["x", "y"], pieces, probs)
    words = ["a", "abc", "cabca", "abzab", "ccc", "b"]
    got = model.word_logs(words)
    for i, w in enumerate(words):
        for k in range(2):
            assert math.isclose(got[i, k], math.log(all_segmentations("▁" + w, dict(zip(pieces, probs[:-1, k], strict=True)))), rel_tol=1e-9)


def summed(word, probs, unknown):
    """Log of the sum over all segmentations, by a whole table of exact fractions of a power of two."""
    from fractions import Fraction

    table = [Fraction(0)] * (len(word) + 1)
    table[0] = Fraction(1)
    for end in range(1, len(word) + 1):
        for n in range(1, min(end, 4) + 1):
            p = probs.get(word[end - n : end], unknown if n == 1 else 0.0)
            table[end] += table[end - n] * Fraction(p)
    top = table[-1]
    return math.log(top.numerator) - math.log(top.denominator)


def test_long_words_sum_all_segmentations_too():
    pieces = sorted(["▁", "a", "b", "ab", "ba", "aba", "▁a", "bab"])
    rng = np.random.default_rng(4)
    probs = rng.random((len(pieces) + 1, 2)) * 0.3
    probs[-1] = li.UNKNOWN
    model = li.Model(["x", "y"], pieces, probs)
    r = random.Random(6)
    words = ["".join(r.choice("ab") for _ in range(n)) for n in (23, 24, 25, 60, 300)] + ["z" * 120, "ab" * 40 + "z" * 60 + "ba" * 40]
    got = model.word_logs(words)
    for i, w in enumerate(words):
        for k in range(2):
            want = summed("▁" + w, dict(zip(pieces, probs[:-1, k], strict=True)), li.UNKNOWN)
            assert math.isclose(got[i, k], want, rel_tol=1e-9)


def test_learning_reads_long_runs_to_their_end():
    counts = {"x": {"a" * 40 + "cd" * 10: 3}, "y": {"a" * 60: 3}}
    m = li.fit(counts, ["a", "cd", "▁"], 2)
    assert m.probs[1, 0] > 5 * m.probs[1, 1]


def test_expectation_maximisation_raises_likelihood():
    counts = {"x": {"abab": 5, "ab": 3, "ba": 1}, "y": {"bcbc": 4, "cb": 2}}
    pieces = ["▁", "a", "ab", "b", "bc", "c", "▁ab", "▁bc"]
    score = lambda m: sum(n * m.word_logs([w])[0, k] for k, g in enumerate(sorted(counts)) for w, n in counts[g].items())
    one, three = li.fit(counts, pieces, 1), li.fit(counts, pieces, 4)
    assert score(three) > score(one)


SYLLABLES = {"xx": ["tha", "ing", "er", "oun"], "yy": ["sch", "ung", "ei", "ver"], "zz": ["ção", "que", "os", "ar"]}


def corpus(n=160):
    r = random.Random(3)
    rows = []
    for i in range(n):
        g = sorted(SYLLABLES)[i % 3]
        rows.append((i, " ".join("".join(r.choice(SYLLABLES[g]) for _ in range(r.randint(1, 3))) for _ in range(30)), g if i % 10 else None))
    return rows


def test_held_out_accuracy_and_odd_rows(spark):
    rows = corpus()
    docs = with_clashes(documents(spark, rows + [(d + 1000, t, None) for d, t, *_ in odd_rows()]))
    got = {r["doc_id"]: r for r in li.learn_and_identify(docs).collect()}
    held = [(d, g) for d, _, g in rows if got[d]["held_out"] and g]
    assert held and all(got[d]["lang_pred"] == g for d, g in held)
    assert all(0 <= r["score"] <= 1 for r in got.values())
    assert {got[1001]["lang_pred"], got[1002]["lang_pred"], got[1003]["lang_pred"]} == {"und"}


def test_no_labels_and_empty(spark):
    docs = documents(spark, [(1, "abc", None), (2, "123", "en")])
    assert {r["lang_pred"] for r in li.learn_and_identify(docs).collect()} <= {"und", "en"}
    assert li.learn_and_identify(documents(spark, [])).count() == 0
