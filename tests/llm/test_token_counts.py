from tokenizers import Tokenizer, models

from stackline.llm import token_counts as tc

from .helpers import documents, odd_rows, prose, with_clashes


def best_count(word, pieces):
    """All segmentations by end, the earliest start first, strictly better replaces."""
    score = dict(pieces)
    unknown = min(score.values()) - tc.UNKNOWN_PENALTY
    best = {0: (0.0, 0)}
    for e in range(1, len(word) + 1):
        for b in range(e):
            piece = word[b:e]
            if piece in score:
                step = (best[b][0] + score[piece], best[b][1] + 1)
            elif e - b == 1:
                step = (best[b][0] + unknown, best[b][1] + len(piece.encode()))
            else:
                continue
            if e not in best or step[0] > best[e][0]:
                best[e] = step
    return best[len(word)][1]


def test_small_vocabulary_with_ties():
    pieces = [("▁", -1.0), ("a", -1.0), ("b", -1.0), ("ab", -2.0), ("ba", -2.0), ("▁a", -2.0), ("aba", -3.0), ("▁ab", -3.0)]
    model = tc.CountViterbi(pieces)
    for w in ("a", "ab", "aba", "abab", "babab", "abxba", "日a", "aaaaabbbbb"):
        assert model.word("▁" + w) == best_count("▁" + w, pieces), w


def test_counts_are_the_tokenizer_s():
    vocabulary = tc.vocabulary()
    least = min(s for _, s in vocabulary)
    ref = Tokenizer(models.Unigram([("<unk>", 0.0), *vocabulary, *((f"<0x{i:02X}>", least) for i in range(256))], unk_id=0, byte_fallback=True))
    model = tc.counter()
    for t in [prose(1, 200), prose(2, 80).upper() + "!!", "größe ñandú 12,50€ x|y|z", "日本語 テキスト 🙂", "a" * 300]:
        assert model.text(t)[0] == sum(len(ref.encode("▁" + w).tokens) for w in t.split())


def test_documents(spark):
    got = tc.count_tokens(with_clashes(documents(spark, odd_rows()))).collect()
    assert len(got) == 8 and {r["n_tokens"] for r in got if r["doc_id"] in (1, 2, 3)} == {0}
    assert next(r for r in got if r["doc_id"] == 6)["n_words"] == 30_000
    assert tc.count_tokens(documents(spark, [])).count() == 0
