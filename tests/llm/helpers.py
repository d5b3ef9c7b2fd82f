import random

DOCS = "doc_id long, text string, lang string, source string, n_chars long"
WORDS = [a + b for a in ("ta", "re", "mo", "li", "su", "ne", "ko", "va") for b in ("n", "sh", "ter", "al", "ing", "o", "es", "ur", "ek", "im")]


def prose(seed: int, n: int) -> str:
    r = random.Random(seed)
    return " ".join(r.choice(WORDS) for _ in range(n))


def documents(spark, rows):
    """rows of (doc_id, text[, lang[, source]])."""
    full = [(r[0], r[1], r[2] if len(r) > 2 else "en", r[3] if len(r) > 3 else "src0", len(r[1]) if r[1] else None) for r in rows]
    return spark.createDataFrame(full, DOCS)


def odd_rows():
    """Nulls, empty and blank texts, repeated rows, ties, one long text."""
    long_text = prose(99, 30_000)
    return [
        (1, None, None, None), (2, "", "en", None), (3, " \t\n ", None, "src0"), (4, "alpha beta", "en", "src0"), (4, "alpha beta", "en", "src0"),
        (5, "alpha beta", "de", "src1"), (6, long_text, "en", "src1"), (7, "Zwölf größe 日本語   x y", "de", "src1"),
    ]


def with_clashes(df):
    """The frame with extra columns named as operators name theirs inside."""
    from pyspark.sql import functions as F

    names = ["digest", "keep", "size", "kept", "fp", "salt", "bucket", "position", "n_words", "row", "count", "shard", "n", "k", "id", "host", "wrapper", "payload"]
    return df.select("*", *(F.lit(i).alias(c) for i, c in enumerate(names) if c not in df.columns))
