"""Quality rules whose limits come from mergeable quantile sketches per language and source.

A document is measured once (words, symbols, repeated lines and windows). Each measure of each
(lang, source) group goes into a log-linear histogram: integer buckets of at most 1/32 relative
width, so a sketch is a small table of counts, two sketches merge by adding counts, and the
result does not depend on the order of rows. All limits follow from the sketches:

* A group's own limit lies ``FENCE`` times the distance from the median to the 90th percentile above the
  median. Where nine in ten documents show none of it (no symbols at all, say), that distance is ``EVENTS`` events in a
  document of the group's median size, since fewer say nothing about a document. Word length has a limit below the
  median too, from the 10th percentile.
* A limit is drawn towards that of its language, and the language's towards that of everything, as if ``PRIOR``
  documents of the wider group had been seen beside its own; so a small group takes nearly the wider limit.
* No limit is more than twice as lax as the wider one, so a source most of whose documents are bad does not
  make its own rules.

Defined cases: null or empty text has zero words and fails the base rule; null lang or source is
a group of its own; repeated rows count and are judged one by one; an empty table gives an empty
result. Extra columns do no harm: ``judge`` reads only the named ones, and ``reject_low_quality``
returns the input's columns unchanged.
"""

from __future__ import annotations

from collections import Counter

import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.functions import arrow_udf
from pyspark.sql.types import LongType, StructField, StructType

from stackline.runtime import materialize, require_columns

# The symbols counted, and the white space between words.
SYMBOLS = "#*$%&|<>"
SPACES = " \t\n\x0b\x0c\r"

MEASURES = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_lines")
_STRUCT = pa.struct([(m, pa.int64()) for m in MEASURES])

#: measure -> (numerator, denominator, scale): a share in 1/10000, or hundredths.
RATIOS = {
    "symbols": ("n_symbols", "word_chars", 10_000),
    "dup_lines": ("n_dup_lines", "n_lines", 10_000),
    "repeats": ("n_repeat_words", "n_words", 10_000),
    "word_length": ("word_chars", "n_words", 100),
}
SIZES = ("word_chars", "n_lines", "n_words")
BOTH_TAILS = ("word_length",)
FENCE, EVENTS, PRIOR = 5, 5, 200


def measure_text(text: str | None) -> tuple[int, int, int, int, int, int]:
    if not text:
        return (0, 0, 0, 0, 0, 0)
    words = text.encode("utf-8", "surrogatepass").split()  # bytes split at exactly the six spaces
    n = len(words)
    chars = len(text) - sum(text.count(s) for s in SPACES)
    symbols = sum(text.count(s) for s in SYMBOLS)
    lines = [x for x in text.split("\n") if x.strip(SPACES)]
    repeated = 0
    windows = list(zip(words, words[1:], words[2:], strict=False))
    if len(set(windows)) < len(windows):
        often = {w for w, k in Counter(windows).items() if k > 1}
        end = 0  # words before this position are counted already
        for i, w in enumerate(windows):
            if w in often:
                repeated += i + 3 - max(i, end)
                end = i + 3
    return (n, chars, symbols, len(lines) - len(set(lines)), repeated, len(lines))


def _measures_of(text: pa.Array) -> pa.Array:
    rows = [measure_text(t.as_py()) for t in text]
    cols = list(zip(*rows, strict=True)) or [()] * len(_STRUCT)
    return pa.StructArray.from_arrays([pa.array(c, pa.int64()) for c in cols], fields=list(_STRUCT))



# Called nondeterministic so that the planner works it out once per row, however many fields are read and
# whatever filters could be pushed below it.
_measures = arrow_udf(_measures_of, StructType([StructField(m, LongType()) for m in MEASURES])).asNondeterministic()


def _scaled_exact(name: str, at: str = "") -> Column:
    """The same in integers alone, so that no rounding of a division can differ."""
    num, den, scale = RATIOS[name]
    return F.expr(f"CASE WHEN {at}{den} > 0 THEN ({at}{num} * {scale}) DIV {at}{den} ELSE 0L END")


def bucket_of(v: str) -> Column:
    """Log-linear bucket of a non-negative integer: exact below 64, then 32 per power of two."""
    return F.expr(
        f"CASE WHEN {v} < 32 THEN {v} ELSE (length(bin({v})) - 6) * 32L + shiftright({v}, length(bin({v})) - 6) END"
    )


def bucket_floor(b: str) -> Column:
    """Least value of a bucket."""
    return F.expr(
        f"CASE WHEN {b} < 64 THEN {b} ELSE shiftleft({b} - ({b} DIV 32 - 1) * 32, cast({b} DIV 32 - 1 AS INT)) END"
    )


def sketches(measured: DataFrame) -> DataFrame:
    """``(lang, source, measure, bucket, n)``: one mergeable histogram per group, ratio and size."""
    values = {m: _scaled_exact(m) for m in RATIOS} | {m: F.col(m) for m in SIZES}
    pairs = F.explode(F.array(*(F.struct(F.lit(m).alias("measure"), v.alias("v")) for m, v in values.items())))
    return (
        measured.filter("n_words > 0").select("lang", "source", pairs.alias("p"))
        .select("lang", "source", "p.measure", bucket_of("p.v").alias("bucket"))
        .groupBy("lang", "source", "measure", "bucket").agg(F.count(F.lit(1)).alias("n"))
    )


def _limits(merged: DataFrame, by: list[str]) -> DataFrame:
    """Per group its number of documents and, from its own sketches alone, ``up_<measure>`` and ``low_<measure>``."""
    part = Window.partitionBy(*by, "measure")
    cum = merged.select(
        *by, "measure", "bucket",
        F.sum("n").over(part.orderBy("bucket")).alias("upto"), F.sum("n").over(part).alias("total"),
    )
    at = {q: F.min(F.when(F.col("upto") * 10 >= F.col("total") * q, F.col("bucket"))).alias(f"b{q}") for q in (1, 5, 9)}
    quant = cum.groupBy(*by, "measure").agg(F.max("total").alias("rows"), *at.values())
    found = quant.select(*by, "measure", "rows", *(bucket_floor(f"b{q}").alias(f"q{q}") for q in at))
    of = lambda m, q: F.max(F.when(F.col("measure") == m, F.col(q)))
    wide = found.groupBy(*by).agg(
        F.max("rows").alias("rows"), *(of(m, f"q{q}").alias(f"{m}_{q}") for m in RATIOS for q in at), *(of(m, "q5").alias(f"size_{m}") for m in SIZES)
    )
    out = []
    for m, (_, den, scale) in RATIOS.items():
        least = F.expr(f"({EVENTS * scale}L DIV greatest(1L, size_{den}))")
        out.append((F.col(f"{m}_5") + FENCE * F.greatest(F.col(f"{m}_9") - F.col(f"{m}_5"), least)).cast("long").alias(f"up_{m}"))
        if m in BOTH_TAILS:
            below = F.col(f"{m}_5") - FENCE * F.greatest(F.col(f"{m}_5") - F.col(f"{m}_1"), least)
            out.append(F.greatest(F.lit(0), below).cast("long").alias(f"low_{m}"))
    return wide.select(*by, "rows", *out)


_LIMITS = [f"up_{m}" for m in RATIOS] + [f"low_{m}" for m in BOTH_TAILS]


def _drawn(limit: str, own: str, wider: str) -> Column:
    """The own limit drawn towards the wider one, and at most twice as lax."""
    mean = F.expr(f"({own}.rows * {own}.{limit} + {PRIOR} * {wider}.{limit}) DIV ({own}.rows + {PRIOR})")
    other = F.col(f"{wider}.{limit}")
    return (F.least(mean, 2 * other) if limit.startswith("up_") else F.greatest(mean, F.expr(f"{wider}.{limit} DIV 2"))).alias(limit)


def thresholds(sketch: DataFrame) -> DataFrame:
    """``(lang, source, up_<measure>..., low_<measure>...)`` for every group."""
    every = _limits(sketch.groupBy("measure", "bucket").agg(F.sum("n").alias("n")), [])
    lang = _limits(sketch.groupBy("lang", "measure", "bucket").agg(F.sum("n").alias("n")), ["lang"])
    langs = lang.alias("o").crossJoin(F.broadcast(every).alias("w")).select("o.lang", *(_drawn(c, "o", "w") for c in _LIMITS))  # every: one row
    own = _limits(sketch, ["lang", "source"]).alias("o")
    return own.join(langs.alias("w"), F.col("o.lang").eqNullSafe(F.col("w.lang"))).select("o.lang", "o.source", *(_drawn(c, "o", "w") for c in _LIMITS))


def measured(docs: DataFrame, keep: list[str]) -> DataFrame:
    """The kept columns beside the measures of the whole text."""
    return docs.select(*keep, _measures(F.col("text")).alias("__m")).select(*keep, "__m.*")


def _verdict(at: str = "") -> tuple[Column, Column]:
    base = (F.col(at + "n_words") < 50) | (F.col(at + "n_repeat_words") * 100 > F.col(at + "n_words") * 50)
    over = F.lit(False)
    for m in RATIOS:
        over = over | F.coalesce(_scaled_exact(m, at) > F.col(f"up_{m}"), F.lit(False))
    for m in BOTH_TAILS:
        over = over | F.coalesce(_scaled_exact(m, at) < F.col(f"low_{m}"), F.lit(False))
    return base, ~base & ~over


def judge(docs: DataFrame, id_col: str = "doc_id") -> DataFrame:
    """One row per document: its measures, ``base_failed`` and ``kept``."""
    require_columns(docs, [id_col, "text", "lang", "source"])
    wide = measured(docs.select(F.col(id_col).alias("doc_id"), "text", "lang", "source"), ["doc_id", "lang", "source"])
    facts = materialize(wide, "quality")  # narrow; read by the sketch and by the verdict
    limits = thresholds(sketches(facts))
    joined = facts.alias("d").join(
        limits.alias("t"),
        F.col("d.lang").eqNullSafe(F.col("t.lang")) & F.col("d.source").eqNullSafe(F.col("t.source")), "left",
    )
    base, kept = _verdict()
    return joined.select(
        "d.doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words",
        base.alias("base_failed"), kept.alias("kept"),
    )


def reject_low_quality(docs: DataFrame) -> DataFrame:
    """The documents that pass, with the columns they came with."""
    require_columns(docs, ["text", "lang", "source"])
    facts = measured(docs.select("text", "lang", "source"), ["lang", "source"])
    limits = materialize(thresholds(sketches(facts)), "limits")
    row = docs.select(F.struct("*").alias("__row"), _measures(F.col("text")).alias("__m"))
    joined = row.join(
        limits.alias("t"),
        F.col("__row.lang").eqNullSafe(F.col("t.lang")) & F.col("__row.source").eqNullSafe(F.col("t.source")), "left",
    )
    _, kept = _verdict("__m.")
    return joined.filter(kept).select("__row.*")
