"""Quality rules whose limits come from mergeable quantile sketches per language and source.

Per document a fixed base rule (too few words, too much repetition) is applied first. Of the rest, four
rates are summarised per (lang, source) in a sketch: counts per logarithmic bucket of an integer rate, 32
buckets per power of two, hence a relative error of at most 1/32. Sketches merge by adding counts, so the
partial sums of a shuffle, of a day or of a whole language give the same figures in any order. No limit is a
fixed value:

* A group's fence is its upper quartile plus a multiple of the quartile range, for the word length also its lower
  quartile less as much. The range counts as two buckets of the sketch at least, its own error on either side.
* The rates of rare things (symbols, repeated lines and words) are zero in most texts, with long tails of harmless
  ones, so a fence alone says little. A rate is too high only if it also lies behind the break of its language's
  tail: a bucket from the lower quartile on that is followed by a valley, two octaves with at most a tenth of the
  documents beyond them (the last bucket before the lowest valley); a source whose own texts lie beyond it has its
  fence there. A tail that thins out steadily has no break, and nothing is rejected for it.
  Rates below one word in the shortest text to pass count as one.

A group of few documents takes the fence of the merged sketch of its language, then that of all documents; a
language of few documents takes the break of all.

Nulls and edge cases: a null text counts as empty and fails the base rule; null lang or source is a group of
its own; repeated rows count each; an empty table gives an empty result; extra columns are kept by
``filter_documents`` and ignored by ``measure``.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import materialize, small

#: Fixed values of the base rule.
MIN_WORDS, MAX_REPEAT_PERCENT = 50, 50
#: Sub-buckets per power of two, as a power of two.
SKETCH_BITS = 5
MEASURES = "n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, n_lines long"
#: rate -> (numerator, denominator, factor)
RATES = {
    "symbols": ("n_symbols", "n_words", 1_000_000),
    "dup_lines": ("n_dup_lines", "n_lines", 1_000_000),
    "repeats": ("n_repeat_words", "n_words", 1_000_000),
    "word_length": ("word_chars", "n_words", 1_000),
}
#: Rates that need a break of the tail; the finest rate told apart there, one word in the shortest text to pass.
RARE, FINEST = ("symbols", "dup_lines", "repeats"), 1_000_000 // MIN_WORDS
#: A valley spans this many octaves and holds at most this part of the documents beyond it.
VALLEY_OCTAVES, VALLEY_PART = 2, 10

_KIND = np.zeros(256, np.uint8)
_KIND[[0x20, *range(9, 14)]] = 1
_KIND[[*b"#*$%&|<>"]] = 2


def measure_text(text: str | None) -> tuple[int, int, int, int, int, int]:
    """Words, code points in words, symbols, repeated lines, words in repeated 3-word windows, lines with a word."""
    data = (text or "").encode()
    words = data.split()
    n = len(words)
    if not n:
        return 0, 0, int((_KIND[np.frombuffer(data, np.uint8)] == 2).sum()), 0, 0, 0
    raw = np.frombuffer(data, np.uint8)
    kinds = _KIND[raw]
    chars = int(((raw & 0xC0) != 0x80).sum()) - int((kinds == 1).sum())
    lines = [x for x in data.split(b"\n") if x.strip()]
    repeated = 0
    if n >= 4:
        known: dict[bytes, int] = {}
        ids = np.fromiter((known.setdefault(w, len(known)) for w in words), np.int64, n)
        pairs = ids[:-2] * len(known) + ids[1:-1]
        if len(known) > 2_000_000:  # the cube would not fit in 63 bits
            pairs = np.unique(pairs, return_inverse=True)[1]
        _, where, count = np.unique(pairs * len(known) + ids[2:], return_inverse=True, return_counts=True)
        twice = count[where] > 1
        hit = np.zeros(n, bool)
        for k in range(3):
            hit[k : n - 2 + k] |= twice
        repeated = int(hit.sum())
    return n, chars, int((kinds == 2).sum()), len(lines) - len(set(lines)), repeated, len(lines)


def _measured(texts: pa.Array) -> pa.Array:
    names = [x.split()[0] for x in MEASURES.split(", ")]
    values = np.array([measure_text(t.as_py()) for t in texts], np.int64).reshape(-1, len(names))
    return pa.StructArray.from_arrays([pa.array(values[:, i]) for i in range(len(names))], names)


def _measures(text: str) -> Column:
    @F.arrow_udf(f"struct<{MEASURES.replace(' long', ':bigint')}>")
    def measured(texts: pa.Array) -> pa.Array:
        return _measured(texts)

    return measured(F.col(text))


def measure(docs: DataFrame) -> DataFrame:
    """doc_id, lang, source and the measures of each text; one pass, no shuffle."""
    return _with_base(docs.select("doc_id", "lang", "source", _measures("text").alias("m")).select("doc_id", "lang", "source", "m.*"))


def _with_base(measures: DataFrame) -> DataFrame:
    return measures.withColumn("base_failed", (F.col("n_words") < MIN_WORDS) | (F.col("n_repeat_words") * 100 > F.col("n_words") * MAX_REPEAT_PERCENT))


def rate(name: str) -> Column:
    over, under, factor = RATES[name]
    return F.expr(f"CAST(CASE WHEN {under} > 0 THEN {over} * {factor} div {under} ELSE 0 END AS BIGINT)")


def bucket(value: Column) -> Column:
    """Index of the sketch bucket of a non-negative integer."""
    shift = F.greatest(F.length(F.bin(value)) - 1 - SKETCH_BITS, F.lit(0))
    return F.when(value < 2**SKETCH_BITS, value).otherwise(shift * 2**SKETCH_BITS + F.floor(value / F.pow(F.lit(2), shift))).cast("long")


def _edge(index: Column, high: bool) -> Column:
    """Largest or smallest value of a bucket."""
    shift = F.greatest(F.floor(index / 2**SKETCH_BITS) - 1, F.lit(0))
    step = F.pow(F.lit(2), shift)
    low = (index - shift * 2**SKETCH_BITS) * step
    return (low + step - 1 if high else low).cast("long")


def sketch(measures: DataFrame) -> DataFrame:
    """lang, source, rate, bucket, n: the mergeable sketches of all documents that passed the base rule."""
    long = measures.where(~F.col("base_failed")).select(
        "lang", "source", F.explode(F.array(*(F.struct(F.lit(k).alias("rate"), bucket(rate(k)).alias("bucket")) for k in RATES))).alias("x")
    )
    return long.groupBy("lang", "source", "x.rate", "x.bucket").agg(F.count(F.lit(1)).alias("n"))


def merge(sketches: DataFrame, *keys: str) -> DataFrame:
    return sketches.groupBy(*keys, "rate", "bucket").agg(F.sum("n").alias("n"))


def plain_bucket(value: int) -> int:
    """``bucket`` of a number known beforehand."""
    shift = max(value.bit_length() - 1 - SKETCH_BITS, 0)
    return shift * 2**SKETCH_BITS + (value >> shift)


def _per_rate(rows: DataFrame, *keys: str, **columns: Column) -> DataFrame:
    """One row per group with a column for each rate: ``columns`` by prefix of their names."""
    pick = lambda k, c: F.max(F.when(F.col("rate") == k, c))
    return rows.groupBy(*keys).agg(*(pick(k, c).alias(f"{k}_{name}") for k in RATES for name, c in columns.items()))


def fences(sketches: DataFrame, *keys: str, spread: int = 3, min_docs: int = 50) -> DataFrame:
    """Per group: {rate}_up and {rate}_down of each rate; groups under ``min_docs`` are left out.

    A window here orders the buckets of one group and rate: a few hundred rows at most, whatever the input.
    """
    by = Window.partitionBy(*keys, "rate")
    ranked = sketches.withColumn("cum", F.sum("n").over(by.orderBy("bucket"))).withColumn("total", F.sum("n").over(by))
    at = lambda q: F.min(F.when(F.col("cum") * 4 >= F.col("total") * q, F.col("bucket")))
    q = ranked.groupBy(*keys, "rate").agg(at(1).alias("q1"), at(3).alias("q3"), F.max("total").alias("docs"))
    low, high = _edge(F.col("q1"), False), _edge(F.col("q3"), True)
    reach = spread * F.greatest(high - low, 2 * (high - _edge(F.col("q3"), False) + 1))
    return _per_rate(q.where(F.col("docs") >= min_docs), *keys, up=high + reach, down=low - reach)


def breaks(sketches: DataFrame, *keys: str, min_docs: int | Column = 1) -> DataFrame:
    """Per group: {rate}_break of each rare rate, null where the tail has none; groups under ``min_docs`` are left out."""
    finest = F.greatest("bucket", F.lit(plain_bucket(FINEST))).alias("bucket")
    rare = sketches.where(F.col("rate").isin(*RARE)).select(*keys, "rate", finest, "n")
    rare = rare.groupBy(*keys, "rate", "bucket").agg(F.sum("n").alias("n"))
    by = Window.partitionBy(*keys, "rate")
    ranked = rare.withColumn("cum", F.sum("n").over(by.orderBy("bucket"))).withColumn("total", F.sum("n").over(by))
    ranked = ranked.withColumn("close", F.sum("n").over(by.orderBy("bucket").rangeBetween(0, VALLEY_OCTAVES * 2**SKETCH_BITS)))
    far = F.col("total") - F.col("cum") + F.col("n") - F.col("close")
    valley = (F.col("cum") * 4 >= F.col("total")) & (far > 0) & ((F.col("close") - F.col("n")) * VALLEY_PART <= far)
    ranked = ranked.withColumn("edge", F.when(valley, F.col("bucket")))
    first = F.min("edge").over(by) + VALLEY_OCTAVES * 2**SKETCH_BITS  # the same valley may begin behind further buckets
    ranked = ranked.withColumn("edge", F.when(F.col("edge") <= first, F.col("edge")))
    q = ranked.groupBy(*keys, "rate").agg(F.max("edge").alias("at"), F.max("total").alias("docs"))
    return _per_rate(q.where(F.col("docs") >= min_docs), *keys, **{"break": _edge(F.col("at"), True)})


def levels(sketches: DataFrame) -> DataFrame:
    """The sketches of every (lang, source) as level 0, merged per language as level 1, of all documents as level 2."""
    none = F.lit(None).cast("string")
    group = lambda level, lang, source: F.struct(F.lit(level).alias("level"), lang.alias("lang"), source.alias("source"))
    every = F.array(group(0, F.col("lang"), F.col("source")), group(1, F.col("lang"), none), group(2, none, none))
    rows = sketches.select(F.explode(every).alias("g"), "rate", "bucket", "n").select("g.*", "rate", "bucket", "n")
    return merge(rows, *LEVEL)


LEVEL = ("level", "lang", "source")


def thresholds(sketches: DataFrame, spread: int = 3, min_docs: int = 50, tail_docs: int = 1000) -> DataFrame:
    """Limits of every (lang, source): lang, source, {rate}_high (null: none), word_length_low.

    A tail needs more documents than quartiles: under ``tail_docs`` a language takes the break of all documents.
    """
    merged = materialize(levels(sketches), "levels")
    enough = F.when(F.col("level") == 1, tail_docs).otherwise(1)
    tails = breaks(merged.where("level > 0"), *LEVEL, min_docs=enough)
    nest = lambda df, name: df.select(*LEVEL, F.struct(*(c for c in df.columns if c not in LEVEL)).alias(name))
    ends = materialize(nest(fences(merged, *LEVEL, spread=spread, min_docs=min_docs), "fence"), "fences")
    tails = materialize(nest(tails, "tail"), "tails")

    def at(df: DataFrame, level: int, name: str, *keys: str) -> DataFrame:
        return df.where(f"level = {level}").select(*keys, F.col(df.columns[-1]).alias(name))

    g = merged.where("level = 0").select("lang", "source").distinct().alias("g")
    same = lambda name, *keys: [F.col(f"g.{k}").eqNullSafe(F.col(f"{name}.{k}")) for k in keys]
    out = g.join(at(ends, 0, "own", "lang", "source").alias("o"), same("o", "lang", "source"), "left")
    for df, name in ((ends, "fence"), (tails, "tail")):
        out = out.join(at(df, 1, f"lang_{name}", "lang").alias(name), same(name, "lang"), "left")
        out = out.join(F.broadcast(at(df, 2, f"all_{name}")), F.lit(True), "left")  # one row by construction
    fence, tail = F.coalesce("own", "lang_fence", "all_fence"), F.coalesce("lang_tail", "all_tail")
    high = {k: F.greatest(fence[f"{k}_up"], tail[f"{k}_break"]) for k in RARE}
    high = {k: F.when(tail[f"{k}_break"].isNotNull(), v) for k, v in high.items()} | {"word_length": fence["word_length_up"]}
    return out.select("g.lang", "g.source", *(v.alias(f"{k}_high") for k, v in high.items()), fence["word_length_down"].alias("word_length_low"))


def within(measures: DataFrame, limit: DataFrame) -> DataFrame:
    """``measures`` with ``kept``; the limits are broadcast if their counted rows are few."""
    t, m = small(limit, limit.count()).alias("t"), measures.alias("m")
    fine = rate("word_length") >= F.coalesce("word_length_low", F.lit(0))
    for k in RATES:
        fine &= rate(k) <= F.coalesce(f"{k}_high", F.lit(2**62))
    return m.join(t, F.col("m.lang").eqNullSafe(F.col("t.lang")) & F.col("m.source").eqNullSafe(F.col("t.source")), "left").select("m.*", (~F.col("base_failed") & fine).alias("kept"))


def judge(docs: DataFrame, spread: int = 3, min_docs: int = 50) -> DataFrame:
    """One row per document: doc_id, lang, source, measures, base_failed, kept."""
    stored = materialize(measure(docs), "quality")
    sketches = materialize(sketch(stored), "sketches")
    return within(stored, materialize(thresholds(sketches, spread, min_docs), "limits"))


def filter_documents(docs: DataFrame, spread: int = 3, min_docs: int = 50) -> DataFrame:
    """The documents that are kept, all columns as they were. The texts are measured again on the way, so no text is shuffled."""
    sketches = materialize(sketch(measure(docs)), "sketches")
    limit = materialize(thresholds(sketches, spread, min_docs), "limits")
    names = F.struct(*(F.col(f"`{c}`") for c in docs.columns)).alias("row")
    measured = docs.select(names, "lang", "source", _measures("text").alias("m")).select("row", "lang", "source", "m.*")
    return within(_with_base(measured), limit).where("kept").select("row.*")
