"""Benchmark decontamination by winnowed fingerprints; DataFrame functions only.

Words are runs of letters, digits and non-ASCII characters after lower-casing A-Z. Both sides keep, of every
``w`` consecutive k-gram hashes, the smallest (the leftmost of equals) with its place, so any shared run of
k + w - 1 words has a fingerprint in common at the same place of the run. With k + w - 1 = the window length,
every occurrence of a whole benchmark window is reached: fingerprints are joined, each hit is extended to the
windows around it, and those are compared word by word. Items shorter than a window are one window each; their
whole n-gram is looked up at every place, once per length that occurs.

Document fingerprints pass a bitmap of the benchmark's first (a fixed number of bits, so it can be sent to all
tasks whatever the benchmark's size; a larger benchmark only lets more through). What passes takes the words
around it along, so the texts are read once and never shuffled, and nothing is gathered but hits.

Nulls and edge cases: a null text or item has no words; an item without words is not looked for; repeated items
each count; documents are told apart by id and text, so repeated rows get equal results, one each; an empty benchmark
leaves all documents clean; other columns are kept by ``clean_documents``.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import let, materialize, small

#: Fixed values of the rule: window length, and hit words as a part of all words.
WINDOW, PART = 13, 20
K = 8
#: Places take the low bits of a packed fingerprint: texts of up to 2**30 words.
PLACE_BITS = 30
#: Bits per fingerprint in the benchmark's bitmap, and its largest size as a power of two.
BITS_EACH, MOST_BITS = 32, 21
SEPARATOR = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"
_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
_PLACE = (1 << PLACE_BITS) - 1


def words(text: Column) -> Column:
    parts = F.split(F.translate(F.coalesce(text, F.lit("")), _UPPER, _LOWER), SEPARATOR, -1)
    return F.filter(parts, lambda x: x != "")


def _upto(n: Column) -> Column:
    """1 .. n, none if n is under 1."""
    return F.when(n >= 1, F.sequence(F.lit(1), F.greatest(n, F.lit(1)))).otherwise(F.array().cast("array<int>"))


def winnow(ws: Column, k: int = K, window: int = WINDOW) -> Column:
    """Packed fingerprints (hash above, place below) of a bound array of words."""
    w = window - k + 1
    grams = F.transform(_upto(F.size(ws) - k + 1), lambda i: F.xxhash64(F.slice(ws, i, k)).bitwiseAND(F.lit(~_PLACE)).bitwiseOR(i.cast("long")))
    least = let(grams, lambda g: F.transform(_upto(F.size(g) - w + 1), lambda i: F.array_min(F.slice(g, i, w))))
    return let(least, lambda m: F.filter(m, lambda x, i: (i == 0) | (x != F.get(m, i - 1))))  # minima move forward only


def spelled(ws: Column, start: Column, n) -> Column:
    return F.array_join(F.slice(ws, start, n), " ")


def _hash(packed: Column) -> Column:
    return packed.bitwiseAND(F.lit(~_PLACE))


def _bit(h: Column, bits: int) -> Column:
    return F.shiftrightunsigned(h, 64 - bits)


def _bitmap(prints: DataFrame, bits: int) -> Column:
    """The bitmap as a literal array: 2**bits bits reach the driver, whatever the benchmark's size."""
    at = _bit(F.col("h"), bits)
    cells = prints.select(F.shiftrightunsigned(at, 6).alias("at"), F.call_function("shiftleft", F.lit(1).cast("long"), at.bitwiseAND(F.lit(63)).cast("int")).alias("bit")).groupBy("at").agg(F.bit_or("bit").alias("bits"))
    full = [0] * (1 << (bits - 6))
    for at, cell in cells.collect():
        full[at] = cell
    return F.from_json(F.lit(str(full)), "array<bigint>")


def _maybe(bitmap: Column, h: Column, bits: int) -> Column:
    at = _bit(h, bits)
    return F.getbit(F.get(bitmap, F.shiftrightunsigned(at, 6).cast("int")), at.bitwiseAND(F.lit(63)).cast("int")) == 1


def benchmark_windows(items: DataFrame, window: int = WINDOW) -> DataFrame:
    """item_id, n (words in the window), span (its spelling): the distinct windows of each item."""
    ws = items.select("item_id", words(F.col("text")).alias("ws")).where(F.size("ws") > 0)
    n = F.least(F.size("ws"), F.lit(window))
    return ws.select("item_id", n.alias("n"), F.explode(F.transform(_upto(F.size("ws") - n + 1), lambda i: spelled(F.col("ws"), i, n))).alias("span")).distinct()


def match(docs: DataFrame, items: DataFrame, window: int = WINDOW, k: int = K) -> tuple[DataFrame, DataFrame]:
    """(doc_id, text_key, n_words, at, start (from 1), n, span: every place of a document where a benchmark window
    begins, with null start for candidates that fail, and one row with null ``at`` for each of its rows; the
    benchmark's windows)."""
    bench = materialize(benchmark_windows(items, window), "bench-windows")
    spans = bench.select("n", "span").distinct()
    # a window's own fingerprint: the least k-gram of its one run; short ones hash as a whole
    parts = F.split("span", " ")
    own = F.when(F.col("n") == window, let(parts, lambda ws: winnow(ws, k, window))[0]).otherwise(F.xxhash64(parts))
    prints = materialize(spans.select("n", "span", own.alias("p")).select("n", "span", _hash(F.col("p")).alias("h"), F.when(F.col("n") == window, F.col("p").bitwiseAND(F.lit(_PLACE))).otherwise(1).cast("int").alias("place")), "bench-prints")
    shorts = sorted(r[0] for r in prints.where(F.col("n") < window).select("n").distinct().collect())  # 12 lengths at most
    rows = prints.count()
    bits = min(MOST_BITS, max(10, (rows * BITS_EACH).bit_length()))
    bitmap = _bitmap(prints, bits)

    def candidates(ws):
        """(hash, place of the k-gram, n of the window or null, words around)."""
        lists = []
        around = lambda p, n: F.slice(ws, F.greatest(p - (window - k), F.lit(1)), F.lit(2 * window - k) - F.greatest(F.lit(1) - (p - (window - k)), F.lit(0))) if n is None else F.slice(ws, p, n)
        entry = lambda h, p, n: F.struct(h.alias("h"), p.alias("at"), F.lit(window if n is None else n).alias("n"), around(p, n).alias("near"))
        full = F.filter(winnow(ws, k, window), lambda x: _maybe(bitmap, _hash(x), bits))
        lists.append(F.transform(full, lambda x: entry(_hash(x), x.bitwiseAND(F.lit(_PLACE)).cast("int"), None)))
        for n in shorts:
            at = F.filter(_upto(F.size(ws) - n + 1), lambda i: _maybe(bitmap, _hash(F.xxhash64(F.slice(ws, i, n))), bits))
            lists.append(F.transform(at, lambda i: entry(_hash(F.xxhash64(F.slice(ws, i, n))), i, n)))
        return F.struct(F.size(ws).cast("long").alias("n_words"), F.concat(*lists).alias("found"))

    read = docs.select("doc_id", F.xxhash64("text").alias("text_key"), let(words(F.col("text")), candidates).alias("c"))
    # the first entry of each document is its own row, under a key of its own that matches nothing
    entries = F.concat(F.array(F.lit(None).cast(read.schema["c"].dataType["found"].dataType.elementType)), "c.found")
    rows_of = read.select("doc_id", "text_key", "c.n_words", F.explode(entries).alias("x"))
    key = F.coalesce("x.h", F.xxhash64("doc_id", "text_key")).alias("h")
    rows_of = rows_of.select("doc_id", "text_key", "n_words", key, F.col("x.at").alias("at"), F.coalesce("x.n", F.lit(-1)).alias("n"), F.col("x.near").alias("near"))
    hit = small(prints.withColumnRenamed("n", "n_bench"), rows)
    joined = rows_of.join(hit, (rows_of.h == hit.h) & (rows_of.n == hit.n_bench), "left").select("doc_id", "text_key", "n_words", "at", "near", "n_bench", "place", "span")
    begin = F.col("at") - F.col("place") + 1
    offset = F.when(F.col("n_bench") < window, F.lit(1)).otherwise(begin - F.greatest(F.col("at") - (window - k), F.lit(1)) + 1)
    same = (begin >= 1) & (offset >= 1) & (spelled(F.col("near"), F.greatest(offset, F.lit(1)), F.col("n_bench")) == F.col("span"))
    return joined.select("doc_id", "text_key", "n_words", "at", F.when(same, begin).alias("start"), F.when(same, F.col("n_bench")).alias("n"), F.when(same, F.col("span")).alias("span")), bench


def _covered(spans: Column) -> Column:
    """Number of words under sorted (start, n)."""
    zero = F.struct(F.lit(0).alias("end"), F.lit(0).cast("long").alias("sum"))
    add = lambda acc, x: F.struct(F.greatest(acc["end"], x["start"] + x["n"]).alias("end"), (acc["sum"] + F.greatest(x["start"] + x["n"] - F.greatest(acc["end"], x["start"]), F.lit(0))).alias("sum"))
    return F.aggregate(spans, zero, add, lambda acc: acc["sum"])


def judge(docs: DataFrame, items: DataFrame, window: int = WINDOW, k: int = K) -> DataFrame:
    """doc_id, text_key, n_words, n_hit, n_items, items_sha256, contaminated, one row per document row."""
    found, bench = match(docs, items, window, k)
    found = materialize(found, "hits")
    copies = F.count(F.when(F.col("at").isNull(), 1)).cast("int").alias("copies")
    places = found.groupBy("doc_id", "text_key").agg(F.first("n_words").alias("n_words"), copies, F.array_sort(F.collect_set(F.when(F.col("start").isNotNull(), F.struct("start", "n")))).alias("places"))
    spans = bench.select("span", F.col("item_id").cast("string").alias("item"))
    hits = found.where(F.col("span").isNotNull()).select("doc_id", "text_key", "span").distinct()
    per_doc = hits.join(small(spans, spans.count()), "span").groupBy("doc_id", "text_key").agg(F.collect_set("item").alias("items"))
    p, q = places.alias("p"), per_doc.alias("q")
    both = p.join(q, F.col("p.doc_id").eqNullSafe(F.col("q.doc_id")) & F.col("p.text_key").eqNullSafe(F.col("q.text_key")), "left")
    n_hit, items = _covered(F.col("places")), F.coalesce("items", F.array().cast("array<string>"))
    out = both.select("p.doc_id", "p.text_key", "copies", "n_words", n_hit.alias("n_hit"), F.size(items).cast("long").alias("n_items"), F.sha2(F.encode(F.array_join(F.array_sort(items), ","), "utf-8"), 256).alias("items_sha256"))
    out = out.withColumn("contaminated", (F.col("n_hit") > 0) & (F.col("n_hit") * PART >= F.col("n_words")))
    return out.withColumn("copies", F.explode(F.sequence(F.lit(1), "copies"))).drop("copies")


def clean_documents(docs: DataFrame, items: DataFrame) -> DataFrame:
    """The documents that are not contaminated, all columns as they were. Only the keys of bad ones are joined."""
    bad = judge(docs, items).where("contaminated").select(F.col("doc_id").alias("bad_id"), F.col("text_key").alias("bad_key"))
    bad = materialize(bad, "contaminated")
    bad = small(bad, bad.count())
    return docs.join(bad, docs["doc_id"].eqNullSafe(bad["bad_id"]) & (F.xxhash64(docs["text"]) == bad["bad_key"]), "left_anti")
