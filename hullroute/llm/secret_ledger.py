"""Secret scanning over an incremental ledger of blobs; DataFrame functions only.

Every version of every path is addressed by the SHA-256 of its content. The ledger is a Parquet table of
(blob, rule, rule_version, findings); a run scans only the pairs of blob and rule version that it lacks, once
per distinct blob, appends them, and joins the findings back to all paths. Raising a rule's version rescans
that rule alone.

Offsets count code points, ends are exclusive. A match's place follows from the text between matches: the
pieces that the pattern splits the text into and the matches themselves alternate, so running sums of their
lengths give starts and ends. A cheap substring test spares most blobs the pattern.

Nulls and edge cases: a null content is an empty blob; repeated rows each get their findings; an empty table
gives an empty result; equal blobs under any number of paths are scanned once; other columns are kept.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.utils import AnalysisException

from .common import cut, let, materialize, running, scratch, small

FINDINGS = "array<struct<start:int,end:int>>"


@dataclass(frozen=True)
class Rule:
    """``hints``: lower-case strings of which any text with a match holds one; without them, ``probe`` is a
    pattern that every text with a long enough match has. ``long_pattern`` has the same long enough matches as
    ``pattern`` and none that are too short, where there is such a pattern."""

    name: str
    pattern: str
    group: int = 0
    min_length: int = 1
    version: int = 1
    hints: tuple[str, ...] = ()
    probe: str = ""
    long_pattern: str = ""

    @property
    def scanned(self) -> str:
        return self.long_pattern or self.pattern


#: The kinds, in the order in which they are listed.
BASE_RULES = (
    Rule("assign", r"""(?i:password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 1, 8, 1, ("password", "passwd", "secret", "token", "apikey", "api_key")),
    Rule("access", r"AKIA[A-Z0-9]+", 0, 16, 1, ("akia",), "", r"AKIA[A-Z0-9]{12,}"),
    Rule("hex", r"[0-9a-f]+", 0, 32, 1, (), r"[0-9a-f]{32}", r"[0-9a-f]{32,}"),
)
#: Kinds beyond the base: key blocks and prefixed tokens of code hosts and chat services.
MORE_RULES = (
    Rule("pem", r"-----BEGIN [A-Z ]*PRIVATE KEY-----[A-Za-z0-9+/=\s]+-----END [A-Z ]*PRIVATE KEY-----", 0, 1, 1, ("private key-----",)),
    Rule("host", r"\bgh[pousr]_[A-Za-z0-9]{36,}", 0, 1, 1, ("ghp_", "gho_", "ghu_", "ghs_", "ghr_")),
    Rule("chat", r"\bxox[abprs]-[A-Za-z0-9-]{10,}", 0, 1, 1, ("xoxa-", "xoxb-", "xoxp-", "xoxr-", "xoxs-")),
)
RULES = BASE_RULES + MORE_RULES


def locate(text: Column, rule: Rule) -> Column:
    """Spans of the rule's matches that are long enough, in order; linear in the text and its matches."""

    def spans(matches: Column) -> Column:
        gaps = F.transform(F.split(text, rule.scanned, -1), F.char_length)
        sizes = F.transform(matches, F.char_length)
        judged = F.transform(F.regexp_extract_all(text, F.lit(rule.scanned), F.lit(rule.group)), F.char_length) if rule.group else sizes
        steps = F.zip_with(F.slice(gaps, 1, F.size(sizes)), sizes, lambda gap, size: gap + size)
        before = running(steps, lambda x, y: x + y, F.lit(0))
        found = F.arrays_zip(before.alias("before"), gaps.alias("gap"), sizes.alias("size"), judged.alias("judged"))
        kept = F.filter(found, lambda x: x["judged"] >= rule.min_length)  # the gap behind the last match has no size
        return F.transform(kept, lambda x: F.struct((x["before"] + x["gap"]).alias("start"), (x["before"] + x["gap"] + x["size"]).alias("end")))

    return let(F.regexp_extract_all(text, F.lit(rule.scanned), F.lit(0)), spans)


def findings(text: Column, rule: Rule) -> Column:
    if rule.hints:
        lower = F.lower(text)
        possible = F.contains(lower, F.lit(rule.hints[0]))
        for hint in rule.hints[1:]:
            possible |= F.contains(lower, F.lit(hint))
    else:
        possible = text.rlike(rule.probe or rule.pattern)
    return F.when(possible, locate(text, rule)).otherwise(F.array().cast(FINDINGS))


def blob_of(text: Column) -> Column:
    return F.sha2(F.encode(F.coalesce(text, F.lit("")), "utf-8"), 256)


def _ledger(spark: SparkSession, path: str) -> DataFrame | None:
    try:
        return spark.read.schema(f"blob string, rule string, rule_version int, findings {FINDINGS}").parquet(path)
    except AnalysisException as e:
        if "PATH_NOT_FOUND" in str(e):
            return None
        raise


def scan(versions: DataFrame, ledger_path: str, rules: tuple[Rule, ...] = RULES, content: str = "text") -> DataFrame:
    """Bring the ledger up to date with all blobs of ``versions``; returns the ledger.

    The blobs are made distinct by their address, partially before the shuffle, so that copies cost nothing
    beyond it; a blob that the ledger holds for all rule versions is dropped before its text moves.
    """
    spark = versions.sparkSession
    text = F.coalesce(F.col(content), F.lit(""))
    blobs = versions.select(blob_of(F.col(content)).alias("blob"), text.alias("content"))
    wanted = [(r.name, r.version) for r in rules]
    known = _ledger(spark, ledger_path)
    if known is None:
        fresh = blobs.groupBy("blob").agg(F.first("content").alias("content")).withColumn("have", F.array().cast("array<string>"))
    else:
        current = F.array(*(F.lit(f"{n}:{v}") for n, v in wanted))
        have = known.groupBy("blob").agg(F.collect_set(F.concat_ws(":", "rule", "rule_version")).alias("have"))  # as many as rule versions
        lacking = blobs.join(have, "blob", "left").where(F.col("have").isNull() | (F.size(F.array_except(current, "have")) > 0))
        fresh = lacking.groupBy("blob").agg(F.first("content").alias("content"), F.first("have").alias("have"))
    pairs = F.array(*(F.struct(F.lit(r.name).alias("rule"), F.lit(r.version).alias("rule_version"), F.when(~F.array_contains(F.coalesce("have", F.array().cast("array<string>")), f"{r.name}:{r.version}"), findings(F.col("content"), r)).alias("findings")) for r in rules))
    new = fresh.select("blob", F.explode(pairs).alias("x")).select("blob", "x.*").where(F.col("findings").isNotNull())
    new.write.mode("append").parquet(ledger_path)
    return _ledger(spark, ledger_path)


def _spans() -> Column:
    """All findings of a blob as (start, place of the kind, kind, end), sorted; equal entries of the ledger, which
    two runs at a time can append, count once."""
    return F.array_sort(F.flatten(F.collect_set(F.transform("findings", lambda x: F.struct(x["start"], F.col("place"), F.col("rule"), x["end"])))))


def found_by_path(versions: DataFrame, ledger: DataFrame, rules: tuple[Rule, ...] = RULES, content: str = "text") -> DataFrame:
    """``versions`` with ``secrets``: the sorted findings of each path's content (empty: none)."""
    place = F.create_map(*(F.lit(x) for i, r in enumerate(rules) for x in (r.name, i)))
    current = F.create_map(*(F.lit(x) for r in rules for x in (r.name, r.version)))
    hits = ledger.where((F.size("findings") > 0) & (F.col("rule_version") == current[F.col("rule")])).withColumn("place", place[F.col("rule")])
    per_blob = materialize(hits.groupBy("blob").agg(_spans().alias("secrets")), "findings")
    per_blob = small(per_blob, per_blob.count())
    kind = "array<struct<start:int,place:int,rule:string,end:int>>"
    return versions.withColumn("blob", blob_of(F.col(content))).join(per_blob, "blob", "left").withColumn("secrets", F.coalesce(F.col("secrets").cast(kind), F.array().cast(kind))).drop("blob")


def digest(spans: DataFrame, base: tuple[Rule, ...] = BASE_RULES) -> DataFrame:
    """doc_id, n_<kind> of the base kinds, base_sha256, spans, n_spans (of all kinds)."""
    show = lambda xs: F.array_join(F.transform(xs, lambda x: F.concat_ws(":", x["rule"], x["start"].cast("string"), x["end"].cast("string"))), ",")
    of = lambda name: F.size(F.filter("secrets", lambda x: x["rule"] == name)).cast("long")
    own = F.filter("secrets", lambda x: x["place"] < len(base))
    counts = (of(r.name).alias(f"n_{r.name}") for r in base)
    sha = F.sha2(F.encode(show(own), "utf-8"), 256).alias("base_sha256")
    return spans.select("doc_id", *counts, sha, show(F.col("secrets")).alias("spans"), F.size("secrets").cast("long").alias("n_spans"))


def find_secrets(docs: DataFrame, ledger_path: str | None = None, rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """doc_id and secrets of every document, through the ledger (a new one if none is named)."""
    ledger = scan(docs.select("doc_id", "text"), ledger_path or scratch(docs.sparkSession, "ledger"), rules)
    return found_by_path(docs.select("doc_id", "text"), ledger, rules).select("doc_id", "secrets")


def redact(docs: DataFrame, ledger_path: str | None = None, rules: tuple[Rule, ...] = RULES, mark: str = "[secret]") -> DataFrame:
    """The documents with every finding replaced by ``mark``; overlapping findings get one mark.

    All columns stay; n_chars, where there is one, counts the new text.
    """
    # rows travel as one struct, so no name of theirs can clash
    packed = docs.select(F.struct(*(F.col(f"`{c}`") for c in docs.columns)).alias("row"), F.col("text").alias("content"))
    ledger = scan(packed, ledger_path or scratch(docs.sparkSession, "ledger"), rules, "content")
    found = found_by_path(packed, ledger, rules, "content")

    def clean(spans: Column) -> Column:
        """The text outside the spans, joined by the mark: a gap ends at each span that no earlier one reaches into."""
        ends = F.concat(F.transform(spans, lambda x: x["end"]), F.array(F.lit(0)))
        reach = running(ends, F.greatest, F.lit(0))
        starts = F.concat(F.transform(spans, lambda x: x["start"]), F.array(F.char_length("content")))
        gaps = F.zip_with(reach, starts, lambda start, end: F.struct(start.alias("start"), end.alias("end")))
        return F.array_join(cut(F.col("content"), F.filter(gaps, lambda x: x["start"] <= x["end"])), mark)

    text = F.when(F.size("secrets") > 0, clean(F.col("secrets"))).otherwise(F.col("content"))
    done = found.select("row", "secrets", text.alias("clean"))
    new = {"text": F.col("clean")}
    if "n_chars" in docs.columns:
        new["n_chars"] = F.when(F.size("secrets") > 0, F.char_length("clean").cast(docs.schema["n_chars"].dataType)).otherwise(F.col("row.n_chars"))
    return done.select(*(new.get(c, F.col(f"row.`{c}`")).alias(c) for c in docs.columns))
