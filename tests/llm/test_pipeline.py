"""The pipeline against its stages restated by brute force."""

import re
from collections import Counter

import corpus_pipeline
from pyspark.sql import functions as F

from hullroute.llm import quality
from hullroute.llm.common import table

from .test_contracts import by_id, plain_links, plain_secrets

LONG, OTHER = " ".join(f"w{i}" for i in range(80)), " ".join(f"u{i}" for i in range(90))


def test_pipeline(spark, sf):
    docs = table(spark, sf, "documents")
    kept = {r.doc_id for r in quality.judge(docs).where("kept").collect()}
    rows = [(d, t) for d, t in by_id(docs) if d in kept]
    classes = {c for _, c, _ in plain_links(rows)}
    rows = [(d, t) for d, t in rows if d in classes]
    word = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
    low = lambda t: word.findall(re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
    windows = set()
    for r in table(spark, sf, "benchmark").collect():
        ws = low(r.text)
        windows |= {tuple(ws[i : i + 13]) for i in range(max(1, len(ws) - 12)) if ws}
    sizes = {len(w) for w in windows}
    clean = []
    for d, t in rows:
        ws, hit = low(t), set()
        for n in sizes:  # items of fewer than 13 words are windows as a whole
            for i in range(len(ws) - n + 1):
                if tuple(ws[i : i + n]) in windows:
                    hit.update(range(i, i + n))
        if not (hit and 20 * len(hit) >= len(ws)):
            clean.append((d, t))
    out = {r.doc_id: r for r in corpus_pipeline.run(spark, sf).collect()}
    assert sorted(out) == [d for d, _ in clean]
    from hullroute import _tokenizer_assets as P

    from hullroute.llm.bpe_tree import TreeBPE

    bpe = TreeBPE(P.path("byte_bpe_50k.tiktoken"), P.PATTERN)
    for d, t in clean:
        spans, pieces, at = sorted(tuple(map(int, s.split(":")[1:])) for s in plain_secrets(t)), [], 0
        for a, b in spans:
            if a < at:
                at = max(at, b)
                continue
            pieces += [t[at:a], "[secret]"]
            at = b
        text = "".join([*pieces, t[at:]])
        assert bytes(bpe.decode(__import__("numpy").array(out[d].token_ids, "uint32"))).decode() == text, d


ROWS = [(None, LONG), (None, LONG), (None, LONG.upper()), (1, LONG), (1, LONG), (2, LONG), (2, OTHER), (3, None), (3, None), (4, ""), (5, "token = abcdefgh " + OTHER), (6, " ".join(f"v{i}" for i in range(30_000)))]


def odd(spark, rows):
    df = spark.createDataFrame(rows, "doc_id long, text string")
    df = df.withColumn("lang", F.lit(None).cast("string")).withColumn("source", F.lit("s")).withColumn("n_chars", F.char_length("text").cast("long"))
    for name in ("row", "id", "key", "m", "blob", "secrets", "text_key", "set_key", "class_id", "bad_id", "kept", "content", "clean", "copies"):
        df = df.withColumn(name, F.lit(1))
    return df


def test_stages_on_odd_and_empty_tables(spark, sf):
    """Null ids and texts, an id on two texts, repeated rows, a very long text, columns that clash, no row at all."""
    docs = odd(spark, ROWS)
    for name, stage in corpus_pipeline.STAGES:
        out, none = stage(spark, docs, sf), stage(spark, docs.limit(0), sf)
        assert none.count() == 0
        if name == "byte_bpe":
            assert out.count() == len(ROWS)
            continue
        assert out.columns == none.columns == docs.columns
        kept = Counter((r.doc_id, r.text) for r in out.collect())
        if name == "quality_rules":
            assert set(kept) <= {r for r in ROWS if r[1]} and kept[6, ROWS[-1][1]] == 1
        elif name == "near_duplicates":
            assert kept == Counter({(1, LONG): 1, (2, OTHER): 1, (3, None): 2, (4, ""): 1, (6, ROWS[-1][1]): 1})
        elif name == "decontamination":
            assert kept == Counter(ROWS)
        else:
            assert kept == Counter([r for r in ROWS if r[0] != 5] + [(5, "[secret] " + OTHER)])
    alone = odd(spark, [(None, "Only Here"), (None, "only here"), (None, "only here"), (None, "not this")])
    assert sorted(r.text.lower() for r in corpus_pipeline.near_duplicates(spark, alone, sf).collect()) == ["not this", "only here"]


def test_stages():
    assert [n for n, _ in corpus_pipeline.STAGES] == ["quality_rules", "near_duplicates", "decontamination", "secret_scan", "byte_bpe"]
