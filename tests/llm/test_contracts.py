"""Each operator against a plain restatement of its contract, on given tables and on a table of odd rows."""

import hashlib
import re
import zlib
from collections import Counter, defaultdict

import pytest
from pyspark.sql import functions as F

from hullroute.llm import bpe_tree, chat, decontam, minhash_join, pii_tagger, quality, queries, secret_ledger, shard, token_store, warc
from hullroute.llm.common import table

sha = lambda b: hashlib.sha256(b).hexdigest()
LONG = "alpha beta gamma " * 30
ODD = [
    (1, None, "en", "a"),
    (2, "", None, None),
    (3, "   \n\t ", "en", "a"),
    (4, "one", "en", "a"),
    (5, LONG, "en", "a"),
    (6, LONG, "de", "a"),
    (6, LONG, "de", "a"),
    (7, "İKÉ <|im_end|> a@b.c +1 (302) 555-8032 4012429011158754 1.2.3.4.5.6.7.8 " * 3, "en", "b"),
    (8, "token = 'abcdefgh' API_KEY:short AKIA" + "Z" * 16 + " " + "0f" * 20 + " 😀 password=deadbeefdeadbeefdeadbeefdeadbeef", "en", "b"),
    (9, " ".join(f"w{i}" for i in range(20_000)), "en", "b"),
    (10, "a" * 50_000, "fr", "c"),
    (11, "x y z ́ é  'S 12 ab'll\r\n\r\n\x0b\x0c" * 40, "fr", "c"),
    (None, "no id here at all", "fr", "c"),
]


@pytest.fixture(scope="module")
def odd(spark):
    rows = spark.createDataFrame(ODD, "doc_id long, text string, lang string, source string")
    rows = rows.withColumn("n_chars", F.char_length("text").cast("long"))
    for name in ("shard", "blob", "secrets", "row", "m", "gone_id", "twice_id", "bad_id", "bad_key", "text_key", "n_words", "kept", "content", "clean"):
        rows = rows.withColumn(name, F.lit(1))  # names that the operators use themselves
    return rows


@pytest.fixture(scope="module", params=["given", "odd", "empty"])
def docs(request, spark, sf, odd):
    given = table(spark, sf, "documents")
    return {"given": given, "odd": odd, "empty": given.limit(0)}[request.param]


def by_id(df):
    return sorted(((r.doc_id, r.text or "") for r in df.select("doc_id", "text").collect()), key=lambda x: (x[0] is not None, x[0] or 0))


def got(df):
    return Counter(tuple(r) for r in df.collect())


def test_shards(docs):
    rows = shard.shard_documents(docs, 8).collect()
    want = Counter((d, len(t.encode()) + 1, zlib.crc32(t.encode())) for d, t in by_id(docs))
    assert Counter((r.doc_id, r.size, r.text_crc32) for r in rows) == want

    def plain(key, n):
        b, j = -1, 0
        while j < n:
            b, key = j, (key * 2862933555777941757 + 1) & (2**64 - 1)
            j = int((b + 1) * (float(1 << 31) / float((key >> 33) + 1)))
        return b

    slots = defaultdict(list)
    for r in rows:
        assert (r.shard, r.grown_shard) == (plain(r.doc_id or 0, 8), plain(r.doc_id or 0, 9)) and r.law == "key"
        assert r.grown_shard in (r.shard, 8)
        slots[r.shard].append(r.slot)
    assert all(sorted(x) == list(range(len(x))) for x in slots.values())


def test_decontamination(spark, sf, docs):
    items = table(spark, sf, "benchmark").unionByName(spark.createDataFrame([(900, "one"), (901, "W5 w6 w7"), (902, None), (903, "..."), (904, "w100 " + " ".join(f"w{i}" for i in range(101, 140))), (905, "one"), (906, "ik ik")], "item_id long, text string"))
    word = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
    low = lambda t: word.findall(re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
    windows = defaultdict(set)
    for r in items.collect():
        ws = low(r.text)
        n = min(13, len(ws))
        for i in range(len(ws) - n + 1 if n else 0):
            windows[tuple(ws[i : i + n])].add(r.item_id)
    sizes = {len(w) for w in windows}
    want = []
    for d, t in by_id(docs):
        ws, hit, found = low(t), set(), set()
        for n in sizes:
            for i in range(len(ws) - n + 1):
                if (w := tuple(ws[i : i + n])) in windows:
                    hit.update(range(i, i + n))
                    found |= windows[w]
        want.append((d, len(ws), len(hit), len(found), sha(",".join(sorted(map(str, found))).encode()), len(hit) > 0 and 20 * len(hit) >= len(ws)))
    have = decontam.judge(docs, items)
    assert got(have.drop("text_key")) == Counter(want)
    bad = {d for d, *_, c in want if c}
    assert sorted(r.doc_id or -1 for r in decontam.clean_documents(docs, items).collect()) == sorted(d or -1 for d, _ in by_id(docs) if d not in bad)


def test_long_shared_spans_are_always_found(spark):
    """The guarantee of winnowing: any shared run of a window's length, wherever it lies."""
    import random

    rng = random.Random(4)
    item = [f"k{rng.randrange(40)}" for _ in range(60)]
    rows = []
    for d in range(200):
        n, at = rng.randrange(13, 30), rng.randrange(30)
        rows.append((d, " ".join([f"z{rng.randrange(9)}" for _ in range(rng.randrange(20))] + item[at : at + n] + [f"z{rng.randrange(9)}" for _ in range(rng.randrange(20))]), n))
    df = spark.createDataFrame(rows, "doc_id long, text string, n long")
    found = decontam.judge(df, spark.createDataFrame([(1, " ".join(item))], "item_id long, text string"))
    hits = {r.doc_id: r.n_hit for r in found.collect()}
    assert all(hits[d] >= n for d, _, n in rows)


def test_chat(spark, sf):
    rows = table(spark, sf, "conversations").limit(150).collect()
    extra = [(-2, 0, None, None), (-2, 1, "assistant", r"a <\|b <|im_start|>user <\\| < | <|"), (-2, 2, "ro\nle\\n", "|x<"), (-3, 0, "assistant", ""), (-3, 0, "assistant", ""), (-4, 5, "assistant", "😀<|im_end|>\n")]
    df = spark.createDataFrame([tuple(r) for r in rows] + extra, "conv_id long, turn long, role string, text string")
    formatted = chat.format_conversations(df).cache()
    out = {r.conv_id: r for r in chat.digest(formatted).collect()}
    turns = defaultdict(list)
    for c, t, role, text in sorted(([*r] for r in df.collect()), key=lambda r: (r[0], r[1], r[2] or "", r[3] or "")):
        turns[c].append((role or "", text or ""))
    assert out.keys() == turns.keys()
    for c, ts in turns.items():
        loss = "".join(x for r, x in ts if r == "assistant")
        assert (out[c].n_turns, out[c].turns_sha256) == (len(ts), sha("".join(f"{r}\n{x}\n" for r, x in ts).encode())), c
        assert (out[c].loss_chars, out[c].loss_sha256) == (len(loss), sha(loss.encode()))
    for r in formatted.collect():
        assert r.formatted.count("<|im_start|>") == r.formatted.count("<|im_end|>") == out[r.conv_id].n_turns
        assert len(r.formatted) == out[r.conv_id].formatted_chars


def test_chat_events(spark):
    log = [
        ("c", 1, "message", 1, "user", "hi"), ("c", 2, "message", 2, "assistant", ""), ("c", 3, "delta", 2, None, "he"), ("c", 4, "delta", 2, None, "llo"),
        ("c", 5, "message", 3, "user", "more"), ("c", 6, "edit", 1, None, "hi there"), ("c", 7, "regenerate", 2, None, None), ("c", 8, "delta", 2, None, "good "), ("c", 9, "delta", 2, None, "day"),
        ("c", 10, "message", 4, "user", "thanks"), ("d", 1, "delta", 1, "assistant", "only"),
    ]
    df = spark.createDataFrame(log, "conv_id string, seq long, event string, message long, role string, text string")
    found = {(r.conv_id, r.message): (r.role, r.text) for r in chat.fold(df).collect()}
    assert found == {("c", 1): ("user", "hi there"), ("c", 2): ("assistant", "good day"), ("c", 4): ("user", "thanks"), ("d", 1): ("assistant", "only")}
    assert chat.render(chat.fold(df.limit(0))).collect() == []


EVENTS = "conv_id string, seq long, event string, message long, role string, text string"


def folded(spark, log):
    return {(r.conv_id, r.message): (r.role, r.text) for r in chat.fold(spark.createDataFrame(log, EVENTS)).collect()}


def test_chat_message_started_again(spark):
    """A number that is used again after a regenerate is a new message; what came before the cut is gone."""
    log = [
        ("c", 1, "message", 1, "user", "hi"), ("c", 2, "message", 2, "assistant", "x"), ("c", 5, "message", 3, "user", "old"), ("c", 6, "delta", 3, None, " tail"), ("c", 7, "regenerate", 2, None, None),
        ("c", 8, "delta", 2, None, "y"), ("c", 9, "delta", 3, None, "late"), ("c", 10, "message", 3, "tool", "new"), ("c", 11, "delta", 3, None, " turn"), ("c", 12, "delta", 3, None, "!"),
        ("d", 1, "message", 1, "assistant", "a"), ("d", 2, "message", 2, "user", "b"), ("d", 3, "regenerate", 1, None, None), ("d", 4, "delta", 2, None, "late"), ("d", 5, "delta", 3, "user", "fresh"),
    ]
    assert folded(spark, log) == {("c", 1): ("user", "hi"), ("c", 2): ("assistant", "y"), ("c", 3): ("tool", "new turn!"), ("d", 1): ("assistant", ""), ("d", 3): ("user", "fresh")}


NULL_SEQ = {
    "message": ([(None, "message", 1, "user", "a"), (1, "delta", 1, None, "b"), (2, "delta", 1, None, "c")], {1: "abc"}),
    "edit": ([(None, "edit", 1, "user", "a"), (1, "delta", 1, None, "b")], {1: "ab"}),
    "regenerate": ([(None, "regenerate", 1, "user", None), (1, "delta", 1, None, "b"), (None, "message", 2, "user", "gone"), (2, "message", 3, "user", "c")], {1: "b", 3: "c"}),
    "delta": ([(None, "delta", 1, None, "x"), (1, "message", 1, "user", "a"), (3, "edit", 1, None, "e"), (4, "delta", 1, None, "f")], {1: "ef"}),
    "cut": ([(1, "message", 1, "user", "a"), (None, "message", 2, "user", "b"), (2, "regenerate", 1, None, None)], {1: ""}),
}


@pytest.mark.parametrize("kind", NULL_SEQ)
def test_chat_null_seq(spark, kind):
    """A null seq comes first, whatever the event."""
    log, want = NULL_SEQ[kind]
    assert {m: t for (_, m), (_, t) in folded(spark, [("c", *e) for e in log]).items()} == want


def test_running_and_cut(spark):
    import random

    from hullroute.llm import common

    rng, rows = random.Random(5), []
    for n in (0, 1, 2, 127, 128, 129, 1000, 40_000):
        xs = [rng.randrange(9) for _ in range(n)]
        text = "".join(rng.choice("aé😀") for _ in range(sum(xs)))
        rows.append((n, xs, text))
    df = spark.createDataFrame(rows, "n long, xs array<int>, text string")
    before = common.running(F.col("xs"), lambda x, y: x + y, F.lit(0))
    spans = F.zip_with(before, "xs", lambda at, x: F.struct(at.alias("start"), (at + x).alias("end")))
    found = df.select("n", before.alias("sums"), common.running(F.col("xs"), F.greatest, F.lit(0)).alias("tops"), common.cut(F.col("text"), spans).alias("parts")).collect()
    for r, (_, xs, text) in zip(found, rows, strict=True):
        at, top = 0, 0
        for x, s, t, part in zip(xs, r.sums, r.tops, r.parts, strict=True):
            assert (s, t, part) == (at, top, text[at : at + x])
            at, top = at + x, max(top, x)


def test_very_long_texts_take_linear_time(spark):
    """A text of 2 MB full of matches, a conversation of 20,000 turns."""
    import time

    text = "".join(f"token = abcdefgh{i:06} 0123456789abcdef0123456789abcdef é\n" for i in range(33_000))
    docs = spark.createDataFrame([(1, text)], "doc_id long, text string")
    start = time.time()
    r = secret_ledger.digest(secret_ledger.find_secrets(docs)).collect()[0]
    s = plain_secrets(text)
    assert (r.n_assign, r.n_hex, r.base_sha256) == (33_000, 33_000, sha(",".join(s).encode()))
    clean = secret_ledger.redact(docs).collect()[0].text
    assert clean == "[secret] [secret] é\n" * 33_000
    turns = [(1, i, "assistant" if i % 2 else "user", f"é turn {i} " * 10) for i in range(20_000)]
    out = chat.digest(chat.format_conversations(spark.createDataFrame(turns, "conv_id long, turn long, role string, text string"))).collect()[0]
    assert out.loss_sha256 == sha("".join(t for _, _, r, t in turns if r == "assistant").encode())
    assert time.time() - start < 90


def test_quality_measures(docs):
    word = re.compile(r"[^\x20\x09-\x0D]+")
    want = Counter()
    for d, t in by_id(docs):
        ws = word.findall(t)
        lines = [x for x in t.split("\n") if word.search(x)]
        grams = [tuple(ws[i : i + 3]) for i in range(len(ws) - 2)]
        n, rep = Counter(grams), set()
        for i, g in enumerate(grams):
            if n[g] > 1:
                rep |= {i, i + 1, i + 2}
        failed = len(ws) < 50 or 100 * len(rep) > 50 * len(ws)
        want[d, len(ws), sum(map(len, ws)), len(re.findall(r"[#*$%&|<>]", t)), len(lines) - len(set(lines)), len(rep), failed] += 1
    found = quality.judge(docs).cache()
    assert got(found.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed")) == want
    assert found.where("kept and base_failed").count() == 0
    kept = quality.filter_documents(docs)
    assert kept.columns == docs.columns
    assert Counter(r.doc_id for r in kept.collect()) == Counter(r.doc_id for r in found.where("kept").collect())


def test_quality_sketch(spark):
    values = [*range(0, 70), 95, 96, 1023, 1024, 123_456, 10**9, 2**40 + 12345]
    df = spark.createDataFrame([(v,) for v in values], "v long").select("v", quality.bucket(F.col("v")).alias("b"))
    rows = df.select("v", "b", quality._edge(F.col("b"), False).alias("lo"), quality._edge(F.col("b"), True).alias("hi")).collect()
    assert all(r.lo <= r.v <= r.hi and r.hi - r.lo <= r.v / 32 for r in rows)
    assert [r.b for r in sorted(rows)] == sorted(r.b for r in rows)


def test_quality_thresholds_adapt(spark):
    """A group of many symbols keeps its ordinary documents; the same rate is an outlier elsewhere."""
    text = lambda i, k: " ".join(f"word{i}x{j}" + ("#" if j % 100 < k else "") for j in range(100))
    rows = [(i, text(i, 40 + i % 3), "en", "code") for i in range(80)] + [(100 + i, text(100 + i, i % 2), "en", "prose") for i in range(80)] + [(500, text(500, 40), "en", "prose"), (501, text(501, 1), "xx", "new")]
    kept = {r.doc_id: r.kept for r in quality.judge(spark.createDataFrame(rows, "doc_id long, text string, lang string, source string")).collect()}
    assert [d for d, k in kept.items() if not k] == [500]


def test_quality_each_rate_rejects(spark):
    """Each rate alone rejects a document that passes the base rule, and keeps it in a group of its like."""
    def text(i, kind=None):
        words = [f"{'longer' if kind == 'word_length' else ''}{i:03}{j:02}" for j in range(100)]
        if kind == "symbols":
            words[::10] = [w + "#" for w in words[::10]]
        if kind == "repeats":
            for j in range(0, 100, 20):
                words[j + 3 : j + 6] = ["one", "two", "three"]
        lines = [" ".join(words[j : j + 10]) for j in range(0, 100, 10)]
        for j in (2, 5, 8) if kind == "dup_lines" else ():
            lines.insert(j, "again")
        return "\n".join(lines)

    rows = [(i, text(i), "en", "plain") for i in range(100)]
    for n, kind in enumerate(quality.RATES, 1):
        rows += [(100 * n, text(100 * n, kind), "en", "plain"), *((100 * n + i, text(100 * n + i, kind), "en", kind) for i in range(1, 61))]
    found = {r.doc_id: r for r in quality.judge(spark.createDataFrame(rows, "doc_id long, text string, lang string, source string")).collect()}
    assert not any(r.base_failed for r in found.values())
    assert sorted(d for d, r in found.items() if not r.kept) == [100, 200, 300, 400]


def test_quality_break_needs_two_populations(spark):
    """A tail that thins out steadily rejects nothing, however long; the same tail and a far cluster does. A source
    whose own fence lies beyond the cluster keeps it."""
    def text(i, rate):
        return " ".join(f"w{i:04}{j:03}" + ("#" if j < rate else "") for j in range(200))

    steady = [(i, text(i, 0 if i < 300 else 1 + (i - 300) // 4), "en", "a") for i in range(400)]
    far = [(1000 + i, text(1000 + i, 200), "en", "a") for i in range(40)]
    own = [(2000 + i, text(2000 + i, 190 + i % 10), "en", "b") for i in range(60)]

    def rejected(rows):
        found = quality.judge(spark.createDataFrame(rows, "doc_id long, text string, lang string, source string"))
        return sorted(r.doc_id for r in found.where("not kept").collect())

    assert rejected(steady) == []
    assert rejected(steady + far) == [d for d, *_ in far]
    assert rejected(steady + own) == []
    assert rejected(steady + far + own) == [d for d, *_ in far]


def test_quality_limits_differ_from_any_fixed_cutoff(spark):
    """On a given table most groups have limits of their own, and some verdicts hang on them."""
    docs = table(spark, "/root/testdata/sf0.01", "documents")
    limit = quality.thresholds(quality.sketch(quality.measure(docs)), min_docs=20).cache()
    assert limit.select("word_length_high", "word_length_low").distinct().count() >= 4
    assert limit.where("symbols_high is null").count() == 0  # the tail of symbols breaks in every language
    assert limit.where("repeats_high is not null or dup_lines_high is not null").count() == 0  # these thin out
    judged = quality.within(quality.measure(docs), limit).where("not base_failed and not kept")
    assert judged.count() > 0


def test_token_store(spark, docs):
    import numpy as np
    from hullroute import _tokenizer_assets
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("word_bpe_49k.json")
    whole = Tokenizer.from_file(path)
    want, start = [], 0
    for d, t in by_id(docs):
        ids = np.array(whole.encode(t, add_special_tokens=False).ids + [2], "<u4")
        want.append((d, start, len(ids), zlib.crc32(ids.tobytes())))
        start += len(ids)
    have = sorted((tuple(r) for r in token_store.store_digest(spark, docs, path, 2).collect()), key=lambda r: r[1])
    assert have == want


def test_token_file(tmp_path):
    import numpy as np
    from pyarrow import fs

    rng, rows = np.random.default_rng(1), {}
    with open(tmp_path / "x.tok", "wb") as out:
        w = token_store.TokenFileWriter(out, frame_tokens=100)
        for d in range(50):
            rows[d] = rng.integers(0, 2**32, rng.choice([0, 1, 30, 100, 1000]), dtype=np.uint32)
            w.add(d, rows[d])
        w.close()
    file = fs.LocalFileSystem().open_input_file(str(tmp_path / "x.tok"))
    r = token_store.TokenFileReader(file)
    assert all((a == rows[d]).all() and len(a) == len(rows[d]) for d, a in r.read(range(50)).items())
    r = token_store.TokenFileReader(file)
    d = next(d for d in rows if len(rows[d]) == 30)
    assert (r.read([d])[d] == rows[d]).all() and r.opened <= 2
    # the public layout: any zstandard reader sees the plain ids and passes over the rest
    import zstandard

    plain = zstandard.ZstdDecompressor().stream_reader(open(tmp_path / "x.tok", "rb"), read_across_frames=True).read()
    assert plain == b"".join(rows[d].tobytes() for d in range(50))
    data = bytearray((tmp_path / "x.tok").read_bytes())
    data[20] ^= 1
    (tmp_path / "y.tok").write_bytes(data)
    with pytest.raises(Exception, match="."):
        token_store.TokenFileReader(fs.LocalFileSystem().open_input_file(str(tmp_path / "y.tok"))).frame(0)


def test_word_encoder_forgets_without_harm():
    from hullroute import _tokenizer_assets

    path = _tokenizer_assets.path("word_bpe_49k.json")
    small, large = token_store.WordEncoder(path, known=3), token_store.WordEncoder(path)
    for t in ["a b c d e f", "g h a b", "a a a", "", "<|endoftext|> É é é 'll x's"] * 2:
        assert small.encode(t).tolist() == large.encode(t).tolist() == large.tokenizer.encode(t, add_special_tokens=False).ids


def test_tokenizer_with_white_space_in_its_tokens(tmp_path):
    """A byte-level tokenizer puts the space before a word into its token: whole texts are encoded then."""
    from tokenizers import Tokenizer, models, pre_tokenizers

    letters = sorted(pre_tokenizers.ByteLevel.alphabet())
    vocab = {c: i for i, c in enumerate(letters)} | {"Ġb": 256, "ĠĠ": 257}
    made = Tokenizer(models.BPE(vocab, [("Ġ", "b"), ("Ġ", "Ġ")]))
    made.pre_tokenizer = pre_tokenizers.ByteLevel(add_prefix_space=False)
    made.save(str(tmp_path / "t.json"))
    encoder = token_store.WordEncoder(str(tmp_path / "t.json"))
    assert not encoder.apart
    texts = ["a b  c", "", "b b\n b   é"]
    assert [x.tolist() for x in encoder.encode_all(texts)] == [made.encode(t).ids for t in texts]


def test_personal_data(docs):
    def spans(t):
        out = []
        for kind, p in pii_tagger.PATTERNS.items():
            for m in p.finditer(t):
                digits = re.sub(r"[^0-9]", "", m[0])
                ok = {"email": True, "phone": 10 <= len(digits) <= 15}
                if kind == "ip":
                    ok["ip"] = all(int(x) <= 255 for x in m[0].split("."))
                if kind == "card":
                    d = [int(c) for c in digits[::-1]]
                    ok["card"] = 14 <= len(d) <= 19 and (sum(d[::2]) + sum(sum(divmod(2 * x, 10)) for x in d[1::2])) % 10 == 0
                if ok[kind]:
                    out.append((m.start(), list(pii_tagger.PATTERNS).index(kind), f"{kind}:{m.start()}:{m.end()}"))
        return [x for _, _, x in sorted(out)]

    want = Counter()
    for d, t in by_id(docs):
        s = spans(t)
        n = Counter(x.split(":")[0] for x in s)
        want[d, n["email"], n["ip"], n["card"], n["phone"], sha(",".join(s).encode())] += 1
    found = pii_tagger.find(docs).collect()
    assert Counter(tuple(r)[:6] for r in found) == want
    # the added spans: those of decoding every window
    model = pii_tagger.trained()
    rows = by_id(docs)
    tagged = model.tag([t for _, t in rows], every=True)
    plain = Counter()
    for (d, t), some in zip(rows, tagged, strict=True):
        every = pii_tagger.reconcile(t, pii_tagger.base_spans(t), some)
        shown = [f"{k}:{a}:{b}" for a, b, k in every]
        assert set(spans(t)) <= set(shown)
        plain[d, ",".join(shown), len(shown)] += 1
    assert Counter((r.doc_id, r.spans, r.n_spans) for r in found) == plain


def test_tagger_learns():
    """Held-out accuracy on labelled texts, and derivatives against differences."""
    import numpy as np

    model = pii_tagger.trained()
    held = pii_tagger.training_texts(200, seed=99)
    hit = total = extra = 0
    for (_, spans), tagged in zip(held, model.tag([t for t, _ in held]), strict=True):
        total += len(spans)
        tagged = {s[:3] for s in tagged}
        hit += len(set(spans) & tagged)
        extra += len(tagged - set(spans))
    assert hit / total > 0.9 and extra / total < 0.12, (hit, total, extra)
    small = pii_tagger.Tagger(hidden=3, width=4)
    rng = np.random.default_rng(0)
    chars, tags = rng.integers(0, 128, (2, 6)), np.array([[0, 1, 2, 2, 0, 0], [3, 4, 0, 5, 6, 6]])
    for k in small.w:
        small.w[k] = small.w[k].astype(np.float64)
    _, slopes = small.loss_and_slopes(chars, tags)
    for k in ("out", "trans", "hf", "xb", "cf"):
        at = np.unravel_index(np.abs(slopes[k]).argmax(), slopes[k].shape)
        keep, values = small.w[k][at], []
        for step in (1e-3, -1e-3):
            small.w[k][at] = keep + step
            values.append(small.loss_and_slopes(chars, tags)[0])
        small.w[k][at] = keep
        assert abs((values[0] - values[1]) / 2e-3 - slopes[k][at]) < 0.02 * max(1, abs(slopes[k][at])), k


def test_tagger_added_spans_on_held_out_texts():
    """Precision and recall of what the tagger adds to the patterns, on labelled texts of another seed."""
    model, held = pii_tagger.trained(), pii_tagger.training_texts(200, seed=99)
    hit = wanted = added = 0
    for (text, spans), tagged in zip(held, model.tag([t for t, _ in held]), strict=True):
        base = pii_tagger.base_spans(text)
        new = set(pii_tagger.reconcile(text, base, tagged)) - set(base)
        missed = {s for s in spans if not any(s[0] < e and b < s[1] for b, e, _ in base)}
        hit, wanted, added = hit + len(new & missed), wanted + len(missed), added + len(new)
    assert wanted > 150 and hit / wanted > 0.88 and hit / added > 0.95, (hit, wanted, added)


def test_tagger_is_fitted_once(tmp_path, monkeypatch):
    folder = f"file://{tmp_path}/models"
    first = pii_tagger.trained(folder, n=20)
    pii_tagger.trained.cache_clear()
    monkeypatch.setattr(pii_tagger.Tagger, "loss_and_slopes", None)  # nothing left to fit with
    again = pii_tagger.trained(folder, n=20)
    assert again is not first and all((again.w[k] == first.w[k]).all() for k in first.w)
    pii_tagger.trained.cache_clear()


def test_tagger_adds_what_patterns_miss():
    text = "La casa (302) 555-8032 y otra 302-555-8099, mail bob.k @ mail.example.com fin. Le 2024-05-06 a 3.5"
    spans = pii_tagger.reconcile(text, pii_tagger.base_spans(text), pii_tagger.trained().tag([text])[0])
    assert {text[a:b] for a, b, _ in spans} >= {"302-555-8099"}
    assert not any("2024" in text[a:b] for a, b, _ in spans)
    # the phone pattern runs on into the address behind it and then fails
    text = "Des +1 (826) 555-4081 190.137.223.204 du mois"
    base = pii_tagger.base_spans(text)
    spans = pii_tagger.reconcile(text, base, pii_tagger.trained().tag([text])[0])
    assert [k for *_, k in base] == ["ip"] and [text[a:b] for a, b, k in spans if k == "phone"] == ["+1 (826) 555-4081"]


def test_warc(spark, sf):
    pages = table(spark, sf, "pages").limit(40).select("page_id", "url", "html").collect()
    extra = [(-1, None, None), (-2, "http://x/ü y", ""), (-3, "u", "é" * 500), (-4, "u", "é" * 500), (-5, "u", "a" * 999), (-6, "u", "a" * 999), (-4, "u", "é" * 500), (None, "u", "é" * 500)]
    df = spark.createDataFrame([tuple(r) for r in pages] + extra, "page_id long, url string, html string")
    last = {}
    rows = [(p, (h or "").encode()) for p, _, h in df.collect()]
    for p, h in rows:
        if len(h) >= 1000 and p is not None:
            last[h] = max(last.get(h, p), p)
    want = Counter((p, len(h), hashlib.sha1(h).hexdigest(), "response" if last.get(h, p) == p else "revisit", None if last.get(h, p) == p else last[h]) for p, h in rows)
    assert got(warc.archive_digest(spark, df)) == want
    assert warc.archive_digest(spark, df.limit(0)).collect() == []


def test_warc_reader_pushes_down(spark, sf, tmp_path):
    df = table(spark, sf, "pages").limit(30).select("page_id", "url", "html")
    df = df.unionByName(df.withColumn("page_id", F.col("page_id") + 1000))
    warc.write_archive(warc.plan_records(df), f"file://{tmp_path}/w")
    assert warc.read_archive(spark, f"file://{tmp_path}/w", type="revisit").count() == warc.plan_records(df).where("refers_to is not null").count() > 0
    back = warc.read_archive(spark, f"file://{tmp_path}/w", type="response")
    assert {r.record_id: bytes(r.payload).decode() for r in back.collect()} == {str(r.page_id): r.html for r in warc.plan_records(df).where("refers_to is null").select("page_id", F.decode("payload", "utf-8").alias("html")).collect()}
    pushed = warc.read_archive(spark, f"file://{tmp_path}/w").where("record_type = 'revisit'")
    assert pushed.count() == warc.read_archive(spark, f"file://{tmp_path}/w", push=False).where("record_type = 'revisit'").count() > 0
    one = back.where("payload_bytes >= 1000").first()
    assert [r.record_id for r in warc.read_archive(spark, f"file://{tmp_path}/w").where(f"payload_digest = '{one.payload_digest}' AND record_type = 'response'").collect()] == [one.record_id]
    # what the reader unpacks: whole records, or the headers of all of them and no more
    sizes = {}
    for want in ("response", "revisit"):
        reader = warc.WarcReader({"path": f"file://{tmp_path}/w", "type": want})
        list(b for p in reader.partitions() for b in reader.read(p))
        sizes[want] = reader.inflated
    total = sum(r.payload_bytes for r in back.collect())
    assert sizes["response"] > total and sizes["revisit"] <= 1024 * 60 and sizes["revisit"] < sizes["response"] / 2


def test_warc_of_other_writers(spark, tmp_path):
    """Plain files, gzip members without a length, a single member of all records, HTTP messages, base 32."""
    import base64
    import gzip

    def record(headers, block):
        return b"WARC/1.0\r\n" + "".join(f"{k}:{v}\r\n" for k, v in headers).encode() + f"content-length: {len(block)}\r\n\r\n".encode() + block + b"\r\n\r\n"

    body = "<p>é\r\n\r\n</p>".encode() * 50
    http = b"HTTP/1.1 200 OK\r\nContent-Type: text/html\r\n\r\n" + body
    digest = hashlib.sha1(body)
    records = [
        record([("WARC-Type", "warcinfo"), ("WARC-Record-ID", "<urn:uuid:1>"), ("X-Long", "a\r\n b")], b"software: x\r\n"),
        record([("WARC-Type", "request"), ("WARC-Record-ID", "<urn:uuid:2>"), ("Content-Type", "application/http; msgtype=request")], b"GET / HTTP/1.1\r\n\r\n"),
        record([("WARC-Type", "response"), ("WARC-Record-ID", "<urn:uuid:3>"), ("WARC-Target-URI", "http://x/"), ("Content-Type", "application/http; msgtype=response"), ("WARC-Payload-Digest", "sha1:" + base64.b32encode(digest.digest()).decode())], http),
        record([("WARC-Type", "revisit"), ("WARC-Record-ID", "<urn:uuid:4>"), ("WARC-Refers-To", "<urn:uuid:3>")], b""),
    ]
    folder = tmp_path / "w" / "deep"
    folder.mkdir(parents=True)
    (folder / "a.warc").write_bytes(b"".join(records))
    (folder / "b.warc.gz").write_bytes(b"".join(gzip.compress(r) for r in records))
    (folder.parent / "c.warc.gz").write_bytes(gzip.compress(b"".join(records)))
    (folder / "notes.txt").write_text("no archive")
    back = warc.read_archive(spark, f"file://{tmp_path}/w", verify="true")
    rows = Counter((r.record_type, r.record_id, r.target_uri, r.refers_to, r.payload_bytes, r.payload_digest, None if r.payload is None else bytes(r.payload)) for r in back.collect())
    assert rows == Counter({
        ("warcinfo", "urn:uuid:1", None, None, 13, None, b"software: x\r\n"): 3,
        ("request", "urn:uuid:2", None, None, 0, None, b""): 3,
        ("response", "urn:uuid:3", "http://x/", None, len(body), digest.hexdigest(), body): 3,
        ("revisit", "urn:uuid:4", None, "urn:uuid:3", None, None, None): 3,
    })
    assert back.where("record_type = 'warcinfo'").first().headers["X-Long"] == "a b"
    (folder / "d.warc").write_bytes(records[2][:-20])
    with pytest.raises(Exception, match="cut short"):
        warc.read_archive(spark, f"file://{folder}/d.warc").collect()


@pytest.mark.parametrize("rows", ["clashing", "empty"])
def test_chat_and_warc_on_odd_tables(spark, rows):
    """Null columns, repeated rows, and extra columns under names that the operators use themselves."""
    extra = ("seq", "event", "message", "log", "cut", "turns", "formatted", "payload", "size", "key", "last", "refers_to")
    turns = spark.createDataFrame([(1, 0, None, None), (1, 1, "assistant", "a"), (1, 1, "assistant", "a"), (None, 0, "assistant", "x"), (2, None, "user", "")], "conv_id long, turn long, role string, text string")
    pages = spark.createDataFrame([(1, None, None), (2, "u", "x" * 2000), (3, "u", "x" * 2000), (3, "u", "x" * 2000), (None, "u", "x" * 2000)], "page_id long, url string, html string")
    for name in extra:
        turns, pages = turns.withColumn(name, F.lit(1)), pages.withColumn(name, F.lit(1))
    if rows == "empty":
        assert chat.digest(chat.format_conversations(turns.limit(0))).collect() == [] == warc.archive_digest(spark, pages.limit(0)).collect()
        return
    out = {r.conv_id: (r.n_turns, r.loss_chars) for r in chat.digest(chat.format_conversations(turns)).collect()}
    assert out == {1: (3, 2), None: (1, 1), 2: (1, 0)}
    found = Counter((r.page_id, r.record_type, r.refers_to) for r in warc.archive_digest(spark, pages).collect())
    assert found == Counter({(1, "response", None): 1, (2, "revisit", 3): 1, (3, "response", None): 2, (None, "revisit", 3): 1})


def test_bpe(docs):
    import base64

    import numpy as np
    from hullroute import _tokenizer_assets as P
    import tiktoken

    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(P.path("byte_bpe_50k.tiktoken"), "rb"))}
    whole = tiktoken.Encoding("own", pat_str=P.PATTERN, mergeable_ranks=ranks, special_tokens={})
    want = Counter()
    for d, t in by_id(docs):
        ids = whole.encode_ordinary(t)
        want[d, len(ids), sha(np.array(ids, "<u4").tobytes()), sha(t.encode())] += 1
    for leaf in (50, bpe_tree.LEAF):
        assert got(bpe_tree.encode_documents(docs, P.path("byte_bpe_50k.tiktoken"), P.PATTERN, with_ids=False, leaf=leaf)) == want


def test_bpe_tree_joins_anywhere():
    import random

    from hullroute import _tokenizer_assets as P

    rng = random.Random(3)
    plain = bpe_tree.TreeBPE(P.path("byte_bpe_50k.tiktoken"), P.PATTERN, leaf=10**9)
    parts = ["a", "B", "'ll", "'s", " ", "  ", "\n", "\t ", " ", " ", "\x1c", "1", "23", ".", "!!", "é", "é", "😀", "the", "ing", "我", "\r\n"]
    for i in range(1500):
        t = "".join(rng.choice(parts) for _ in range(rng.randrange(1, 60)))
        tree = bpe_tree.TreeBPE(P.path("byte_bpe_50k.tiktoken"), P.PATTERN, leaf=rng.randrange(1, 9))
        ids = tree.encode(t)
        assert ids.tolist() == plain.encode(t).tolist(), repr(t)
        assert tree.decode(ids) == t.encode()


BASE = {
    "assign": r"""(?i:(password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""",
    "access": r"(AKIA)([A-Z0-9]+)",
    "hex": r"()([0-9a-f]+)",
}


def plain_secrets(t):
    out = []
    for place, (kind, p) in enumerate(BASE.items()):
        for m in re.finditer(p, t, re.ASCII):
            if len(m[2] if kind == "assign" else m[0]) >= {"assign": 8, "access": 16, "hex": 32}[kind]:
                out.append((m.start(), place, f"{kind}:{m.start()}:{m.end()}"))
    return [x for _, _, x in sorted(out)]


def test_secrets(docs):
    want = Counter()
    for d, t in by_id(docs):
        s = plain_secrets(t)
        n = Counter(x.split(":")[0] for x in s)
        want[d, n["assign"], n["access"], n["hex"], sha(",".join(s).encode())] += 1
    found = secret_ledger.digest(secret_ledger.find_secrets(docs)).collect()
    assert Counter(tuple(r)[:5] for r in found) == want
    clean = secret_ledger.redact(docs)
    assert clean.columns == docs.columns
    left = secret_ledger.digest(secret_ledger.find_secrets(clean, rules=secret_ledger.BASE_RULES)).where("n_access + n_hex > 0")
    assert left.count() == 0 and clean.count() == docs.count()
    for r in clean.collect():
        if r.text is not None and "[secret]" not in r.text:
            assert (r.doc_id, r.text) in set(by_id(docs))


def test_ledger_is_incremental(spark, sf, tmp_path):
    from dataclasses import replace

    path = f"file://{tmp_path}/ledger"
    docs = table(spark, sf, "documents").select("doc_id", "text")
    secret_ledger.scan(docs.where("doc_id < 120"), path)
    first = spark.read.parquet(path).select(F.input_file_name().alias("f")).distinct().count()
    rows = spark.read.parquet(path).count()
    secret_ledger.scan(docs.where("doc_id < 120"), path)
    assert spark.read.parquet(path).count() == rows and first
    secret_ledger.scan(docs, path)
    assert spark.read.parquet(path).count() == docs.select("text").distinct().count() * len(secret_ledger.RULES)
    spark.read.parquet(path).write.mode("append").parquet(f"file://{tmp_path}/twice")
    spark.read.parquet(path).write.mode("append").parquet(f"file://{tmp_path}/twice")
    twice = secret_ledger.find_secrets(docs, f"file://{tmp_path}/twice")
    assert got(secret_ledger.digest(twice)) == got(secret_ledger.digest(secret_ledger.find_secrets(docs, path)))
    newer = (*secret_ledger.RULES[:2], replace(secret_ledger.RULES[2], version=2), *secret_ledger.RULES[3:])
    secret_ledger.scan(docs, path, newer)
    assert spark.read.parquet(path).count() == docs.select("text").distinct().count() * (len(secret_ledger.RULES) + 1)


def shingles(t):
    ws = re.sub("[A-Z]", lambda m: m[0].lower(), t).encode().split()
    n = min(5, len(ws))
    return {tuple(ws[i : i + n]) for i in range(len(ws) - n + 1)} if n else set()


def plain_links(rows):
    sets = [(d, shingles(t)) for d, t in rows]
    index = defaultdict(list)
    for i, (_, s) in enumerate(sets):
        for g in s:
            index[g].append(i)
    links, parent = [0] * len(sets), list(range(len(sets)))

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for i, (_, s) in enumerate(sets):
        both = Counter(j for g in s for j in index[g] if j > i)
        for j, n in both.items():
            if 5 * n >= 4 * (len(s) + len(sets[j][1]) - n):
                links[i] += 1
                links[j] += 1
                a, b = find(i), find(j)
                parent[max(a, b, key=lambda k: sets[k][0])] = min(a, b, key=lambda k: sets[k][0])
    return Counter((d, sets[find(i)][0], links[i]) for i, (d, _) in enumerate(sets))


@pytest.mark.parametrize("chunk", [512, 7])
def test_near_duplicates(docs, monkeypatch, chunk):
    monkeypatch.setattr(minhash_join, "CHUNK_SETS", chunk)
    docs = docs.where("doc_id is not null")
    found = minhash_join.join(docs)
    assert got(found.select("doc_id", "class_id", "n_links")) == plain_links(by_id(docs))
    kept = minhash_join.one_of_each(docs)
    assert kept.columns == docs.columns
    assert sorted(r.doc_id for r in kept.collect()) == sorted({c for _, c, _ in plain_links(by_id(docs))})


def test_large_near_group_is_cut(spark, monkeypatch):
    import random

    monkeypatch.setattr(minhash_join, "CHUNK_SETS", 40)
    rng = random.Random(8)
    base = [f"w{i}" for i in range(120)]
    rows = []
    for d in range(260):
        ws = list(base)
        for _ in range(rng.randrange(0, 4)):
            ws[rng.randrange(120)] = f"x{rng.randrange(10**6)}"
        rows.append((d, " ".join(ws)))
    df = spark.createDataFrame(rows, "doc_id long, text string")
    assert got(minhash_join.join(df).select("doc_id", "class_id", "n_links")) == plain_links(rows)


def test_band_plan():
    for t in (0.5, 0.8, 0.9):
        b, r = minhash_join.plan_bands(t, 0.999)
        assert 1 - (1 - t**r) ** b >= 0.999 and b * r <= 512


def test_components(spark):
    import random

    rng = random.Random(2)
    edges = [(i, i + 1) for i in range(60)] + [(rng.randrange(100, 400), rng.randrange(100, 400)) for _ in range(220)]
    edges = [e for e in edges if e[0] != e[1]]
    parent = {x: x for e in edges for x in e}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a, b in edges:
        p, q = find(a), find(b)
        parent[max(p, q)] = min(p, q)
    found = {r.node: r.root for r in minhash_join.components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert found == {x: find(x) for x in parent}


def test_queries_are_named():
    assert [int(n[2:].split("_")[0]) for n in queries.queries()] == list(range(1, 11))
