"""Personal data by fixed patterns and a character-level bidirectional LSTM with CRF transitions, in numpy.

The tagger is trained from labelled spans (``training_texts`` makes them from templates with a fixed seed; any
labelled texts will do). Texts are read in overlapping windows; each window is decoded by Viterbi, a window
speaks only for its middle part, and spans of neighbouring windows that touch are reconciled over the whole
text. Every kind needs a digit or an at sign, so decoding begins at windows that hold one and goes on to the
neighbours of a span that reaches a window's edge: the result is that of decoding every window.

Base spans always stay. A tagged span is added if it overlaps none of them, the CRF's mean posterior of its tags
is at least ``CONFIDENCE``, and it can be what it is called: a card passes Luhn's check, an address has four parts
of at most 255, a phone 7 to 15 digits, an email text on either side of its at sign. No pattern decides.

Nulls and edge cases: a null text is empty (no findings); texts of any length are read in windows of fixed
size; repeated rows get equal findings; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import hashlib
import io
import re
import uuid
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .common import open_fs, shared_dir

#: The kinds in their order and their patterns.
KINDS = ("email", "ip", "card", "phone")
PATTERNS = {
    "email": re.compile(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+"),
    "ip": re.compile(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)"),
    "card": re.compile(r"[0-9]([\x20-]?[0-9])+"),
    "phone": re.compile(r"\+[0-9][\x20().0-9-]+[0-9]"),
}
_TRIGGER = re.compile(r"[0-9@]+")
_DIGITS = re.compile(r"[^0-9]+")


def luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        total += d if i % 2 == 0 else (2 * d - 9 if d > 4 else 2 * d)
    return total % 10 == 0


def valid(kind: str, text: str) -> bool:
    digits = _DIGITS.sub("", text)
    if kind == "ip":
        return all(len(x.lstrip("0")) < 4 and int(x.lstrip("0") or "0") <= 255 for x in text.split("."))
    if kind == "card":
        return 14 <= len(digits) <= 19 and luhn(digits)
    return kind == "email" or 10 <= len(digits) <= 15


_DOMAIN = re.compile(r"[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+")
_IP = re.compile(r"(?<![0-9])[0-9]++(\.[0-9]++)(\.[0-9]++)(\.[0-9]++)")


def matches(kind: str, text: str) -> Iterator[tuple[int, int]]:
    """Leftmost non-overlapping matches of the kind's pattern, in time linear in the text's length: an address is
    grown from its at sign, and a match of the ip pattern can only begin at the first digit of a run."""
    if kind == "email":
        done, at = 0, text.find("@")
        while at >= 0:
            start = at
            while start > done and (c := text[start - 1]) < "\x80" and (c.isalnum() or c in "._%+-"):
                start -= 1
            if start < at and (m := _DOMAIN.match(text, at + 1)):
                yield start, (done := m.end())
            else:
                done = at + 1
            at = text.find("@", done)
    else:
        yield from (m.span() for m in (_IP if kind == "ip" else PATTERNS[kind]).finditer(text))


def base_spans(text: str) -> list[tuple[int, int, str]]:
    """(start, end, kind) by the fixed patterns, sorted by start and kind."""
    found = []
    if _TRIGGER.search(text):
        for kind in KINDS:
            if kind == "email" and "@" not in text or kind == "phone" and "+" not in text:
                continue
            found += [(a, b, kind) for a, b in matches(kind, text) if valid(kind, text[a:b])]
    return sorted(found, key=lambda x: (x[0], KINDS.index(x[2])))


# --- labelled texts ---------------------------------------------------------------------------------------------


def training_texts(n: int = 1500, seed: int = 11) -> list[tuple[str, list[tuple[int, int, str]]]]:
    """Short texts with labelled spans, of which some are written as the fixed patterns don't know them."""
    rng = np.random.default_rng(seed)
    letters = "abcdefghijklmnopqrstuvwxyzéüñô"
    word = lambda lo=2, hi=9: "".join(rng.choice(list(letters), rng.integers(lo, hi)))
    plain = lambda lo=2, hi=9: "".join(rng.choice(list(letters[:26]), rng.integers(lo, hi)))
    num = lambda k: "".join(map(str, rng.integers(0, 10, k)))
    pick = lambda *x: x[rng.integers(len(x))]

    def card() -> str:
        d = pick("4", "5", "37", "6011")
        d += num(15 - len(d))
        d += next(c for c in "0123456789" if luhn(d + c))
        return pick(d, *(x.join((d[:4], d[4:8], d[8:12], d[12:])) for x in (" ", "-", ".", "/", "_")))

    def email() -> str:
        name = f"{plain()}{pick('', '.', '_')}{pick(plain(1, 5), num(2))}"
        host = f"{plain()}{pick('', num(1))}"
        return pick("{0}@{1}.{2}", "{0}@{1}.{2}", "{0} @ {1}.{2}", "{0}@{1} . {2}", "{0}[@]{1}.{2}", "{0}(@){1}[.]{2}").format(name, host, pick("com", "org", "example.com", "net", "de"))

    def ip() -> str:
        return pick(".", ".", ".", "[.]", " . ", "(.)").join(str(rng.integers(1, 255)) for _ in range(4))

    def phone() -> str:
        shape = pick("+1 ({0}) {1}-{2}", "({0}) {1}-{2}", "{0}-{1}-{2}", "+49 {0} {1}{2}", "+33.{0}.{1}.{2}", "0{0}/{1}{2}", "{0}.{1}.{2}", "00{0} {1} {2}", "+1/{0}/{1}{2}")
        return shape.format(num(3), num(3), num(4))

    make = {"email": email, "ip": ip, "card": card, "phone": phone}
    # look-alikes that are none of the kinds
    other = (lambda: f"{num(1)}.", lambda: num(rng.integers(1, 6)), lambda: f"{rng.integers(1900, 2030)}-{num(2)}-{num(2)}", lambda: f"{num(1)}.{num(1)}.{num(1)}", lambda: f"{num(2)}:{num(2)}", lambda: "".join(rng.choice(list("0123456789abcdef"), pick(18, 32, 40))), lambda: f"AKIA{plain(8, 16).upper()}{num(2)}", lambda: f"@{plain()}", lambda: f"${num(2)},{num(3)}.{num(2)}", lambda: f"{num(1)}.{num(1)}.")
    out = []
    for _ in range(n):
        text, spans = "", []
        for _ in range(rng.integers(8, 16)):
            what = rng.random()
            if what < 0.15:
                kind = pick(*KINDS)
                x = make[kind]()
                spans.append((len(text), len(text) + len(x), kind))
            else:
                x = other[rng.integers(len(other))]() if what < 0.3 else word() + pick("", "", "", ".", ",")
            text += x + pick(" ", " ", " ", "\n", ", ")
        out.append((text, spans))
    return out


# --- the model --------------------------------------------------------------------------------------------------

#: Characters by class: digits share one id, so do letters of other scripts; the rest of ASCII has ids of its own.
N_CHARS = 132
TAGS = ("O", *(f"{p}-{k}" for k in KINDS for p in "BI"))


def encode_chars(text: str) -> np.ndarray:
    x = np.frombuffer(text.encode("utf-32-le"), np.uint32).astype(np.int64)
    out = np.where(x < 128, x, 128)
    out[(x >= 48) & (x <= 57)] = 129
    out[(x >= 65) & (x <= 90)] += 32
    return out


class Tagger:
    """Embedding, an LSTM in each direction, a linear layer to tag scores, CRF transitions."""

    def __init__(self, hidden: int = 24, width: int = 12, seed: int = 5):
        rng = np.random.default_rng(seed)
        k = len(TAGS)
        draw = lambda *s: (rng.standard_normal(s) * (1 / np.sqrt(s[0]))).astype(np.float32)
        self.hidden = hidden
        self.w = {"emb": draw(N_CHARS, width) * 3, "out": draw(2 * hidden, k), "bias": np.zeros(k, np.float32), "trans": np.zeros((k, k), np.float32), "first": np.zeros(k, np.float32)}
        for d in "fb":
            self.w |= {f"x{d}": draw(width, 4 * hidden), f"h{d}": draw(hidden, 4 * hidden), f"c{d}": np.concatenate([np.ones(hidden), np.zeros(3 * hidden)]).astype(np.float32)}
        # a span goes on only from a tag of its own kind
        self.ban = np.zeros((k, k), np.float32)
        for a, x in enumerate(TAGS):
            for b, y in enumerate(TAGS):
                if y[0] == "I" and x[1:] != y[1:]:
                    self.ban[a, b] = -1e4
        self.ban_first = np.array([-1e4 if y[0] == "I" else 0 for y in TAGS], np.float32)

    def _run(self, x: np.ndarray, d: str, keep: list | None = None) -> np.ndarray:
        """Hidden states, steps first; x: steps, batch, width."""
        steps, batch, _ = x.shape
        h = c = np.zeros((batch, self.hidden), np.float32)
        out, n = np.empty((steps, batch, self.hidden), np.float32), self.hidden
        inner = x @ self.w[f"x{d}"] + self.w[f"c{d}"]
        for t in range(steps) if d == "f" else range(steps - 1, -1, -1):
            z = inner[t] + h @ self.w[f"h{d}"]
            s = 1 / (1 + np.exp(-z[:, : 3 * n]))
            g = np.tanh(z[:, 3 * n :])
            before, h0 = c, h
            c = s[:, :n] * c + s[:, n : 2 * n] * g
            y = np.tanh(c)
            h = s[:, 2 * n :] * y
            out[t] = h
            if keep is not None:
                keep.append((t, s, g, before, h0, y))
        return out

    def scores(self, chars: np.ndarray, keep: dict | None = None) -> np.ndarray:
        """Tag scores, steps first; chars: batch, steps."""
        x = self.w["emb"][chars.T]
        tapes = {"f": [], "b": []} if keep is not None else {"f": None, "b": None}
        h = np.concatenate([self._run(x, d, tapes[d]) for d in "fb"], axis=2)
        if keep is not None:
            keep |= {"x": x, "h": h, "tapes": tapes}
        return h @ self.w["out"] + self.w["bias"]

    def _moves(self) -> tuple[np.ndarray, np.ndarray]:
        return self.w["trans"] + self.ban, self.w["first"] + self.ban_first

    def _chain(self, e: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """Forward and backward probabilities of the tags, each step's scaled to a sum of 1; what goes from a step's
        tags to the one before; the log of the whole sum of paths."""
        move, first = (np.exp(x.astype(np.float64)) for x in self._moves())
        top = e.max(2, keepdims=True)
        own = np.exp(e.astype(np.float64) - top)
        a, b, back = np.empty_like(own), np.ones_like(own), np.empty_like(own)
        norm = np.empty(own.shape[:2])
        for t in range(len(e)):
            a[t] = (first if t == 0 else a[t - 1] @ move) * own[t]
            norm[t] = a[t].sum(1)
            a[t] /= norm[t][:, None]
        for t in range(len(e) - 1, -1, -1):
            back[t] = own[t] * b[t] / norm[t][:, None]
            if t:
                b[t - 1] = back[t] @ move.T
        return a, b, back, np.log(norm).sum(0) + top[:, :, 0].sum(0)

    def posteriors(self, e: np.ndarray) -> np.ndarray:
        """Probability of each tag at each step given all scores ``e``: steps, batch, tags."""
        a, b, _, _ = self._chain(e)
        return a * b

    def decode(self, chars: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Best tag paths and the posteriors of their tags (1 in paths without a span): batch, steps."""
        e, (move, first) = self.scores(chars), self._moves()
        steps, batch, k = e.shape
        best, back = e[0] + first, np.empty((steps, batch, k), np.int8)
        for t in range(1, steps):
            every = best[:, :, None] + move
            back[t] = every.argmax(1)
            best = every.max(1) + e[t]
        path = np.empty((batch, steps), np.int8)
        path[:, -1] = best.argmax(1)
        for t in range(steps - 1, 0, -1):
            path[:, t - 1] = back[t][np.arange(batch), path[:, t]]
        sure = np.ones(path.shape, np.float32)
        if len(some := np.flatnonzero(path.any(1))):
            p = self.posteriors(e[:, some])
            sure[some] = np.take_along_axis(p, path[some].T[:, :, None].astype(np.int64), 2)[:, :, 0].T
        return path, sure

    def loss_and_slopes(self, chars: np.ndarray, tags: np.ndarray) -> tuple[float, dict[str, np.ndarray]]:
        """Mean negative log likelihood of the tag paths and its derivatives."""
        keep: dict = {}
        e = self.scores(chars, keep).astype(np.float64)
        move, first = (x.astype(np.float64) for x in self._moves())
        steps, batch, k = e.shape
        a, b, back, total = self._chain(e)
        de = a * b
        y, rows = tags.T, np.arange(batch)
        gold = (first[y[0]] + e[0][rows, y[0]]).sum() + (move[y[:-1], y[1:]] + np.take_along_axis(e[1:], y[1:, :, None], 2)[:, :, 0]).sum()
        met = np.exp(move) * (a[:-1].reshape(-1, k).T @ back[1:].reshape(-1, k))
        met -= np.bincount((y[:-1] * k + y[1:]).ravel(), minlength=k * k).reshape(k, k)
        slopes = {"first": de[0].sum(0) - np.bincount(y[0], minlength=k), "trans": met}
        de[np.arange(steps)[:, None], rows, y] -= 1
        de = (de / batch).astype(np.float32)
        slopes = {n: (v / batch).astype(np.float32) for n, v in slopes.items()}
        slopes |= {"bias": de.sum((0, 1)), "out": np.tensordot(keep["h"], de, ([0, 1], [0, 1]))}
        dh, n, dx = de @ self.w["out"].T, self.hidden, np.zeros_like(keep["x"])
        for i, d in enumerate("fb"):
            wh = self.w[f"h{d}"]
            dz, up, dc = np.zeros((steps, batch, 4 * n), np.float32), np.zeros((batch, n), np.float32), np.zeros((batch, n), np.float32)
            gh = np.zeros_like(wh)
            for t, s, g, before, h0, y2 in reversed(keep["tapes"][d]):
                up = up + dh[t][:, i * n : (i + 1) * n]
                f, put, o = s[:, :n], s[:, n : 2 * n], s[:, 2 * n :]
                dc = dc + up * o * (1 - y2 * y2)
                dz[t] = np.concatenate([dc * before * f * (1 - f), dc * g * put * (1 - put), up * y2 * o * (1 - o), dc * put * (1 - g * g)], axis=1)
                gh += h0.T @ dz[t]
                up, dc = dz[t] @ wh.T, dc * f
            slopes |= {f"h{d}": gh, f"c{d}": dz.sum((0, 1)), f"x{d}": np.tensordot(keep["x"], dz, ([0, 1], [0, 1]))}
            dx += dz @ self.w[f"x{d}"].T
        ids, flat = chars.T.ravel(), dx.reshape(-1, dx.shape[2])
        slopes["emb"] = np.stack([np.bincount(ids, flat[:, i], N_CHARS) for i in range(flat.shape[1])], 1).astype(np.float32)
        return float((total.sum() - gold) / batch), slopes

    def fit(self, texts: list[tuple[str, list[tuple[int, int, str]]]], steps: int = 96, rounds: int = 9, batch: int = 48, rate: float = 0.03, seed: int = 3) -> list[float]:
        """Adam over windows of the labelled texts; returns the mean loss of each round."""
        chars, tags = [], []
        for text, spans in texts:
            x, y = encode_chars(text), np.zeros(len(text), np.int64)
            for a, b, kind in spans:
                y[a], y[a + 1 : b] = TAGS.index(f"B-{kind}"), TAGS.index(f"I-{kind}")
            for at in range(0, max(1, len(x) - steps // 2), steps // 2):
                p, q = np.full(steps, 130), np.zeros(steps, np.int64)
                p[: len(x) - at], q[: len(x) - at] = x[at : at + steps], y[at : at + steps]
                if TAGS[q[0]][0] == "I":  # begins within a span
                    stop = next((i for i, v in enumerate(q) if v != q[0]), steps)
                    q[:stop] = 0
                    p[:stop] = 130
                chars.append(p)
                tags.append(q)
        chars, tags, rng, curve = np.array(chars), np.array(tags), np.random.default_rng(seed), []
        one, two, step = {}, {}, 0
        for r in range(rounds):
            order, sums = rng.permutation(len(chars)), []
            for at in range(0, len(order), batch):
                i = order[at : at + batch]
                loss, slopes = self.loss_and_slopes(chars[i], tags[i])
                step += 1
                norm = np.sqrt(sum(float((g * g).sum()) for g in slopes.values()))
                for k, g in slopes.items():
                    g = g * min(1, 5 / max(norm, 1e-9))
                    one[k] = 0.9 * one.get(k, 0) + 0.1 * g
                    two[k] = 0.99 * two.get(k, 0) + 0.01 * g * g
                    self.w[k] -= (rate * (0.6**r) * (one[k] / (1 - 0.9**step)) / (np.sqrt(two[k] / (1 - 0.99**step)) + 1e-8)).astype(np.float32)
                sums.append(loss)
            curve.append(float(np.mean(sums)))
        return curve

    # --- whole texts --------------------------------------------------------------------------------------------

    def tag(self, texts: list[str], window: int = 96, batch: int = 512, every: bool = False) -> list[list[tuple[int, int, str, float]]]:
        """Raw tagged spans of each text with their mean posterior. Windows start every half window and speak for
        their middle half; ``every`` decodes all of them."""
        half, quarter = window // 2, window // 4
        coded = [encode_chars(x) if every or _TRIGGER.search(x) else None for x in texts]
        spoken: list[dict[int, tuple[np.ndarray, np.ndarray]]] = [{} for _ in texts]
        wanted = []
        for i, x in enumerate(texts):
            if coded[i] is None:
                continue
            last = (len(x) - 1) // half
            spots = set(range(last + 1)) if every else set()
            for m in _TRIGGER.finditer(x) if not every else ():
                spots.update(range(m.start() // half, min((m.end() - 1) // half, last) + 1))
            wanted += [(i, s) for s in sorted(spots)]
        while wanted:
            for at in range(0, len(wanted), batch):
                some = wanted[at : at + batch]
                block = np.full((len(some), window), 130)
                for r, (i, s) in enumerate(some):
                    a = s * half - quarter
                    lo, hi = max(0, a), min(len(texts[i]), a + window)
                    block[r, lo - a : hi - a] = coded[i][lo:hi]
                paths, sure = self.decode(block)
                for (i, s), path, p in zip(some, paths, sure, strict=True):
                    spoken[i][s] = path[quarter : quarter + half], p[quarter : quarter + half]
            done, wanted = wanted, []
            for i, s in done:  # a span that reaches the edge of its window goes on in the next one
                path = spoken[i][s][0]
                for tagged, near in ((path[0], s - 1), (path[-1], s + 1)):
                    if tagged and near not in spoken[i] and 0 <= near <= (len(texts[i]) - 1) // half:
                        wanted.append((i, near))
            wanted = sorted(set(wanted))
        return [_spans(parts, len(x), half) for parts, x in zip(spoken, texts, strict=True)]


def _spans(parts: dict[int, tuple[np.ndarray, np.ndarray]], size: int, half: int) -> list[tuple[int, int, str, float]]:
    """Spans over the middle parts of windows; where two windows meet, tags of one kind are one span."""
    spans: list[list] = []
    for s, (path, sure) in sorted(parts.items()):
        for p in np.flatnonzero(path):
            where, name = s * half + int(p), TAGS[path[p]]
            if where >= size:
                break
            if spans and (name[0] == "I" or p == 0) and spans[-1][1] == where and spans[-1][2] == name[2:]:
                spans[-1][1] = where + 1
                spans[-1][3] += float(sure[p])
            else:
                spans.append([where, where + 1, name[2:], float(sure[p])])
    return [(a, b, kind, total / (b - a)) for a, b, kind, total in spans]


#: Least mean posterior of an added span.
CONFIDENCE = 0.9
_AROUND = " .,;:\n\t"


def plausible(kind: str, text: str) -> bool:
    """Whether a text can be of its kind, however it is written."""
    numbers = re.findall("[0-9]+", text)
    digits = "".join(numbers)
    if kind == "email":
        name, _, host = text.partition("@")
        return any(c.isalnum() for c in name) and any(c.isalnum() for c in host)
    if kind == "ip":
        return len(numbers) == 4 and all(int(x) <= 255 for x in numbers)
    return luhn(digits) and 13 <= len(digits) <= 19 if kind == "card" else 7 <= len(digits) <= 15


def reconcile(text: str, base: list[tuple[int, int, str]], tagged: list[tuple[int, int, str, float]]) -> list[tuple[int, int, str]]:
    """Base spans and those tagged spans that overlap none, are sure enough and plausible; sorted."""
    out = list(base)
    for a, b, kind, sure in tagged:
        while a < b and text[b - 1] in _AROUND:
            b -= 1
        while a < b and text[a] in _AROUND:
            a += 1
        if a == b or sure < CONFIDENCE or any(a < y and x < b for x, y, _ in out):
            continue
        if _TRIGGER.search(text, a, b) and plausible(kind, text[a:b]):
            out.append((a, b, kind))
    return sorted(out, key=lambda x: (x[0], KINDS.index(x[2])))


@lru_cache(maxsize=2)
def trained(folder: str | None = None, seed: int = 11, n: int = 1500) -> Tagger:
    """The tagger fitted to ``n`` labelled texts: a bounded, documented sample. With a ``folder``, the weights are
    stored there under a digest of texts and settings, and a later session reads them."""
    model, texts = Tagger(), training_texts(n, seed)
    if folder is None:
        model.fit(texts)
        return model
    name = hashlib.sha256(repr((texts, sorted((k, v.shape) for k, v in model.w.items()), Tagger.fit.__defaults__)).encode()).hexdigest()[:32]
    fs, base = open_fs(folder)
    path = f"{base}/tagger-{name}.npz"
    if fs.get_file_info(path).is_file:
        with fs.open_input_file(path) as f, np.load(io.BytesIO(f.read())) as stored:
            model.w = {k: stored[k] for k in stored.files}
        return model
    model.fit(texts)
    out = io.BytesIO()
    np.savez(out, **model.w)
    fs.create_dir(base, recursive=True)
    part = f"{base}/.{uuid.uuid4().hex}"
    with fs.open_output_stream(part) as f:
        f.write(out.getvalue())
    fs.move(part, path)
    return model


def find(docs: DataFrame, model: Tagger | None = None) -> DataFrame:
    """doc_id, n_<kind> and base_sha256 of the base spans, spans (all), n_spans of each document; no shuffle."""
    if model is None:  # an empty table needs no fitting
        model = Tagger() if docs.isEmpty() else trained(shared_dir(docs.sparkSession))
    weights = model

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = ("n_email", "n_ip", "n_card", "n_phone")
        for whole in batches:
            for at in range(0, whole.num_rows, 500):
                b = whole.slice(at, 500)
                texts = [t or "" for t in b.column("text").to_pylist()]
                tagged = weights.tag(texts)
                counts, shas, shown, sizes = [], [], [], []
                for text, tags in zip(texts, tagged, strict=True):
                    base = base_spans(text)
                    every = reconcile(text, base, tags) if tags else base
                    counts.append([sum(k == kind for _, _, k in base) for kind in KINDS])
                    shas.append(hashlib.sha256(",".join(f"{k}:{s}:{e}" for s, e, k in base).encode()).hexdigest())
                    shown.append(",".join(f"{k}:{s}:{e}" for s, e, k in every))
                    sizes.append(len(every))
                n = np.array(counts, np.int64).reshape(-1, 4)
                columns = [b.column("doc_id"), *(pa.array(n[:, i]) for i in range(4)), pa.array(shas, pa.string()), pa.array(shown, pa.string()), pa.array(sizes, pa.int64())]
                yield pa.RecordBatch.from_arrays(columns, ["doc_id", *names, "base_sha256", "spans", "n_spans"])

    kind = docs.schema["doc_id"].dataType.simpleString()
    return docs.select("doc_id", "text").mapInArrow(run, f"doc_id {kind}, n_email long, n_ip long, n_card long, n_phone long, base_sha256 string, spans string, n_spans long")
