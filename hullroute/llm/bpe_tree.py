"""Byte-level BPE of whole texts by a tree reduction, and decoding up the same tree.

A text is halved until a part is at most ``leaf`` characters; a leaf is encoded by the tiktoken library. Two
neighbours join by re-encoding a window around their seam. Why tokens outside that window are final: every
alternative of the splitting pattern that begins with something else than white space contains none, and the
ones that begin with white space either take nothing but white space or one leading space. So no match ever
contains a non-space followed by a space, each such place starts a match whatever stands around it, and
merges never cross matches. The window grows until it runs from such a place in the left part to one in the
right part (or to the part's end). Joining is associative, with the empty text as its neutral element.

Nulls and edge cases: a null text is an empty one (no tokens); repeated rows are each encoded; an empty table
gives an empty result; other columns are ignored by ``encode_documents``.
"""

from __future__ import annotations

import base64
import hashlib
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

LEAF = 8192
_BREAKS = (" ", "\n")


@lru_cache(maxsize=4)
def _library(path: str, pattern: str):
    import tiktoken

    with open(path, "rb") as f:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
    sizes = np.zeros(max(ranks.values()) + 1, np.int64)
    for k, v in ranks.items():
        sizes[v] = len(k)
    return tiktoken.Encoding("own", pat_str=pattern, mergeable_ranks=ranks, special_tokens={}), sizes


def _is_break(text: str, p: int) -> bool:
    return text[p] in _BREAKS and not text[p - 1].isspace()


class TreeBPE:
    """Encoder and decoder; ``leaf`` is the largest part (in characters) that is encoded in one call."""

    def __init__(self, path: str, pattern: str, leaf: int = LEAF):
        self.library, self.sizes = _library(path, pattern)
        self.leaf = max(1, leaf)

    def encode(self, text: str) -> np.ndarray:
        return self._encode(text, 0, len(text))

    def _plain(self, text: str) -> np.ndarray:
        return np.array(self.library.encode_ordinary(text), np.uint32)

    def _encode(self, text: str, a: int, b: int) -> np.ndarray:
        if b - a <= self.leaf:
            return self._plain(text[a:b])
        mid = (a + b) // 2
        return self.join(text, a, mid, b, self._encode(text, a, mid), self._encode(text, mid, b))

    def join(self, text: str, a: int, mid: int, b: int, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        """Tokens of text[a:b] from those of text[a:mid] and text[mid:b]."""
        if a == mid or mid == b:
            return right if a == mid else left
        if _is_break(text, mid):
            return np.concatenate([left, right])
        low, high, reach = a, b, 32
        while mid - reach > a:
            if (p := next((p for p in range(mid - 1, mid - reach, -1) if _is_break(text, p)), None)) is not None:
                low = p
                break
            reach *= 2
        reach = 32
        while mid + reach < b:
            if (p := next((p for p in range(mid + 1, mid + reach) if not text[p - 1].isspace() and _is_break(text, p)), None)) is not None:
                high = p
                break
            reach *= 2
        before, after = self._cut(left[::-1], text[low:mid]), self._cut(right, text[mid:high])
        return np.concatenate([left[: len(left) - before], self._plain(text[low:high]), right[after:]])

    def _cut(self, tokens: np.ndarray, part: str) -> int:
        """How many of the first tokens spell ``part``."""
        want = len(part.encode())
        some = tokens[:want]  # a token has a byte at least
        n = int(np.searchsorted(np.cumsum(self.sizes[some]), want)) + 1 if want else 0
        assert int(self.sizes[some[:n]].sum()) == want, "a place between a non-space and a space starts a match"
        return n

    def decode(self, tokens: np.ndarray) -> bytes:
        if len(tokens) <= self.leaf:
            return self.library.decode_bytes(tokens.tolist())
        mid = len(tokens) // 2
        return self.decode(tokens[:mid]) + self.decode(tokens[mid:])


def encode_documents(docs: DataFrame, path: str, pattern: str, with_ids: bool = True, leaf: int = LEAF) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256 and, if asked, token_ids of every whole text; no shuffle."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = TreeBPE(path, pattern, leaf)
        for whole in batches:
            for at in range(0, whole.num_rows, 256):
                b = whole.slice(at, 256)
                counts, shas, back, ids = [], [], [], []
                for t in b.column("text"):
                    tokens = bpe.encode(t.as_py() or "")
                    counts.append(len(tokens))
                    shas.append(hashlib.sha256(tokens.astype("<u4").tobytes()).hexdigest())
                    back.append(hashlib.sha256(bpe.decode(tokens)).hexdigest())
                    ids.append(tokens)
                out = [b.column("doc_id"), pa.array(counts, pa.int64()), pa.array(shas, pa.string()), pa.array(back, pa.string())]
                if with_ids:
                    flat = np.concatenate(ids).astype(np.int32) if ids else np.zeros(0, np.int32)
                    out.append(pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(counts)]).astype(np.int32)), pa.array(flat)))
                yield pa.RecordBatch.from_arrays(out, ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256", *["token_ids"] * with_ids])

    kind = docs.schema["doc_id"].dataType.simpleString()
    schema = f"doc_id {kind}, n_tokens long, ids_sha256 string, decoded_sha256 string" + ", token_ids array<int>" * with_ids
    return docs.select("doc_id", "text").mapInArrow(run, schema)
