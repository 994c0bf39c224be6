"""Token ids in binary files of independent zstandard frames with a trailing seek table.

A file holds the ids of consecutive documents as little-endian unsigned 32-bit integers, cut into frames of
``FRAME_TOKENS`` ids whatever the documents' ends, then two skippable frames: the document index (doc_id, first
token within the file, number of tokens) and the seek table of the public seekable zstandard layout: per frame
the compressed size, the plain size and the low 32 bits of the frame's XXH64. A reader finds both from the
file's end and decompresses only the frames that a requested document touches, checking each one's sum.

Files are written to a temporary name and moved, so a task that is run again replaces its own file by an equal
one. Nulls and edge cases: a null text has only the end id; a null doc_id sorts first; repeated rows each have
their own ids; an empty table gives no file and an empty result; other columns are ignored.
"""

from __future__ import annotations

import io
import os
import struct
import uuid
import zlib
from collections.abc import Iterable, Iterator
from functools import lru_cache
from itertools import chain, repeat

import numpy as np
import pyarrow as pa
import xxhash
import zstandard
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import materialize, open_fs, scratch

FRAME_TOKENS = 1 << 18
#: Fixed values of the public layout.
SKIPPABLE, SEEKABLE = 0x184D2A5E, 0x8F92EAB1
INDEX_MAGIC = 0x58444E49
_DOC, _FRAME, _FOOT, _TAIL = struct.Struct("<qqq"), struct.Struct("<III"), struct.Struct("<IBI"), struct.Struct("<QI")
#: Words whose ids are kept in a worker; when full, those that came up once since the last time go.
KNOWN_WORDS = 1_000_000
#: Of those, how many frequent ones are looked up first.
HOT_WORDS = 30_000
NULL_ID = -(2**63)
#: ASCII punctuation that the splitting pattern takes as a run of its own after letters.
_TAIL_CHARS = bytes(c for c in range(33, 127) if not chr(c).isalnum() and c != 39)


#: Texts on which a tokenizer shows whether it takes white space into its tokens.
_PROBES = ("a b  c", " lead", "trail ", "x\n\ny\tz", "it 's don't", "1 2 34", "A. B , c", "é  ü", "the the  the")


class WordEncoder:
    """Ids of texts by the tokenizers library, each distinct word (between ASCII white space) encoded once.

    Valid for tokenizers whose normalizer works within words and whose splitting never joins over white
    space: then the ids of a text are those of its words, one after the other. A tokenizer for which that fails on
    any of some probes encodes whole texts instead. A new word of letters and then
    punctuation has the ids of both parts; its letters, in ASCII lower case, are encoded many to a call and told
    apart by the tokens that end a word. Anything else is encoded word by word.
    """

    def __init__(self, path: str, known: int = KNOWN_WORDS):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer, self.limit = Tokenizer.from_file(path), known
        self.lower = "Lowercase" in str(self.tokenizer.normalizer)
        vocab = self.tokenizer.get_vocab()
        self.ends = np.zeros(max(vocab.values()) + 1, bool)
        self.ends[[i for t, i in vocab.items() if t.endswith("</w>")]] = True
        whole = self._ids(list(_PROBES))
        self.apart = all(list(chain.from_iterable(self._ids(p.split()))) == ids for p, ids in zip(_PROBES, whole, strict=True))
        self._start({}, np.zeros(1 << 16, np.uint32), 0, np.zeros(1 << 14, np.int64), np.zeros(1 << 14, np.int64))

    def _start(self, known: dict[bytes, int], flat: np.ndarray, used: int, first: np.ndarray, count: np.ndarray) -> None:
        self.known, self.flat, self.used, self.first, self.count = known, flat, used, first, count
        self.hits = np.zeros(len(first), np.uint8)
        self.hot: dict[bytes, int] = {}
        self.calls = 0

    def _ids(self, texts: list[str]) -> list[list[int]]:
        return [x.ids for x in self.tokenizer.encode_batch_fast(texts, add_special_tokens=False)]

    def _forget(self) -> None:
        """Keep the words that came up again, up to half the limit."""
        n = len(self.known)
        keep = np.flatnonzero(self.hits[:n] > 1)
        keep = keep[np.argsort(-self.hits[keep].astype(np.int64), kind="stable")[: self.limit // 2]]
        keep.sort()
        words = list(self.known)
        size = self.count[keep]
        ends = np.cumsum(size)
        used = int(ends[-1]) if len(ends) else 0
        flat = np.zeros(max(1 << 16, 2 * used), np.uint32)
        flat[:used] = self.flat[np.repeat(self.first[keep] - ends + size, size) + np.arange(used)]
        room = np.zeros(max(1 << 14, 2 * len(keep)), np.int64)
        first, count = room, room.copy()
        first[: len(keep)], count[: len(keep)] = ends - size, size
        self._start({words[k]: i for i, k in enumerate(keep.tolist())}, flat, used, first, count)

    def _put(self, words: list[bytes], sizes: np.ndarray, flat: np.ndarray) -> None:
        n = len(self.known)
        while self.used + len(flat) > len(self.flat):
            self.flat = np.concatenate([self.flat, np.zeros_like(self.flat)])
        while n + len(words) > len(self.first):
            self.first, self.count, self.hits = (np.concatenate([x, np.zeros_like(x)]) for x in (self.first, self.count, self.hits))
        self.flat[self.used : self.used + len(flat)] = flat
        self.first[n : n + len(words)], self.count[n : n + len(words)] = self.used + np.cumsum(sizes) - sizes, sizes
        self.used += len(flat)
        self.known.update(zip(words, range(n, n + len(words)), strict=True))

    def _learn_apart(self, words: list[bytes]) -> None:
        each = self._ids([w.decode() for w in words])
        self._put(words, np.fromiter(map(len, each), np.int64, len(each)), np.array([i for x in each for i in x], np.uint32))

    def _learn_letters(self, words: list[bytes]) -> None:
        for at in range(0, len(words), 8192):
            some = words[at : at + 8192]
            flat = np.array(self._ids([b" ".join(some).decode()])[0], np.uint32)
            stops = np.flatnonzero(self.ends[flat])
            # every word ends at least once: as many ends as words means that each is one piece
            if len(stops) == len(some):
                self._put(some, np.diff(stops, prepend=-1), flat)
            else:
                self._learn_apart(some)

    def _gather(self, k: np.ndarray) -> np.ndarray:
        size = self.count[k]
        ends = np.cumsum(size)
        return self.flat[np.repeat(self.first[k] - ends + size, size) + np.arange(ends[-1] if len(ends) else 0)]

    def _learn(self, words: list[bytes]) -> None:
        whole, stems, tails, other = [], [], [], []
        for w in words:
            stem = w.rstrip(_TAIL_CHARS)
            if self.lower and (stem.isalpha() or stem and stem.decode().isalpha()):
                whole.append(w)
                stems.append(stem.lower())
                tails.append(w[len(stem) :])
            else:
                other.append(w)
        if apart := [w for w in {*other, *tails} if w not in self.known]:
            self._learn_apart(apart)
        if letters := [w for w in set(stems) if w not in self.known]:
            self._learn_letters(letters)
        if both := [i for i, w in enumerate(whole) if w not in self.known]:
            pairs = np.empty((len(both), 2), np.int64)
            for k, part in enumerate((stems, tails)):
                pairs[:, k] = np.fromiter((self.known[part[i]] for i in both), np.int64, len(both))
            self._put([whole[i] for i in both], self.count[pairs].sum(1), self._gather(pairs.ravel()))

    def encode(self, text: str) -> np.ndarray:
        return self.encode_all([text])[0]

    def encode_all(self, texts: list[str]) -> list[np.ndarray]:
        """Ids of some texts, whose new words are learned together: keep the list to a few megabytes."""
        if not self.apart:
            return [np.array(ids, np.uint32) for ids in self._ids(texts)]
        split = [t.encode().split() for t in texts]
        words = list(chain.from_iterable(split))
        k = self._find(words)
        new = np.flatnonzero(k < 0)
        if len(new):
            missing = [words[i] for i in new.tolist()]
            fresh = set(missing)
            if len(self.known) + 2 * len(fresh) > self.limit:
                self._forget()
                k = self._find(words)
                new = np.flatnonzero(k < 0)
                missing = [words[i] for i in new.tolist()]
                fresh = set(missing)
            self._learn(list(fresh))
            k[new] = self._find(missing)
        self.hits[k] = np.minimum(self.hits[k], 254) + 1
        self.calls += 1
        if self.calls & (self.calls - 1) == 0 or self.calls % 256 == 0:
            self._warm()
        flat = self._gather(k)
        at = np.concatenate([[0], np.cumsum(self.count[k])])[np.cumsum([0, *map(len, split)])]
        return [flat[a:b] for a, b in zip(at[:-1], at[1:], strict=True)]

    def _find(self, words: list[bytes]) -> np.ndarray:
        """Places of the words, -1 for new ones: most are among the few frequent ones, whose table stays in the cache."""
        k = np.fromiter(map(self.hot.get, words, repeat(-1)), np.int64, len(words))
        rest = np.flatnonzero(k < 0)
        k[rest] = np.fromiter(map(self.known.get, [words[i] for i in rest.tolist()], repeat(-1)), np.int64, len(rest))
        return k

    def _warm(self) -> None:
        n = len(self.known)
        top = set(np.argsort(-self.hits[:n].astype(np.int64), kind="stable")[:HOT_WORDS].tolist())
        self.hot = {w: i for i, w in enumerate(self.known) if i in top}


def _some(batch: pa.RecordBatch, size: int = 2 << 20) -> Iterator[tuple[list, list[str]]]:
    """Parts of a batch with about ``size`` characters, as ids and texts."""
    ids, texts, held = [], [], 0
    for d, t in zip(batch.column("doc_id"), batch.column("text"), strict=True):
        t = t.as_py() or ""
        ids.append(d.as_py())
        texts.append(t)
        held += len(t)
        if held >= size:
            yield ids, texts
            ids, texts, held = [], [], 0
    if ids:
        yield ids, texts


class TokenFileWriter:
    def __init__(self, out: io.RawIOBase, frame_tokens: int = FRAME_TOKENS):
        self.out, self.frame_tokens, self.frames, self.docs = out, frame_tokens, [], []
        self.parts: list[np.ndarray] = []
        self.held = self.total = 0
        self.packer = zstandard.ZstdCompressor(level=3, write_checksum=True)

    def add(self, doc_id: int, ids: np.ndarray) -> None:
        self.docs.append((doc_id, self.total, len(ids)))
        self.total += len(ids)
        while self.held + len(ids) >= self.frame_tokens:
            room = self.frame_tokens - self.held
            self.parts.append(ids[:room])
            ids, self.held = ids[room:], self.frame_tokens
            self._flush()
        if len(ids):
            self.parts.append(ids)
            self.held += len(ids)

    def _flush(self) -> None:
        plain = np.concatenate(self.parts).astype("<u4").tobytes() if self.parts else b""
        self.parts, self.held = [], 0
        if plain:
            packed = self.packer.compress(plain)
            self.frames.append((len(packed), len(plain), xxhash.xxh64_intdigest(plain) & 0xFFFFFFFF))
            self.out.write(packed)

    def close(self) -> None:
        self._flush()
        index = b"".join(_DOC.pack(*d) for d in self.docs) + _TAIL.pack(len(self.docs), INDEX_MAGIC)
        table = b"".join(_FRAME.pack(*f) for f in self.frames) + _FOOT.pack(len(self.frames), 0x80, SEEKABLE)
        for body in (index, table):
            self.out.write(struct.pack("<II", SKIPPABLE, len(body)) + body)


class TokenFileReader:
    def __init__(self, file):
        self.file = file
        size = file.size()
        n, _, magic = _FOOT.unpack(self._at(size - _FOOT.size, _FOOT.size))
        if magic != SEEKABLE:
            raise ValueError("no seek table at the end")
        table = size - _FOOT.size - n * _FRAME.size
        frames = np.frombuffer(self._at(table, n * _FRAME.size), "<u4").reshape(n, 3).astype(np.int64)
        self.sums, self.plain = frames[:, 2], np.concatenate([[0], np.cumsum(frames[:, 1] // 4)])
        self.starts = np.concatenate([[0], np.cumsum(frames[:, 0])])
        n_docs, magic = _TAIL.unpack(self._at(table - 8 - _TAIL.size, _TAIL.size))
        if magic != INDEX_MAGIC:
            raise ValueError("no document index")
        self.docs = np.frombuffer(self._at(table - 8 - _TAIL.size - n_docs * _DOC.size, n_docs * _DOC.size), "<i8").reshape(n_docs, 3)
        self.unpacker, self.last, self.opened = zstandard.ZstdDecompressor(), (-1, None), 0

    def _at(self, offset: int, length: int) -> bytes:
        self.file.seek(offset)
        return self.file.read(length)

    def frame(self, k: int) -> np.ndarray:
        if self.last[0] != k:
            plain = self.unpacker.decompress(self._at(int(self.starts[k]), int(self.starts[k + 1] - self.starts[k])))
            if xxhash.xxh64_intdigest(plain) & 0xFFFFFFFF != self.sums[k]:
                raise ValueError(f"frame {k} is damaged")
            self.last, self.opened = (k, np.frombuffer(plain, "<u4")), self.opened + 1
        return self.last[1]

    def pieces(self, row: int) -> Iterator[np.ndarray]:
        """The ids of the document at ``row`` of the index, frame by frame."""
        _, at, n = map(int, self.docs[row])
        end = at + n
        k = int(np.searchsorted(self.plain, at, "right")) - 1
        while at < end:
            start, stop = int(self.plain[k]), min(end, int(self.plain[k + 1]))
            yield self.frame(k)[at - start : stop - start]
            at, k = stop, k + 1

    def read(self, doc_ids: Iterable[int]) -> dict[int, np.ndarray]:
        """Ids of the requested documents; only their frames are decompressed."""
        rows = np.flatnonzero(np.isin(self.docs[:, 0], np.fromiter(doc_ids, np.int64)))
        return {int(self.docs[r, 0]): np.concatenate([*self.pieces(r), np.zeros(0, np.uint32)]) for r in rows}


@lru_cache(maxsize=2)
def _encoder(path: str) -> WordEncoder:
    return WordEncoder(path)


def write_store(docs: DataFrame, path: str, tokenizer: str, end_id: int | None = None) -> DataFrame:
    """Write the ids of all texts in ascending doc_id order; returns the stored list of files: part, file, n_docs, n_tokens.

    Ranges of doc_id go to one file each; equal ids are told apart by their place in the input, so that even
    a very frequent one is dealt over files.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        part, encoder, writer = TaskContext.get().partitionId(), _encoder(tokenizer), None
        end = np.array([] if end_id is None else [end_id], np.uint32)
        fs, folder = open_fs(path)
        name, temp = f"{folder}/part-{part:06d}.tok", f"{folder}/.part-{part:06d}-{uuid.uuid4().hex}"
        out = None
        for b in batches:
            for ids, texts in _some(b):
                if writer is None:
                    fs.create_dir(folder, recursive=True)
                    out = fs.open_output_stream(temp)
                    writer = TokenFileWriter(out)
                for d, tokens in zip(ids, encoder.encode_all(texts), strict=True):
                    writer.add(NULL_ID if d is None else d, np.concatenate([tokens, end]))
        if writer is not None:
            writer.close()
            out.close()
            fs.move(temp, name)
            yield pa.RecordBatch.from_pydict({"part": pa.array([part], pa.int32()), "file": [name], "n_docs": [len(writer.docs)], "n_tokens": [writer.total]})

    placed = docs.select("doc_id", "text", F.monotonically_increasing_id().alias("row"))
    ordered = placed.repartitionByRange("doc_id", "row").sortWithinPartitions("doc_id", "row").select("doc_id", "text")
    return materialize(ordered.mapInArrow(run, "part int, file string, n_docs long, n_tokens long"), "token-files")


def read_store(files: DataFrame, path: str) -> DataFrame:
    """doc_id, start, n_tokens, ids_crc32 of every document, read back from the files that ``write_store`` lists."""
    n = files.count()
    before = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)  # a row per file
    listed = files.select("file", F.coalesce(F.sum("n_tokens").over(before), F.lit(0)).alias("base")).repartition(max(1, n))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        fs, _ = open_fs(path)
        for b in batches:
            for name, base in zip(b.column("file").to_pylist(), b.column("base").to_pylist(), strict=True):
                with fs.open_input_file(name) as f:
                    reader = TokenFileReader(f)
                    for at in range(0, len(reader.docs), 10_000):
                        docs = reader.docs[at : at + 10_000]
                        sums = []
                        for r in range(at, at + len(docs)):
                            crc = 0
                            for piece in reader.pieces(r):
                                crc = zlib.crc32(np.ascontiguousarray(piece), crc)
                            sums.append(crc)
                        ids = pa.array(docs[:, 0], pa.int64(), mask=docs[:, 0] == NULL_ID)
                        yield pa.RecordBatch.from_arrays([ids, pa.array(docs[:, 1] + base), pa.array(docs[:, 2]), pa.array(sums, pa.int64())], ["doc_id", "start", "n_tokens", "ids_crc32"])

    return listed.mapInArrow(run, "doc_id long, start long, n_tokens long, ids_crc32 long")


def store_digest(spark: SparkSession, docs: DataFrame, tokenizer: str, end_id: int | None) -> DataFrame:
    path = scratch(spark, "tokens")
    return read_store(write_store(docs, path, tokenizer, end_id), path)
