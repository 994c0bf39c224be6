"""Self-join on the Jaccard similarity of word n-grams, by MinHash banding and exact verification.

1. One pass hashes the n-grams of each text and takes a MinHash signature, folded into one hash per band; band
   and row counts follow from the threshold and the target recall (``plan_bands``).
2. Documents of equal n-gram sets form a class; only its smallest doc_id goes on.
3. Band hashes are shuffled; members of a bucket are linked to its smallest member, never to each other, and the
   linked classes gather into candidate groups (connected components, found by rounds of joins on heads only).
4. Each group is verified on full n-gram sets. A large group is cut into chunks of bounded size. Texts travel once,
   to the task of their chunk, which compares them among themselves; every two chunks of a group are then a task
   of their own on packed n-gram sets, so no task holds a group. Only pairs that share a band hash are compared.
   A task returns sums per class and the edges of a spanning forest, never its pairs.

The result has one row per document: doc_id, set_id (smallest doc_id of the equal n-gram set), class_id
(smallest doc_id that is reached over links), n_links (other documents at the threshold or above, copies
included). Nulls and edge cases: words are split at ASCII white space after lower-casing A-Z; a text of fewer
words than n has one n-gram, all of them; a text without words (null, empty) is similar to nothing; repeated
rows are copies of each other, ids being unique otherwise; a row of null doc_id counts as a copy but represents
nothing, and a set that only such rows have has no links but to its copies (set_id and class_id are null); an
empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import hashlib
import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import materialize, small

WORDS, THRESHOLD, RECALL, SEED = 5, 0.8, 1 - 1e-7, 20
#: A chunk of a candidate group has about this many classes and n-grams at most; a single text is never cut.
CHUNK_SETS, CHUNK_GRAMS = 512, 1_500_000


def plan_bands(threshold: float, recall: float, noise: float = 0.3, most: int = 512) -> tuple[int, int]:
    """(bands, rows): the most selective plan within ``most`` hashes that finds a pair at the threshold with
    probability ``recall``; selective: the smallest chance that a pair of similarity ``noise`` meets."""
    plans = []
    for rows in range(1, 17):
        hit = threshold**rows
        bands = 1 if hit >= 1 else math.ceil(math.log(1 - recall) / math.log1p(-hit))
        if bands * rows <= most:
            plans.append((1 - (1 - noise**rows) ** bands, bands, rows))
    return min(plans)[1:]


_SPACE = np.zeros(256, bool)
_SPACE[[0x20, *range(9, 14)]] = True
_BASE = 0x9E3779B97F4A7C15


def _powers(n: int, base: int) -> np.ndarray:
    out = np.full(n, base, np.uint64)
    out[:1] = 1
    return np.cumprod(out)


_UP, _DOWN = _powers(1 << 16, _BASE), _powers(1 << 16, pow(_BASE, -1, 1 << 64))


def _mix(x: np.ndarray) -> np.ndarray:
    """Finalizer of a published 64-bit mixer."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def grams(text: str | None, n: int = WORDS) -> np.ndarray:
    """Sorted distinct 64-bit hashes of the word n-grams."""
    global _UP, _DOWN
    raw = np.frombuffer((text or "").encode(), np.uint8)
    if len(raw) > len(_UP):
        _UP, _DOWN = _powers(2 * len(raw), _BASE), _powers(2 * len(raw), pow(_BASE, -1, 1 << 64))
    raw = raw + ((raw >= 65) & (raw <= 90)) * np.uint8(32)
    edge = np.diff(np.concatenate([[0], (~_SPACE[raw]).view(np.int8), [0]]))
    first, last = np.flatnonzero(edge == 1), np.flatnonzero(edge == -1)
    if not len(first):
        return np.zeros(0, np.uint64)
    sums = np.zeros(len(raw) + 1, np.uint64)
    np.cumsum((raw.astype(np.uint64) + np.uint64(1)) * _UP[: len(raw)], out=sums[1:])
    word = _mix((sums[last] - sums[first]) * _DOWN[first] + (last - first).astype(np.uint64))
    n = min(n, len(word))
    m = len(word) - n + 1
    h = word[:m].copy()
    for k in range(1, n):
        h = _mix(h) + word[k : m + k]
    return np.unique(_mix(h))


def digest(hashes: np.ndarray) -> bytes | None:
    return hashlib.blake2b(hashes.tobytes(), digest_size=16).digest() if len(hashes) else None


class Signer:
    """Band hashes of gram sets."""

    def __init__(self, bands: int, rows: int, seed: int = SEED):
        rng = np.random.default_rng(seed)
        self.bands, self.rows = bands, rows
        self.mul = rng.integers(0, 1 << 32, bands * rows, dtype=np.uint32) | np.uint32(1)
        self.add = rng.integers(0, 1 << 32, bands * rows, dtype=np.uint32)

    def signature(self, hashes: np.ndarray) -> np.ndarray:
        high = (hashes >> np.uint64(32)).astype(np.uint32)
        out = np.full(len(self.mul), 0xFFFFFFFF, np.uint32)
        for at in range(0, len(high), 512):
            np.minimum(out, (high[at : at + 512, None] * self.mul + self.add).min(0), out=out)
        return out

    def bands_of(self, hashes: np.ndarray) -> np.ndarray:
        table = self.signature(hashes).reshape(self.bands, self.rows).astype(np.uint64)
        h = np.arange(1, self.bands + 1, dtype=np.uint64)
        for k in range(self.rows):
            h = _mix(h + table[:, k])
        return h.view(np.int64)


def _text_key(text: str) -> Column:
    return F.unhex(F.md5(F.encode(F.coalesce(F.col(text), F.lit("")), "utf-8")))


def sketch(docs: DataFrame, bands: int, rows: int, n: int = WORDS) -> DataFrame:
    """doc_id, text_key, set_key (digest of the n-gram set; null without words), n_grams, bands."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        signer = Signer(bands, rows)
        for whole in batches:
            for at in range(0, whole.num_rows, 1000):
                b = whole.slice(at, 1000)
                keys, sizes, flat = [], [], []
                for t in b.column("text"):
                    g = grams(t.as_py(), n)
                    keys.append(digest(g))
                    sizes.append(len(g))
                    flat.append(signer.bands_of(g) if len(g) else np.zeros(0, np.int64))
                ends = np.concatenate([[0], np.cumsum([len(x) for x in flat])]).astype(np.int32)
                lists = pa.ListArray.from_arrays(pa.array(ends), pa.array(np.concatenate([np.zeros(0, np.int64), *flat])))
                columns = [b.column("doc_id"), b.column("text_key"), pa.array(keys, pa.binary()), pa.array(sizes, pa.int64()), lists]
                yield pa.RecordBatch.from_arrays(columns, ["doc_id", "text_key", "set_key", "n_grams", "bands"])

    given = docs.select(F.col("doc_id").cast("long"), "text", _text_key("text").alias("text_key"))
    return given.mapInArrow(run, "doc_id long, text_key binary, set_key binary, n_grams long, bands array<long>")


def components(edges: DataFrame) -> DataFrame:
    """node, root (the smallest node reached) for every node of ``edges`` (a, b), a != b. Rounds of min-label joins
    with label jumping, each stored, until nothing changes; the driver sees one count per round."""
    both = materialize(edges.select("a", "b").union(edges.select("b", "a")).distinct(), "edges")
    least = both.groupBy("a").agg(F.min("b").alias("m"))
    labels = materialize(least.select(F.col("a").alias("node"), F.least("a", "m").alias("root")), "labels")
    while True:
        sent = both.join(labels, both.b == labels.node).groupBy("a").agg(F.min("root").alias("m"))
        met = labels.join(sent, labels.node == sent.a).select("node", "root", F.least("root", "m").alias("near"))
        jump = labels.select(F.col("node").alias("near"), F.col("root").alias("far"))
        closer = F.least("near", F.coalesce("far", "near")).alias("root")
        new = materialize(met.join(jump, "near", "left").select("node", F.col("root").alias("old"), closer), "labels")
        labels = new.select("node", "root")
        if new.where("old != root").isEmpty():
            return labels


def gather(heads: DataFrame) -> DataFrame:
    """node, root from rows (node, head): nodes that share a head, directly or over others, get one root.

    ``head`` is the smallest node of some group that ``node`` belongs to, ``node`` itself where it is that one, and
    a node has a bounded number of them (bands, or chunks of its group). Each node keeps one edge, to its smallest
    head; its other heads become edges between heads, of which a large group has few distinct ones. Only those go
    through the rounds of ``components``.
    """
    own = heads.repartition("node").distinct().groupBy("node").agg(F.collect_set("head").alias("heads"))
    own = materialize(own.select("node", "heads", F.array_min("heads").alias("lead")), "heads")
    edges = own.where(F.size("heads") > 1).select(F.explode("heads").alias("a"), F.col("lead").alias("b"))
    roots = components(edges.where("a != b"))
    roots = small(roots, roots.count()).withColumnRenamed("node", "lead")
    return own.select("node", "lead").join(roots, "lead", "left").select("node", F.coalesce("root", "lead").alias("root"))


def _intersections(a: list[np.ndarray], b: list[np.ndarray]) -> np.ndarray:
    """Sizes of all intersections of sorted sets, by products of 0/1 blocks over the values that both sides have."""
    own_a, own_b = (np.repeat(np.arange(len(x)), [len(s) for s in x]) for x in (a, b))
    all_a, all_b = np.concatenate(a), np.concatenate(b)
    shared = np.intersect1d(all_a, all_b)
    out = np.zeros((len(a), len(b)), np.float32)
    for own, flat, name in ((own_a, all_a, "a"), (own_b, all_b, "b")):
        at = np.searchsorted(shared, flat)
        at[at == len(shared)] = 0
        fine = shared[at] == flat if len(shared) else np.zeros(len(flat), bool)
        if name == "a":
            own_a, col_a = own[fine], at[fine]
        else:
            own_b, col_b = own[fine], at[fine]
    oa, ob = np.argsort(col_a, kind="stable"), np.argsort(col_b, kind="stable")
    own_a, col_a, own_b, col_b = own_a[oa], col_a[oa], own_b[ob], col_b[ob]
    width = 4096
    for at in range(0, len(shared), width):
        x, y = np.zeros((len(a), width), np.float32), np.zeros((len(b), width), np.float32)
        for m, own, col in ((x, own_a, col_a), (y, own_b, col_b)):
            lo, hi = np.searchsorted(col, [at, at + width])
            m[own[lo:hi], col[lo:hi] - at] = 1
        out += x @ y.T
    return out


def _links(sets: list[np.ndarray], bands: np.ndarray, copies: np.ndarray, ids: np.ndarray, left: np.ndarray, right: np.ndarray | None, ratio: int):
    """Number of links (copies counted) and local root of every set, of the pairs within ``left`` (``right`` None) or
    across both that share a band hash; similarities are exact. Blocks of 256 by 256 pairs are in memory at once."""
    links, parent = np.zeros(len(ids), np.int64), np.arange(len(ids))
    lengths = np.array([len(s) for s in sets], np.int64)

    def find(x: int) -> int:
        while parent[x] != x:
            parent[x] = parent[parent[x]]
            x = parent[x]
        return x

    other = left if right is None else right
    for la in range(0, len(left), 256):
        i = left[la : la + 256]
        for ra in range(la if right is None else 0, len(other), 256):
            j = other[ra : ra + 256]
            meets = np.zeros((len(i), len(j)), bool)
            for k in range(bands.shape[1]):
                meets |= bands[i, k][:, None] == bands[j, k]
            if right is None and ra == la:
                meets &= np.tri(len(i), len(j), -1, dtype=bool).T
            ri, rj = np.flatnonzero(meets.any(1)), np.flatnonzero(meets.any(0))
            if not len(ri):
                continue
            both = np.zeros(meets.shape, np.int64)
            both[np.ix_(ri, rj)] = _intersections([sets[x] for x in i[ri]], [sets[x] for x in j[rj]]).astype(np.int64)
            good = meets & (both * 10**6 >= ratio * (lengths[i][:, None] + lengths[j] - both))
            links[i] += good @ copies[j]
            links[j] += copies[i] @ good
            for x, y in zip(*np.nonzero(good), strict=True):
                p, q = find(i[x]), find(j[y])
                if p != q:
                    parent[max(p, q, key=lambda v: ids[v])] = min(p, q, key=lambda v: ids[v])
    return links, np.array([ids[find(x)] for x in range(len(ids))], np.int64)


def pack(ids: np.ndarray, copies: np.ndarray, sets: list[np.ndarray], bands: np.ndarray) -> bytes:
    """A chunk of gram sets as bytes: the distinct grams once, in order of first use, and each set as indices into
    them; band hashes by column. Sets that are nearly equal cost a small part of their texts after compression."""
    flat = np.concatenate(sets)
    known, first, place = np.unique(flat, return_index=True, return_inverse=True)
    order = np.argsort(first, kind="stable")
    rank = np.empty(len(order), np.uint32)
    rank[order] = np.arange(len(order), dtype=np.uint32)
    head = np.array([len(ids), len(known), len(flat), bands.shape[1]], np.int64)
    sizes = np.array([len(s) for s in sets], np.int64)
    uses = np.concatenate([np.sort(x) for x in np.split(rank[place], np.cumsum(sizes)[:-1])])
    step = np.diff(uses.astype(np.int64), prepend=0).astype(np.int32)
    folded = np.ascontiguousarray(bands.T.astype(np.uint32))
    raw = b"".join(x.tobytes() for x in (head, ids, copies, sizes, known[order], step, folded))
    return len(raw).to_bytes(8, "little") + pa.compress(raw, "zstd", asbytes=True)


def unpack(blob: bytes) -> tuple[np.ndarray, np.ndarray, list[np.ndarray], np.ndarray]:
    raw = pa.decompress(blob[8:], int.from_bytes(blob[:8], "little"), "zstd", asbytes=True)
    n, n_known, n_flat, n_bands = np.frombuffer(raw, np.int64, 4)
    at, out = 32, []
    for count, kind in ((n, np.int64), (n, np.int64), (n, np.int64), (n_known, np.uint64), (n_flat, np.int32), (n * n_bands, np.uint32)):
        out.append(np.frombuffer(raw, kind, count, at))
        at += out[-1].nbytes
    ids, copies, sizes, known, step, folded = out
    uses = np.cumsum(step.astype(np.int64))
    sets = [np.sort(known[x]) for x in np.split(uses, np.cumsum(sizes)[:-1])]
    return ids, copies, sets, folded.reshape(n_bands, n).T


_PART = "doc_id long, links long, root long, chunk int, blob binary"


def _chunk_task(threshold: float, n: int, signer: Signer):
    """Verify one chunk within itself; a chunk of a group that has others also goes on, packed."""
    ratio = round(threshold * 10**6)

    def run(key: tuple, t: pa.Table) -> pa.Table:
        every = [grams(x.as_py(), n) for x in t.column("text")]
        ids, copies = t.column("doc_id").to_numpy(), t.column("copies").to_numpy()
        # one row of each id, one that has the class's own set
        once = {int(d): x for x, d in enumerate(ids) if digest(every[x]) == t.column("set_key")[x].as_py()}
        own = np.array([once[d] for d in sorted(once)], np.int64)
        ids, copies, sets = ids[own], copies[own], [every[x] for x in own]
        bands = np.array([signer.bands_of(s) for s in sets])
        links, root = _links(sets, bands, copies, ids, np.arange(len(ids)), None, ratio)
        count = len(ids)
        more = [pack(ids, copies, sets, bands)] if t.column("chunks")[0].as_py() > 1 else []
        columns = [[*ids, *(None for _ in more)], [*links, *(None for _ in more)], [*root, *(key[0].as_py() for _ in more)], [*(None for _ in ids), *(key[1].as_py() for _ in more)], [*(None for _ in range(count)), *more]]
        kinds = (pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.binary())
        return pa.table([pa.array(c, k) for c, k in zip(columns, kinds, strict=True)], names=["doc_id", "links", "root", "chunk", "blob"])

    return run


def _cross_task(threshold: float):
    """Verify the pairs across two chunks of a group."""
    ratio = round(threshold * 10**6)

    def run(key: tuple, t: pa.Table) -> pa.Table:
        (ia, ca, sa, ba), (ib, cb, sb, bb) = (unpack(x.as_py()) for x in t.column("blob"))
        ids = np.concatenate([ia, ib])
        left, right = np.arange(len(ia)), np.arange(len(ia), len(ids))
        links, root = _links(sa + sb, np.concatenate([ba, bb]), np.concatenate([ca, cb]), ids, left, right, ratio)
        return pa.table([pa.array(ids), pa.array(links), pa.array(root)], names=["doc_id", "links", "root"])

    return run


def _classes(docs: DataFrame, threshold: float, recall: float, n: int) -> DataFrame:
    """One row per document: doc_id, text_key, set_key, set_id, class_id, n_links."""
    bands, rows = plan_bands(threshold, recall)
    docs = docs.select(F.col("doc_id").cast("long"), "text")
    rows_of = materialize(sketch(docs, bands, rows, n), "sketch")
    worded = rows_of.where(F.col("set_key").isNotNull())
    sets = worded.groupBy("set_key").agg(F.min("doc_id").alias("set_id"), F.count(F.lit(1)).alias("copies"), F.max("n_grams").alias("n_grams"))
    sets = materialize(sets, "sets")
    keyed = worded.select(F.col("doc_id").alias("set_id"), "set_key", "bands").dropDuplicates(["set_id", "set_key"])
    banded = keyed.join(sets.select("set_key", "set_id"), ["set_id", "set_key"])
    banded = materialize(banded.select("set_id", F.explode("bands").alias("band")), "bands")
    # candidates: members of a bucket meet at its smallest one
    buckets = banded.groupBy("band").agg(F.min("set_id").alias("head"), F.count(F.lit(1)).alias("n")).where("n > 1")
    groups = gather(banded.join(buckets, "band").select(F.col("set_id").alias("node"), "head"))
    # chunks of bounded size; each text travels once
    sized = groups.join(sets, groups.node == sets.set_id).select("set_id", "set_key", "root", "copies", "n_grams")
    total = sized.groupBy("root").agg(F.count(F.lit(1)).alias("n"), F.sum("n_grams").alias("grams"))
    chunks = F.greatest(F.ceil(F.col("n") / CHUNK_SETS), F.ceil(F.col("grams") / CHUNK_GRAMS)).cast("int")
    cut = sized.join(total.select("root", chunks.alias("chunks")), "root")
    mine = F.pmod(F.xxhash64("set_id"), F.col("chunks")).cast("int")
    placed = materialize(cut.select("set_id", "set_key", "root", "copies", "chunks", mine.alias("chunk")), "groups")
    texts = docs.where(F.col("doc_id").isNotNull()).withColumnRenamed("doc_id", "set_id")
    texts = texts.join(small(placed, placed.count()), "set_id").withColumnRenamed("set_id", "doc_id")
    run = _chunk_task(threshold, n, Signer(bands, rows))
    within = materialize(texts.groupBy("root", "chunk").applyInArrow(lambda k, t: run(k, t), _PART), "chunks")
    # every two chunks of a group: chunk x is the left side for y > x and the right side for y < x
    parts = within.where(F.col("blob").isNotNull()).select("root", "chunk", "blob")
    counts = placed.where("chunks > 1").select("root", "chunk").distinct()
    pairs = counts.alias("x").join(counts.alias("y"), F.col("x.root") == F.col("y.root")).where("x.chunk < y.chunk").select("x.root", F.col("x.chunk").alias("i"), F.col("y.chunk").alias("j"))
    met = pairs.select("root", "i", "j", F.explode(F.array("i", "j")).alias("chunk")).join(parts, ["root", "chunk"])
    cross = _cross_task(threshold)
    across = met.groupBy("root", "i", "j").applyInArrow(lambda k, t: cross(k, t), "doc_id long, links long, root long")
    found = within.where(F.col("doc_id").isNotNull()).select("doc_id", "links", "root")
    verified = materialize(found.union(across), "verified")
    links = verified.groupBy("doc_id").agg(F.sum("links").alias("links"))
    linked = gather(verified.select(F.col("doc_id").alias("node"), F.col("root").alias("head")))
    classes = sets.join(links, sets.set_id == links.doc_id, "left").join(linked, sets.set_id == linked.node, "left")
    classes = classes.select("set_key", "set_id", F.coalesce("root", "set_id").alias("class_id"), (F.col("copies") - 1 + F.coalesce("links", F.lit(0))).alias("n_links"))
    own = F.col("doc_id")
    wordless = rows_of.where(F.col("set_key").isNull()).select("doc_id", "text_key", "set_key", own.alias("set_id"), own.alias("class_id"), F.lit(0).cast("long").alias("n_links"))
    return worded.select("doc_id", "text_key", "set_key").join(classes, "set_key").select(wordless.columns).union(wordless)


def join(docs: DataFrame, threshold: float = THRESHOLD, recall: float = RECALL, n: int = WORDS) -> DataFrame:
    """doc_id, set_id, class_id, n_links."""
    return _classes(docs, threshold, recall, n).select("doc_id", "set_id", "class_id", "n_links")


def one_of_each(docs: DataFrame, threshold: float = THRESHOLD, recall: float = RECALL, n: int = WORDS) -> DataFrame:
    """The documents that represent their class (its smallest doc_id, one row of it); all columns as they were.

    Documents without a word all stay. Of an n-gram set that only rows without an id have, one row stays. Rows are
    told apart by id and text, so a second text under the id of a copy is judged on its own.
    """
    found = materialize(_classes(docs, threshold, recall, n).where(F.col("set_key").isNotNull()), "classes")
    leads = found.where(F.col("doc_id").eqNullSafe(F.col("class_id")))
    gone = found.where(~F.col("doc_id").eqNullSafe(F.col("class_id"))).select("doc_id", "text_key")
    many = materialize(leads.groupBy("doc_id", "set_key").agg(F.count(F.lit(1)).alias("n")).where("n > 1"), "twice")
    repeated = not many.isEmpty()
    if repeated:  # rows of one id and set: those of the smallest text stay, one of them
        many = small(many, many.count()).select(F.col("doc_id").alias("id"), F.col("set_key").alias("key"))
        again = leads.join(many, F.col("doc_id").eqNullSafe(F.col("id")) & (F.col("set_key") == F.col("key")), "left_semi")
        again = materialize(again.withColumn("first", F.min("text_key").over(Window.partitionBy("doc_id", "set_key"))), "again")
        gone = gone.union(again.where("text_key != first").select("doc_id", "text_key"))
        same = again.where("text_key = first").select("doc_id", "text_key").distinct()
    row = F.struct(*(F.col(f"`{c}`") for c in docs.columns)).alias("row")  # so that no name of theirs clashes
    rows = docs.select(row, F.col("doc_id").cast("long").alias("id"), _text_key("text").alias("key"))

    def meets(other: DataFrame):
        return rows["id"].eqNullSafe(other["doc_id"]) & (rows["key"] == other["text_key"])

    gone = materialize(gone.distinct(), "gone")
    gone = small(gone, gone.count())
    kept = rows.join(gone, meets(gone), "left_anti")
    if repeated:
        same = small(same, same.count())
        one = kept.join(same, meets(same), "left_semi").dropDuplicates(["id", "key"])
        kept = kept.join(same, meets(same), "left_anti").unionByName(one)
    return kept.select("row.*")
