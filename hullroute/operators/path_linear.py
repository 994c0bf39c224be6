"""Linear path skylines for tables of queries.

``local``: one query per task over a graph whose size has been checked before it is sent to all tasks.
``shared``: the graph is sent to all tasks as arrays, checked likewise; the open facets of a round are dealt over them.
With two criteria and no tolerance a query stays in one task, whose searches look only where earlier ones leave room;
with three the weights are cut into triangles, which are dealt over tasks and searched likewise.
``rounds``: all open facets of all queries are one batch of searches; the hulls are updated per query, in tasks;
the driver sees counts only.
"""

from __future__ import annotations

import json
import math
import time
import uuid
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.arrays import FAR, ArrayQuery, Arrays, narrow, wide
from ..plans.corridor import CorridorQuery
from ..plans.dualcone import DualCone, HullSearch, dot, is_outside, reduced
from ..plans.local import Answer, Graph, Query, answer
from ..plans.simplices import MixtureQuery, Triangle, TriangleQuery, lattice, together
from . import search as S
from .bounds import lower_bounds
from .shared import discard, stored

#: Bytes of a graph (8 for each end and cost) up to which it may be sent to every task.
LOCAL_BYTES = 64 << 20
#: Edges above which the searches of a query are dealt over tasks instead of running in one.
ONE_TASK_EDGES = 50_000
#: Edges above which the weights of a few queries with two criteria are dealt over tasks, each a range of its own.
SPLIT_EDGES = 1_000_000
#: Edges above which the weights of queries with three criteria are cut into triangles, dealt over tasks.
TRIANGLE_EDGES = 50_000
#: Bytes of the first sweeps of many queries up to which they are made once and sent to all tasks.
SWEEP_BYTES = 128 << 20
#: The order in which all engines take open facets: all of a round, by their weights.
ORDER = "all"
MEMBER = "struct<cost:array<bigint>,path:array<bigint>,witness:array<string>>"
SCHEMA = f"query_id long, s long, t long, members array<{MEMBER}>, facets array<struct<w:array<string>,b:string>>, n_search long, n_update long, n_linsys long, n_stage long, rounds long, n_settled long, n_labels long, seconds double, timed_out boolean"
COUNTS = ("n_search", "n_update", "n_linsys", "n_stage", "rounds", "n_settled", "n_labels")


@dataclass
class Result:
    answers: DataFrame

    @property
    def members(self) -> DataFrame:
        m = self.answers.select("query_id", F.posexplode("members").alias("member_id", "m"))
        return m.select("query_id", "member_id", "m.cost", "m.path", (F.size("m.path") - 1).alias("hops"), "m.witness")

    @property
    def facets(self) -> DataFrame:
        return self.answers.select("query_id", F.explode("facets").alias("f")).select("query_id", "f.w", "f.b")

    @property
    def measures(self) -> DataFrame:
        return self.answers.select("query_id", F.size("members").cast("long").alias("size"), *COUNTS, "seconds", "timed_out")


def edge_bytes(edges: DataFrame, d: int) -> int:
    return edges.count() * 8 * (2 + d)


def shared_graph(edges: DataFrame, d: int, local_bytes: int):
    """A function that gives the graph in a task. Its size is checked before it is sent: larger ones are refused."""
    if (n := edge_bytes(edges, d)) > local_bytes:
        raise ValueError(f"{n} bytes of edges are more than {local_bytes}: use the rounds engine")
    rows = edges.select("src", "dst", F.slice("cost", 1, d).alias("cost")).toArrow().combine_chunks()
    src, dst = (rows.column(c).to_numpy() for c in ("src", "dst"))
    cost = np.array(rows.column("cost").to_pylist(), np.int64).reshape(-1, d)
    shared = edges.sparkSession.sparkContext.broadcast((src, dst, cost))

    def graph_of() -> Graph:
        us, vs, cs = shared.value
        return Graph(zip(us.tolist(), vs.tolist(), map(tuple, cs.tolist()), strict=True))

    return graph_of


def _width(top: int) -> np.dtype:
    return next(np.dtype(t) for t in (np.uint8, np.uint16, np.uint32, np.int64) if top <= np.iinfo(t).max)


def array_form(edges: DataFrame, d: int) -> tuple[int, int, np.dtype, list[np.dtype]]:
    """(edges, their bytes as arrays, type of the ends, types of the costs)."""
    c = [F.col("cost")[i] for i in range(d)]
    r = edges.agg(F.count(F.lit(1)), F.min(F.least("src", "dst")), F.max(F.greatest("src", "dst")), *(F.max(x) for x in c), *(F.min(x) for x in c)).first()
    n, low, high, most, least = r[0], r[1], r[2], r[3 : 3 + d], r[3 + d :]
    if any(v is not None and v < 0 for v in least):
        raise ValueError("a cost is negative")
    ends = np.dtype(np.int32) if n == 0 or -(2**31) <= low and high < 2**31 else np.dtype(np.int64)
    costs = [_width(v or 0) for v in most]
    return n, n * (2 * ends.itemsize + sum(t.itemsize for t in costs)), ends, costs


#: The network that this worker has last been given, by the id of what was sent.
_HELD: dict[str, Arrays] = {}


def shared_arrays(edges: DataFrame, d: int, local_bytes: int, form=None):
    """A function that gives the network as arrays in a task; a worker builds it once. Larger ones are refused."""
    n, size, ends, costs = form or array_form(edges, d)
    if size > local_bytes:
        raise ValueError(f"{size} bytes of edges are more than {local_bytes}: use the rounds engine")

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            cells = [b.column(i).to_numpy(zero_copy_only=False).astype(t).tobytes() for i, t in enumerate([ends, ends, *costs])]
            yield pa.RecordBatch.from_arrays([pa.array([x], pa.binary()) for x in cells], names)

    names = ["src", "dst", *(f"c{i}" for i in range(d))]
    flat = edges.select("src", "dst", *(F.col("cost")[i].alias(f"c{i}") for i in range(d)))
    rows = flat.mapInArrow(pack, ", ".join(f"{c} binary" for c in names)).toArrow()
    parts = [np.frombuffer(b"".join(rows.column(c).to_pylist()), t) for c, t in zip(names, [ends, ends, *costs], strict=True)]
    key, sent = uuid.uuid4().hex, edges.sparkSession.sparkContext.broadcast(parts)

    def arrays_of() -> Arrays:
        if key not in _HELD:
            _HELD.clear()
            src, dst, *c = sent.value
            _HELD[key] = Arrays(src, dst, c)
        return _HELD[key]

    arrays_of.n_edges = n
    arrays_of.top = [int(c.max()) for c in parts[2:]] if n else [0] * d
    arrays_of.most_nodes = min(2 * n, int(max(parts[0].max(), parts[1].max())) - int(min(parts[0].min(), parts[1].min())) + 1) if n else 0
    return arrays_of


def first_sweeps(queries: DataFrame, arrays_of, method: str):
    """The whole sweeps with which queries of two criteria begin, each made once: a function that gives them in a task, or
    None where they are too large to be sent (every task then makes its own)."""
    ends = F.explode(F.array(F.struct(F.col("s").alias("node"), F.lit(False).alias("back")), F.struct(F.col("t").alias("node"), F.lit(True).alias("back")))).alias("e")
    asked = queries.select(ends).select("e.*").distinct().crossJoin(queries.sparkSession.range(3).withColumnRenamed("id", "k"))  # three rows
    n = asked.count()
    if n * arrays_of.most_nodes * 4 > SWEEP_BYTES:
        return None

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            g = arrays_of()
            ws, out = CorridorQuery.first_weights(g, method), {}
            for node, k, back in zip(*(b.column(c).to_pylist() for c in ("node", "k", "back")), strict=True):
                at = g.number(node)
                if at is not None and k < len(ws) and (at, k, back and not g.mirrored) not in out:
                    try:
                        out[at, k, back and not g.mirrored] = narrow(g.sweep(at, ws[k], back=back and not g.mirrored)[0])
                    except OverflowError:
                        continue  # left to the query, which knows another way
            for (at, k, back), x in out.items():
                yield pa.RecordBatch.from_pydict({"at": [at], "w": [[str(v) for v in ws[k]]], "back": [back], "size": [x.itemsize], "x": pa.array([x.tobytes()], pa.binary())})

    tasks = max(1, min(n, queries.sparkSession.sparkContext.defaultParallelism * 4))
    dealt = asked.repartition(tasks, "node", "k")  # both directions of a mirrored network are one
    rows = dealt.mapInArrow(run, "at long, w array<string>, back boolean, size long, x binary").toArrow().to_pylist()
    if sum(len(r["x"]) for r in rows) > SWEEP_BYTES:
        return None
    key, sent = uuid.uuid4().hex, queries.sparkSession.sparkContext.broadcast([(r["at"], tuple(map(int, r["w"])), r["back"], r["size"], r["x"]) for r in rows])

    def give(g: Arrays) -> None:
        if getattr(g, "given", None) != key:
            g.hold({(at, w, back): np.frombuffer(x, np.uint32 if size == 4 else np.int64) for at, w, back, size, x in sent.value})
            g.given = key

    return give


def searches_in_tasks(searches: DataFrame, d: int, arrays_of, make=None) -> DataFrame:
    """query_id, w, x, path, settled of (query_id, s, t, w, cap): every search by one task, over the arrays. ``make``:
    see ``rough_mixtures``."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out = []
            for q, s, t, w, cap in zip(*(b.column(c).to_pylist() for c in ("query_id", "s", "t", "w", "cap")), strict=True):
                one = ArrayQuery(arrays_of(), s, t, d) if make is None else make(arrays_of(), q, s, t)
                found = one.best(tuple(map(int, w)), None if cap is None else int(cap))
                out.append((q, w, *(found or (None, None)), one.settled))
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out, strict=True), (pa.int64(), pa.list_(pa.string()), _LONGS, _LONGS, pa.int64()), strict=True)], ["query_id", "w", "x", "path", "settled"])

    tasks = max(1, searches.sparkSession.sparkContext.defaultParallelism * 4)
    return searches.select("query_id", "s", "t", "w", "cap").repartition(tasks).mapInArrow(run, "query_id long, w array<string>, x array<long>, path array<long>, settled long")


def _row(q: int, s: int, t: int, a: Answer) -> tuple:
    wit = a.witnesses or [()] * len(a.members)
    members = [{"cost": list(x), "path": list(p), "witness": [str(v) for v in w]} for (x, p), w in zip(a.members, wit, strict=True)]
    facets = [{"w": [str(v) for v in w], "b": str(off)} for w, off in a.facets]
    return q, s, t, members, facets, a.searches, a.updates, a.systems, a.stages, a.rounds, a.settled, a.labels, a.seconds, a.timed_out


def _batch(rows: list[tuple]) -> pa.RecordBatch:
    columns = [pa.array(c, t) for c, t in zip(zip(*rows, strict=True), _ARROW, strict=True)]
    return pa.RecordBatch.from_arrays(columns, ["query_id", "s", "t", "members", "facets", *COUNTS, "seconds", "timed_out"])


def solve_local(edges: DataFrame, queries: DataFrame, d: int, method: str = "hull", eps: tuple[int, int] = (0, 1), order: str = "fifo", search: str = "astar", timeout_s: float | None = None, local_bytes: int = LOCAL_BYTES, arrays_of=None) -> Result:
    """Every query by one method; a graph that is too large for one task is refused. With ``arrays_of`` (see
    ``shared_arrays``) two criteria are searched over arrays."""
    tasks = max(1, edges.sparkSession.sparkContext.defaultParallelism * 4)
    asked = queries.select("query_id", "s", "t")
    give = None
    if arrays_of is not None:
        n = asked.count()
        if arrays_of.n_edges > SPLIT_EDGES and 0 < 4 * n <= tasks and timeout_s is None:
            return _solve_split(asked, method, arrays_of, max(2, tasks // (4 * n)))
        give = first_sweeps(asked, arrays_of, method) if n > 1 else None
    graph_of = shared_graph(edges, d, local_bytes) if arrays_of is None else arrays_of
    make = Query if arrays_of is None else CorridorQuery

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        graph = None
        for b in batches:
            out = []
            for q, s, t in zip(*(b.column(c).to_pylist() for c in ("query_id", "s", "t")), strict=True):
                graph = graph or graph_of()
                if give is not None:
                    give(graph)
                out.append(_row(q, s, t, answer(graph, s, t, d, method, eps, order, search, timeout_s, make)))
            if out:
                yield _batch(out)

    if arrays_of is None:
        dealt = asked.repartition(tasks, "query_id")
    else:  # a way and the way back meet in a task, which holds what it found for the other
        ends = F.greatest("s", "t"), F.least("s", "t")
        dealt = asked.repartitionByRange(2 * tasks, *ends).sortWithinPartitions(*ends, "query_id")
    return Result(dealt.mapInArrow(run, SCHEMA))


def _solve_split(asked: DataFrame, method: str, arrays_of, parts: int) -> Result:
    """A few queries with two criteria: the weights are cut into ranges, each searched by one task; what the ranges
    find is put together by the exact hull. Searches and rounds are those of all ranges."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for q, s, t, k in zip(*(b.column(c).to_pylist() for c in ("query_id", "s", "t", "part")), strict=True):
                began, g = time.monotonic(), arrays_of()
                first, second = (max(1, v) for v in g.top)
                low, high = ((second * (parts - i), first * i) for i in (k, k + 1))
                a = CorridorQuery(g, s, t, 2).within(low, high, method)
                a.seconds = time.monotonic() - began
                yield _batch([_row(q, s, t, a)])

    def put_together(key: tuple, t: pa.Table) -> pa.Table:
        found = {tuple(m["cost"]): tuple(m["path"]) for ms in t.column("members").to_pylist() for m in ms}
        cone = DualCone.from_points(sorted(found), 2)
        kept = cone.vertices()
        cone = cone if len(kept) == len(found) else DualCone.from_points([cone.points[k] for k in kept], 2)
        members = [(x, found[x]) for x in cone.points]
        total = {c: sum(t.column(c).to_pylist()) for c in (*COUNTS, "seconds")}
        names = dict(zip(COUNTS, ("searches", "updates", "systems", "stages", "rounds", "settled", "labels"), strict=True))
        out = Answer(members, sorted(cone.open_facets()), [cone.witness(k) for k in range(len(members))], seconds=total.pop("seconds"), timed_out=any(t.column("timed_out").to_pylist()), **{names[c]: v for c, v in total.items()})
        return pa.Table.from_batches([_batch([_row(*(t.column(c)[0].as_py() for c in ("query_id", "s", "t")), out)])])

    cut = asked.crossJoin(asked.sparkSession.range(parts).select(F.col("id").alias("part")))  # some tens of rows
    ranges = cut.repartitionByRange(parts, "part", "query_id").mapInArrow(run, SCHEMA)
    return Result(ranges.groupBy("query_id").applyInArrow(put_together, SCHEMA))


TRIANGLE = f"query_id long, s long, t long, members array<{MEMBER}>, facets array<struct<w:array<string>,b:string,touching:array<array<bigint>>>>, n_search long, n_update long, n_linsys long, rounds long, n_settled long, seconds double"


def _triangle_row(q: int, s: int, t: int, one: TriangleQuery, began: float, **more) -> pa.RecordBatch:
    members = [{"cost": list(x), "path": list(p), "witness": []} for x, p in one.found.items()]
    facets = [{"w": [str(v) for v in w], "b": str(b), "touching": [list(x) for x in xs]} for w, (b, xs) in one.facets.items()]
    row = {"query_id": q, "s": s, "t": t, "members": members, "facets": facets, "n_search": one.searches, "n_update": one.updates, "n_linsys": one.systems, "rounds": one.rounds, "n_settled": one.settled, "seconds": time.monotonic() - began} | more
    return pa.RecordBatch.from_arrays([pa.array([v], _TRIANGLE[c]) for c, v in row.items()], list(row))


def corner_searches(queries: DataFrame, arrays_of, corners: list, rough: bool = False) -> DataFrame:
    """A row per query and corner of triangles: what it found, and what the best ways through all nodes cost (null: no way)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for q, s, t, k in zip(*(b.column(c).to_pylist() for c in ("query_id", "s", "t", "k")), strict=True):
                began, g = time.monotonic(), arrays_of()
                one, x = TriangleQuery(g, s, t), None
                if s == t:
                    one.found[one.zero] = (s,)
                elif one.a is not None and one.b is not None:
                    x, _ = one.corner(g, corners[k])
                    x = None if not one.found else MixtureQuery.rough(x) if rough else narrow(x)
                yield _triangle_row(q, s, t, one, began, k=k, through=None if x is None else x.tobytes(), size=0 if x is None else x.itemsize)

    first = queries.select("query_id", "s", "t").crossJoin(queries.sparkSession.range(len(corners)).withColumnRenamed("id", "k"))  # some tens of rows a query
    dealt = first.repartition(4 * len(corners), "query_id", "k").mapInArrow(run, TRIANGLE + ", k long, through binary, size long")
    return stored(dealt, "corners")


def rough_mixtures(queries: DataFrame, arrays_of, corners: list, cells: list):
    """A function that makes a query whose searches look only where its corners' values leave room, in a task."""
    first = corner_searches(queries, arrays_of, corners, rough=True)
    told: dict[int, list] = {}
    for r in first.where("through IS NOT NULL").select("query_id", "k", "members.cost", "through").orderBy("query_id", "k").toArrow().to_pylist():
        told.setdefault(r["query_id"], []).append((r["through"], r["cost"]))
    discard(first)
    sent = queries.sparkSession.sparkContext.broadcast(told)

    def make(g: Arrays, q: int, s: int, t: int) -> ArrayQuery:
        if q not in sent.value:
            return ArrayQuery(g, s, t, 3)
        through = [np.frombuffer(x, np.float32) for x, _ in sent.value[q]]
        return MixtureQuery(g, s, t, corners, cells, through, sorted({tuple(x) for _, xs in sent.value[q] for x in xs}))

    return make


def solve_triangles(queries: DataFrame, arrays_of, corners: list, cells: list) -> Result:
    """Three criteria, exact: first the corners of the triangles are searched over the whole network, then every triangle
    by one task, which gets what the corners' searches say about all nodes. Searches and rounds are those of all triangles."""
    spark = queries.sparkSession

    def in_triangles(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for k in range(batch.num_rows):
                r = {c: batch.column(c)[k].as_py() for c in batch.schema.names}
                began, g = time.monotonic(), arrays_of()
                one = TriangleQuery(g, r["s"], r["t"])
                through = [wide(np.frombuffer(r[f"through{i}"], np.uint32 if r[f"size{i}"] == 4 else np.int64)) for i in range(3)]
                one.solve(Triangle(tuple(corners[i] for i in cells[r["part"]]), g, through, sorted(map(tuple, r["points"]))))
                yield _triangle_row(r["query_id"], r["s"], r["t"], one, began)

    def put_together(key: tuple, t: pa.Table) -> pa.Table:
        found = {tuple(m["cost"]): tuple(m["path"]) for ms in t.column("members").to_pylist() for m in ms}
        facets = ((tuple(map(int, f["w"])), int(f["b"]), map(tuple, f["touching"])) for fs in t.column("facets").to_pylist() for f in fs)
        out = together(found, facets) if found else Answer()
        names = {"n_search": "searches", "n_update": "updates", "n_linsys": "systems", "rounds": "rounds", "n_settled": "settled", "seconds": "seconds"}
        for c, name in names.items():
            setattr(out, name, sum(t.column(c).to_pylist()))
        out.labels = out.settled
        return pa.Table.from_batches([_batch([_row(*(t.column(c)[0].as_py() for c in ("query_id", "s", "t")), out)])])

    asked = queries.select("query_id", "s", "t")
    first = corner_searches(queries, arrays_of, corners)
    points = first.select("query_id", F.explode("members.cost").alias("x")).groupBy("query_id").agg(F.collect_set("x").alias("points"))
    cut = asked.crossJoin(spark.createDataFrame([(k, *ks) for k, ks in enumerate(cells)], "part long, k0 long, k1 long, k2 long")).join(points, "query_id")
    for i in range(3):
        at = first.where("through IS NOT NULL").select("query_id", F.col("k").alias(f"k{i}"), F.col("through").alias(f"through{i}"), F.col("size").alias(f"size{i}"))
        cut = cut.join(at, ["query_id", f"k{i}"])
    rest = cut.repartition(4 * len(cells), "query_id", "part").mapInArrow(in_triangles, TRIANGLE)
    every = first.select(*rest.columns).unionByName(rest)
    return Result(every.groupBy("query_id").applyInArrow(put_together, SCHEMA))


_LONGS = pa.list_(pa.int64())
_ARROW = [pa.int64()] * 3 + [pa.list_(pa.struct([("cost", _LONGS), ("path", _LONGS), ("witness", pa.list_(pa.string()))])), pa.list_(pa.struct([("w", pa.list_(pa.string())), ("b", pa.string())]))] + [pa.int64()] * 7 + [pa.float64(), pa.bool_()]

_TEXTS = pa.list_(pa.string())
_TRIANGLE = {c: pa.int64() for c in ("query_id", "s", "t", "n_search", "n_update", "n_linsys", "rounds", "n_settled", "k", "size")} | {
    "members": _ARROW[3],
    "facets": pa.list_(pa.struct([("w", _TEXTS), ("b", pa.string()), ("touching", pa.list_(_LONGS))])),
    "seconds": pa.float64(),
    "through": pa.binary(),
}

STATE = "query_id long, s long, t long, state string, w array<string>, cap string"


def _open(state: dict, d: int, eps: tuple[int, int]) -> HullSearch:
    run = HullSearch(d, lambda w, cap: None, eps, ORDER)
    if "facets" in state:  # the cone as it was left
        run.cone.points, run.cone.created = [tuple(p) for p in state["points"]], state["created"]
        run.cone.facets = {(tuple(map(int, w)), int(b)): int(mask, 16) for w, b, mask in state["facets"]}
    else:
        for p in state["points"]:
            run.cone.add(tuple(p))
    run.known = {tuple(map(int, k.split(","))): None if v is None else int(v) for k, v in state["known"].items()}
    run.open = sorted(f for f in run.cone.open_facets() if any(f[0])) if state["points"] else []
    run.close_known()
    return run


def _step(d: int, eps: tuple[int, int]):
    """One hull update of one query: its state and the answers to its searches in, the new state and searches out."""
    num, den = eps

    def run(key: tuple, t: pa.Table) -> pa.Table:
        first = {c: t.column(c)[0].as_py() for c in ("query_id", "s", "t", "state", "elapsed")}
        state = json.loads(first["state"])
        hull = _open(state, d, eps)
        rows = zip(*(t.column(c).to_pylist() for c in ("w", "x", "path", "settled")), strict=True)
        told = sorted((tuple(map(int, w)), x, path, n) for w, x, path, n in rows if w is not None)
        offset = {w: b for w, b in hull.open}
        for w, x, path, n in told:
            state["searches"] += 1
            state["settled"] += n or 0
            if x is None:
                hull.known[w] = None
                continue
            x = tuple(x)
            if not hull.cone.points:  # the first search of a query
                hull.known[w] = dot(w, x)
                new = True
            else:
                hull.known[w] = dot(w, x)
                b = min(offset[w], *(dot(w, p) for p in hull.cone.points))
                new = is_outside(w, b, x, eps) and x not in hull.cone.points
            if new:
                hull.cone.add(x)
                state["points"].append(list(x))
                state["paths"].append(path)
                state["updates"] += 1
        state["facets"] = [([str(v) for v in w], str(b), f"{mask:x}") for (w, b), mask in hull.cone.facets.items()]
        state["created"] = hull.cone.created
        state["known"] = {",".join(map(str, k)): None if v is None else str(v) for k, v in hull.known.items()}
        if told:
            state["rounds"] += 1
            state["seconds"] = first["elapsed"]
        ask = dict(_open(state, d, eps).open) if state["points"] else {}
        ask = {w: b for w, b in ask.items() if w not in hull.known}
        state["open"] = len(ask)
        return _asking(first, state, [(w, -(-den * b // (den + num))) for w, b in sorted(ask.items())])

    return run


def _asking(first: dict, state: dict, ask: list) -> pa.Table:
    """The state of a query and its next searches (w, cap)."""
    asked = [([str(v) for v in w], str(cap)) for w, cap in ask] or [(None, None)]
    n = len(asked)
    ends = {c: pa.array([first[c]] * n, pa.int64()) for c in ("query_id", "s", "t")}
    w, cap = (pa.array([r[i] for r in asked], k) for i, k in ((0, pa.list_(pa.string())), (1, pa.string())))
    return pa.table({**ends, "state": [json.dumps(state)] + [""] * (n - 1), "w": w, "cap": cap})


def _step_bicriteria(key: tuple, t: pa.Table) -> pa.Table:
    """The same for the two-criteria method: an interval whose chord finds a vector is split at it."""
    first = {c: t.column(c)[0].as_py() for c in ("query_id", "s", "t", "state", "elapsed")}
    state = json.loads(first["state"])
    rows = zip(*(t.column(c).to_pylist() for c in ("w", "x", "path", "settled")), strict=True)
    told = {tuple(map(int, w)): (x, path, n) for w, x, path, n in rows if w is not None}
    chord = lambda a, b: reduced((a[1] - b[1], b[0] - a[0]))
    found = {tuple(p): q for p, q in zip(state["points"], state["paths"], strict=True)}
    if told:
        state["searches"] += len(told)
        state["settled"] += sum(n or 0 for _, _, n in told.values())
        state["rounds"], state["seconds"] = 1, first["elapsed"]
        found |= {tuple(x): path for x, path, _ in told.values() if x is not None}
        if "work" in state:
            hit = [(a, tuple(told[chord(a, b)][0]), b) for a, b in state["work"] if told[chord(a, b)][0] is not None]
            work = [pair for a, x, b in hit for pair in ((a, x), (x, b))]
        else:
            work = [(min(found), max(found))] if len(found) == 2 else []
        state["work"] = work
        state["points"], state["paths"] = sorted(found), [found[p] for p in sorted(found)]
        state["updates"] = len(found)
    work = state.get("work", [])
    state["open"] = len(work)
    return _asking(first, state, [(w, dot(w, a)) for w, a in ((chord(a, b), a) for a, b in work)])


def iterate(edges: DataFrame, queries: DataFrame, d: int, eps: tuple[int, int] = (0, 1), max_rounds: int | None = None, state: DataFrame | None = None, search: str = "astar", arrays_of=None, method: str = "hull", make=None) -> Iterator[tuple[int, DataFrame, bool]]:
    """(round, state, done): the state has one row per query with text in ``state`` and a row per open search.

    Every member in a state is final. Rounds are stored, so a run may stop, and another go on from its last ``state``.
    ``search``: astar with bounds per target, dijkstra without. With ``arrays_of`` (see ``shared_arrays``) tasks search
    over the whole network, without it joins do.
    """
    begin = json.dumps({"points": [], "paths": [], "known": {}, "searches": 0, "updates": 0, "rounds": 0, "settled": 0, "seconds": 0.0, "open": 1})
    if method == "bicriteria":  # the ends; what puts any difference of c2 before all of c1's is above every path's c1
        most = 1 + (edges.groupBy("src").agg(F.max(F.col("cost")[0]).alias("c")).agg(F.sum("c")).first()[0] or 0)
        starts = [(1, 0), (1, most)]
    else:
        starts = [(1,) * d]
    asks = F.array(*(F.struct(F.lit(begin if k == 0 else "").alias("state"), F.array(*(F.lit(str(v)) for v in w)).alias("w")) for k, w in enumerate(starts)))
    asked = queries.select("query_id", "s", "t", F.explode(asks).alias("a")).select("query_id", "s", "t", "a.state", "a.w", F.lit(None).cast("string").alias("cap"))
    asked = stored(asked, "state") if state is None else state
    began = time.monotonic()
    targets = queries.select(F.col("t").alias("target")).distinct()
    bounds = stored(lower_bounds(edges, targets, d), "bounds") if search == "astar" and arrays_of is None else None
    step = _step_bicriteria if method == "bicriteria" else _step(d, eps)
    n = 0
    while True:
        n += 1
        if arrays_of is None:
            searches = stored(asked.where("w IS NOT NULL").withColumn("search_id", F.monotonically_increasing_id()), "searches")
            labels = S.frontier_search(edges, searches, d, bounds)
            found = S.answers(labels, searches, d)
            paths = S.trace(labels, searches.select("search_id", F.col("t").alias("node")))
            full = found.join(paths, "search_id", "left").select("search_id", "x", "path")
            work = labels.groupBy("search_id").agg(F.count(F.lit(1)).alias("settled"))
            back = searches.select("search_id", "query_id", "w").join(full, "search_id", "left").join(work, "search_id", "left")
        else:
            searches, labels = None, stored(searches_in_tasks(asked.where("w IS NOT NULL"), d, arrays_of, make), "found")
            back = labels
        head = asked.where("state != ''").select("query_id", "s", "t", "state", F.lit(time.monotonic() - began).alias("elapsed"))
        joined = head.join(back.select("query_id", "w", "x", "path", "settled"), "query_id", "left")
        asked = stored(joined.groupBy("query_id").applyInArrow(lambda k, t: step(k, t), STATE), "state")
        discard(labels, searches)
        done = asked.where("w IS NOT NULL").isEmpty()
        yield n, asked, done
        if done or max_rounds is not None and n >= max_rounds:
            discard(bounds)
            return


def solve_rounds(edges: DataFrame, queries: DataFrame, d: int, eps: tuple[int, int] = (0, 1), max_rounds: int | None = None, search: str = "astar", timeout_s: float | None = None, arrays_of=None, method: str = "hull", make=None) -> Result:
    """All queries together. The time of a query is that until its last round; with ``timeout_s`` the run stops
    after the round in which it is over, and what is still open counts as timed out."""
    if search not in ("astar", "dijkstra"):
        raise ValueError(f"no search {search} in rounds")
    state, began = None, time.monotonic()
    for _, state, _ in iterate(edges, queries, d, eps, max_rounds, search=search, arrays_of=arrays_of, method=method, make=make):
        if timeout_s is not None and time.monotonic() - began > timeout_s:
            break
    return Result(finish(state, d, eps))


def finish(state: DataFrame, d: int, eps: tuple[int, int] = (0, 1)) -> DataFrame:
    """Answers in the common form from the state of a round."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out = []
            for q, s, t, text in zip(*(b.column(c).to_pylist() for c in ("query_id", "s", "t", "state")), strict=True):
                st = json.loads(text)
                hull = _open(st, d, eps)
                wit = [hull.cone.witness(k) for k in range(len(st["points"]))]
                members = sorted(({"cost": x, "path": p, "witness": [str(v) for v in w]} for x, p, w in zip(st["points"], st["paths"], wit, strict=True)), key=lambda m: m["cost"])
                facets = [{"w": [str(v) for v in w], "b": str(off)} for w, off in sorted(hull.cone.open_facets())]
                # rounds of the hull are those after the first search
                out.append((q, s, t, members, facets, st["searches"], st["updates"], hull.cone.created, 0, max(0, st["rounds"] - 1), st["settled"], st["settled"], st["seconds"], bool(st["open"])))
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out, strict=True), _ARROW, strict=True)], ["query_id", "s", "t", "members", "facets", *COUNTS, "seconds", "timed_out"])

    return state.where("state != ''").select("query_id", "s", "t", "state").mapInArrow(run, SCHEMA)


@dataclass
class Sent:
    """A network that has been stored and measured, and its arrays once they have been sent: for several calls."""

    edges: DataFrame
    form: tuple
    arrays_of: object = None


def send(edges: DataFrame, d: int) -> Sent:
    edges = stored(edges, "network")  # read several times
    return Sent(edges, array_form(edges, d))


def linear_paths(edges: DataFrame | Sent, queries: DataFrame, d: int, eps: tuple[int, int] = (0, 1), engine: str = "auto", order: str = ORDER, search: str = "astar", max_rounds: int | None = None, timeout_s: float | None = None, local_bytes: int = LOCAL_BYTES, method: str = "hull") -> Result:
    """The library's entry: members, facets and measures of the linear path skylines of all queries.

    All engines ask for all open facets of a round and take the answers in order of their weights, so they give
    the same members, tolerant ones too, and ``auto`` may choose by the graph's size. What only one engine can do
    (another order, a search from both ends; a limit of rounds) has to name it. ``method``: hull, or bicriteria for two
    criteria, which has no rounds of joins. ``edges``: a network, or one that ``send`` has prepared for several calls.
    """
    if method not in ("hull", "bicriteria") or method == "bicriteria" and (d != 2 or engine == "rounds"):
        raise ValueError(f"no method {method} for {d} criteria and engine {engine}")
    sent = edges if isinstance(edges, Sent) else Sent(edges, None)
    edges, form = sent.edges, sent.form
    if engine == "auto":
        if order != ORDER or search == "bidirectional":
            raise ValueError(f"order {order} and search {search} need engine='local'")
        if form is None:
            sent = send(edges, d)
            edges, form = sent.edges, sent.form
        if form[0] <= ONE_TASK_EDGES and form[0] * 8 * (2 + d) <= local_bytes and max_rounds is None:
            engine = "local"
        else:
            engine = "shared" if form[1] <= local_bytes and search == "astar" and max_rounds is None else "rounds"
    if engine == "local":
        if max_rounds is not None:
            raise ValueError("a limit of rounds needs engine='rounds'")
        return solve_local(edges, queries, d, method, eps, order, search, timeout_s, local_bytes)
    if order != ORDER:
        raise ValueError(f"no order {order} in rounds")
    if engine == "shared":
        if search != "astar":
            raise ValueError(f"no search {search} over arrays")
        arrays_of = sent.arrays_of = sent.arrays_of or shared_arrays(edges, d, local_bytes, form)
        if d == 2 and eps[0] == 0 and max_rounds is None:
            return solve_local(edges, queries, d, method, eps, order, search, timeout_s, arrays_of=arrays_of)
        make = None
        if d == 3 and max_rounds is None and timeout_s is None and arrays_of.n_edges > TRIANGLE_EDGES:
            n, tasks = max(1, queries.count()), edges.sparkSession.sparkContext.defaultParallelism * (2 if eps[0] else 4)
            corners, cells = lattice(arrays_of.top, math.isqrt((tasks - 1) // n) + 1)
            if max(dot(w, arrays_of.top) for w in corners) * arrays_of.most_nodes < FAR:  # otherwise in integers of any size
                if not eps[0]:
                    return solve_triangles(queries, arrays_of, corners, cells)
                if n * len(corners) * arrays_of.most_nodes * 4 <= SWEEP_BYTES:
                    make = rough_mixtures(queries, arrays_of, corners, cells)
        return solve_rounds(edges, queries, d, eps, max_rounds, search, timeout_s, arrays_of, method, make)
    if method != "hull":
        raise ValueError(f"no method {method} in rounds")
    return solve_rounds(edges, queries, d, eps, max_rounds, search, timeout_s)


def path_cost(members: DataFrame, edges: DataFrame, d: int) -> DataFrame:
    """query_id, member_id, cost summed again from the edges of each path; of parallel edges the least in order."""
    steps = members.select("query_id", "member_id", F.explode(F.arrays_zip(F.slice("path", 1, F.size("path") - 1).alias("u"), F.slice("path", 2, F.size("path") - 1).alias("v"))).alias("e"))
    least = edges.groupBy("src", "dst").agg(F.min(F.slice("cost", 1, d)).alias("cost"))
    joined = steps.join(least, (F.col("e.u") == F.col("src")) & (F.col("e.v") == F.col("dst")))
    return joined.groupBy("query_id", "member_id").agg(F.array(*(F.sum(F.col("cost")[i]) for i in range(d))).alias("cost"))
