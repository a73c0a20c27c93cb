"""Engines over arrays, for programs with an array form and vertices whose values fit a broadcast.

Vertices are numbered by ascending id. Edges are laid out once, in cells: a cell holds the edges into a range of vertices,
sorted by target, as packed numbers of sources and weights. An iteration of a restart is then one job without a shuffle,
in which a cell makes the aggregates of its vertices from the broadcast values; refinement adds up those of two layouts,
the old edges and the changed ones. Tables and results are those of the engines over columns, bit for bit.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..graph import Graph
from ..packed import count as counted_edges
from ..packed import each, is_packed
from ..program import VertexProgram
from ..store import Store
from .common import Run, fits

#: Edges of a cell, about, edges that are worked on at once, and edges that a task holds before it packs them.
CELL_EDGES, CHUNK, HELD = 1 << 18, 1 << 15, 1 << 20

Arrays = dict[str, np.ndarray]
#: What an edge is packed as.
PACKED = {"i": np.int32, "j": np.int32, "w": np.int64, "come": np.int8}


class At:
    """Arrays at some places, each gathered where it is asked for."""

    def __init__(self, arrays: Arrays, places: np.ndarray):
        self.arrays, self.places = arrays, places

    def __getitem__(self, name: str) -> np.ndarray:
        return self.arrays[name].take(self.places)


@dataclass
class Laid:
    """``edges`` edges, or fewer, in ``count`` cells; ``ids``: those of the numbered vertices; ``starts``: the number of the
    first vertex of each cell, and the end."""

    cells: DataFrame
    ids: np.ndarray
    count: int
    edges: int
    starts: np.ndarray
    store: Store


def suits(program: VertexProgram, graph: Graph, rows: int) -> bool:
    """Whether the program has an array form, and old and new values of so many vertices fit a broadcast."""
    whole = all(kind == "bigint" for _, kind in graph.edges.dtypes)
    return program.arrays is not None and whole and fits(16 * rows * (len(program.values) + len(program.slots)))


def _by_id(frame: DataFrame) -> pa.Table:
    return frame.toArrow().sort_by("id")


def _numbers(table: pa.Table, names) -> Arrays:
    """Columns as arrays; whole numbers with nulls become doubles with NaN."""
    return {n: table[n].to_numpy() for n in names}


def _at(ids: np.ndarray, wanted: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Numbers of ids, and whether they are there."""
    if not len(ids):
        return np.zeros(len(wanted), np.int64), np.zeros(len(wanted), bool)
    at = np.minimum(np.searchsorted(ids, wanted), len(ids) - 1)
    return at, ids[at] == wanted


def _order(keys: np.ndarray, most: int) -> np.ndarray:
    """The stable order of keys from 0 to ``most``; short ones are sorted by their digits."""
    return np.argsort(keys.astype(np.uint16) if most < 1 << 16 else keys, kind="stable")


def _by_cell(parts: list[Arrays], count: int, n: int) -> pa.RecordBatch:
    """A row for each cell that has edges: theirs, packed."""
    whole = {x: np.concatenate([part[x] for part in parts]) for x in PACKED}
    cell = whole["j"].astype(np.int64) * count // n
    order = _order(cell, count)
    cell = cell[order]
    heads = np.flatnonzero(np.r_[True, cell[1:] != cell[:-1]])
    ends = [*heads[1:].tolist(), len(cell)]
    out: dict = {"cell": cell[heads].astype(np.int32)}
    for x, values in whole.items():
        values = values[order]
        out[x] = pa.array([values[a:b].tobytes() for a, b in zip(heads.tolist(), ends)], pa.binary())
    return pa.RecordBatch.from_pydict(out)


def _narrow(cell: Arrays, lo: int, hi: int) -> Arrays:
    """The edges into vertices from lo to hi, in fewer bytes where they fit: targets counted from lo, short weights."""
    w = cell["w"]
    short = bool(len(w)) and -(1 << 31) <= w.min() and w.max() < 1 << 31
    return cell | {"j": (cell["j"] - lo).astype(np.uint16) if hi - lo <= 1 << 16 else cell["j"], "w": w.astype(np.int32) if short else w}


def _wide(raw: dict[str, pa.Buffer], first: int) -> tuple[Arrays, int]:
    """The edges of a cell, and what its targets are counted from; the bytes tell how narrow they are."""
    n = raw["i"].size // 4
    near, short = n and raw["j"].size == 2 * n, n and raw["w"].size == 4 * n
    kinds = PACKED | {"j": np.uint16 if near else np.int32, "w": np.int32 if short else np.int64}
    return {x: np.frombuffer(raw[x], kind) for x, kind in kinds.items()}, 0 if near else first


def lay(edges: DataFrame, ids: np.ndarray, store: Store, name: str) -> Laid:
    """edges: src, dst, w and perhaps come, in rows or packed. Edges of vertices that aren't numbered go. One shuffle, of
    edges that each task has packed by cell."""
    spark, n, packed, signed = edges.sparkSession, len(ids), is_packed(edges), "come" in edges.columns
    total = counted_edges(edges) if packed else edges.count()
    count = max(3 * spark.sparkContext.defaultParallelism, -(-total // CELL_EDGES))
    known = spark.sparkContext.broadcast(ids)
    kind = "cell int, i binary, j binary, w binary, come binary"

    def read(batch: pa.RecordBatch) -> list[Arrays]:
        return [{x: batch.column(x).to_numpy(zero_copy_only=False) for x in batch.schema.names}]

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parts, held = [], 0
        for part in chain.from_iterable(map(each if packed else read, batches)):
            (i, a), (j, b) = (_at(known.value, part[x]) for x in ("src", "dst"))
            there = a & b
            part = {"i": i, "j": j, "come": np.zeros(len(i), bool)} | part
            parts.append({x: part[x][there].astype(kind) for x, kind in PACKED.items()})
            held += len(parts[-1]["i"])
            if held >= HELD:
                yield _by_cell(parts, count, n)
                parts, held = [], 0
        if held:
            yield _by_cell(parts, count, n)

    def pack(group: pa.Table) -> pa.Table:
        cell = group["cell"][0].as_py()
        lo, hi = _bounds(cell, count, n)
        whole = {x: np.frombuffer(b"".join(group[x].to_pylist()), kind) for x, kind in PACKED.items()}
        order = _order(whole["j"] - lo, hi - lo)
        whole = _narrow({x: v[order] for x, v in whole.items() if signed or x != "come"}, lo, hi)
        return pa.table({"cell": pa.array([cell], pa.int32()), **{x: pa.array([whole[x].tobytes() if x in whole else b""], pa.binary()) for x in PACKED}})

    placed = edges.select("src", "dst", "w", *["come"] * signed).mapInArrow(place, kind)
    # a cell without edges has vertices too
    empty = spark.range(count).selectExpr("cast(id as int) as cell", *[f"cast('' as binary) as {x}" for x in PACKED])
    cells = placed.unionByName(empty).repartition(count, "cell").groupBy("cell").applyInArrow(pack, kind)
    kept = store.keep(cells, name)
    known.destroy()
    return Laid(kept, ids, count, total, -(-np.arange(count + 1) * n // count), store)


def _laid(graph: Graph, ids: np.ndarray) -> Laid:
    """The graph's edges, laid out once for all runs on it, in a store of their own."""
    if graph.laid is None or not np.array_equal(graph.laid.ids, ids):
        store = Store(graph.edges.sparkSession, "cells")
        laid = _merged(graph, ids, store)
        graph.laid = lay(graph.edges if graph.packed is None else graph.packed, ids, store, "cells") if laid is None else laid
    return graph.laid


def _merged(graph: Graph, ids: np.ndarray, store: Store) -> Laid | None:
    """The layout of a graph from that of the graph before its last batch: each cell drops and takes in edges where it is.
    None where there is no such layout, vertices went, cells would grow too large, or the batch doesn't fit a broadcast."""
    old = graph.before[0].laid if graph.before else None
    if old is None or not len(old.ids) or not _at(ids, old.ids)[1].all():
        return None
    batch = graph.before[1]
    more = batch.added.count()
    if old.edges + more > 2 * CELL_EDGES * old.count or not fits(16 * (more + batch.deleted.count())):
        return None

    def placed(edges: DataFrame, *names: str) -> Arrays:
        """Edges between numbered vertices by target and source."""
        table = edges.select("src", "dst", *names).toArrow()
        (i, a), (j, b) = (_at(ids, table[x].to_numpy()) for x in ("src", "dst"))
        there = np.flatnonzero(a & b)
        order = there[np.lexsort((i[there], j[there]))]
        return {"i": i[order].astype(np.int32), "j": j[order].astype(np.int32), **{x: table[x].to_numpy()[order] for x in names}}

    spark, n, place = old.cells.sparkSession, len(ids), np.append(np.searchsorted(ids, old.ids), len(ids))
    starts = np.r_[0, place[old.starts[1:-1]], n]
    gone = placed(batch.deleted)
    known = spark.sparkContext.broadcast((place.astype(np.int32), old.starts, starts, placed(batch.added, "w"), gone["j"].astype(np.int64) * n + gone["i"]))

    def merge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        place, before, starts, added, gone = known.value
        for batch in batches:
            for row in range(batch.num_rows):
                number = batch.column("cell")[row].as_py()
                lo, hi = starts[number : number + 2]
                cell, first = _wide({x: batch.column(x)[row].as_buffer() for x in PACKED}, before[number])
                i, j = place[cell["i"]], place[cell["j"].astype(np.int64) - first + before[number]]
                stay = ~_at(gone, j.astype(np.int64) * n + i)[1]
                new = slice(*np.searchsorted(added["j"], (lo, hi)))
                whole = {x: np.concatenate([v[stay], added[x][new]]) for x, v in (("i", i), ("j", j), ("w", cell["w"].astype(np.int64)))}
                order = _order(whole["j"] - lo, hi - lo)
                whole = _narrow({x: v[order] for x, v in whole.items()}, lo, hi)
                yield pa.RecordBatch.from_pydict({"cell": pa.array([number], pa.int32()), **{x: pa.array([whole[x].tobytes() if x in whole else b""], pa.binary()) for x in PACKED}})

    cells = store.keep(old.cells.mapInArrow(merge, "cell int, i binary, j binary, w binary, come binary"), "cells")
    known.destroy()
    return Laid(cells, ids, old.count, old.edges + more, starts, store)


def _sums(batch: pa.RecordBatch, row: int, first: int, size: int, slots: tuple[str, ...], send: Callable) -> tuple[Arrays, np.ndarray]:
    """Sums of contributions into the vertices from number ``first`` on, and how many there are of them. ``send`` gives
    those of some edges (sources, weights, come): kept edges or None for all, slots, counts or None where each is 1."""
    cell, first = _wide({x: batch.column(x)[row].as_buffer() for x in PACKED}, first)
    i, j, w, come = (cell[x] for x in PACKED)
    sums, n = {s: np.zeros(size, np.int64) for s in slots}, np.zeros(size, np.int64)
    for a in range(0, len(i), CHUNK):
        part = slice(a, a + CHUNK)
        kept, sent, times = send(i[part].astype(np.intp), w[part].astype(np.int64, copy=False), come[part])
        to = j[part] if kept is None else j[part][kept]
        if not len(to):
            continue
        heads = np.flatnonzero(np.r_[True, to[1:] != to[:-1]])
        n_to = np.diff(heads, append=len(to)) if times is None else np.add.reduceat(times, heads)
        to = to[heads].astype(np.intp) - first
        for s in slots:
            sums[s][to] += np.add.reduceat(sent[s], heads)
        n[to] += n_to
    return sums, n


def _bounds(cell: int, count: int, n: int) -> tuple[int, int]:
    """Numbers of the vertices of a cell: those with number * count // n = cell."""
    return -(-cell * n // count), -(-(cell + 1) * n // count)


class _Iterations:
    """The aggregates of a run's iterations as they come, kept by one write for as many as fit a broadcast. table: id,
    attributes and d, which go with each iteration's slots."""

    def __init__(self, table: pa.Table, kind: str, slots: tuple[str, ...], store: Store):
        self.table, self.kind, self.slots, self.store = table, f"iter int, {kind}, " + ", ".join(f"{s} bigint" for s in slots), slots, store
        self.held: list[Arrays] = []
        self.kept: list[DataFrame] = []

    def put(self, sums: Arrays) -> None:
        self.held.append(sums)
        if not fits(8 * self.table.num_rows * len(self.slots) * (len(self.held) + 1)):
            self.flush()

    def flush(self) -> None:
        if not self.held:
            return
        spark, first = self.store.spark, len(self.kept) + 1
        known = spark.sparkContext.broadcast((self.table, self.held))

        def emit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            table, held = known.value
            for batch in batches:
                for i in batch.column("id").to_pylist():
                    out = table.add_column(0, "iter", pa.array(np.full(table.num_rows, first + i, np.int32)))
                    for s, x in held[i].items():
                        out = out.append_column(s, pa.array(x))
                    yield from out.to_batches()

        n = len(self.held)
        whole = self.store.keep(spark.range(0, n, 1, n).mapInArrow(emit, self.kind), f"iter={first}-{first + n - 1}")
        self.kept += [whole.where(f"iter = {first + i}").drop("iter") for i in range(n)]
        self.held = []
        known.destroy()


def _worked(spark, edges: list[int]) -> list[DataFrame]:
    """(iter, edges) of each iteration."""
    return [spark.createDataFrame([(i + 1, n) for i, n in enumerate(edges)], "iter int, edges bigint")]


def run_full(graph: Graph, program: VertexProgram, iterations: int, start: DataFrame | None, store: Store, base: DataFrame) -> Run:
    """The restart of ``full.run_full``; base: its kept iteration 0."""
    spark, p = base.sparkSession, program
    table = _by_id(base)
    ids, own, d = table["id"].to_numpy(), _numbers(table, p.attributes), table["d"].to_numpy()
    laid = _laid(graph, ids)
    whole, contribute, starts = spark.sparkContext.broadcast((own, d)), p.arrays.contribute, laid.starts
    values = p.arrays.initial(own)
    if start is not None:
        values = p.arrays.finalize(_filled(start, p, ids), own)
    found, work = _Iterations(table, ", ".join(f"{x} {y}" for x, y in base.dtypes), p.slots, store), []
    for k in range(iterations):
        now = spark.sparkContext.broadcast(values)

        def step(batches: Iterator[pa.RecordBatch], now=now) -> Iterator[pa.RecordBatch]:
            (own, d), values = whole.value, now.value
            send = lambda i, w, _: (None, contribute(At(values, i), d.take(i) if p.uses_degree else 0, w, At(own, i)), None)
            for batch in batches:
                for row in range(batch.num_rows):
                    cell = batch.column("cell")[row].as_py()
                    lo, hi = starts[cell : cell + 2].tolist()
                    if lo < hi:
                        sums, times = _sums(batch, row, lo, hi - lo, p.slots, send)
                        yield pa.RecordBatch.from_pydict({"at": np.arange(lo, hi), **sums, "n": times})

        sums, n = _collected(laid.cells.mapInArrow(step, ", ".join(f"{x} bigint" for x in ("at", *p.slots, "n"))), p, len(ids))
        found.put(sums)
        work.append(n)
        if k + 1 < iterations:
            values = p.arrays.finalize(sums, own)
        now.destroy()
    found.flush()
    whole.destroy()
    slim = [base, *found.kept]
    return Run(graph, p, iterations, [lambda x=x: x for x in slim], store, _worked(spark, work), merged=True)


def _collected(parts: DataFrame, program: VertexProgram, n: int) -> tuple[Arrays, int]:
    """Sums of the slots of the numbered vertices (at), and all contributions (n)."""
    table = parts.toArrow()
    at, out = table["at"].to_numpy(), {s: np.zeros(n, np.int64) for s in program.slots}
    for s in program.slots:
        np.add.at(out[s], at, table[s].to_numpy())
    return out, int(table["n"].to_numpy().sum())


def _filled(state: DataFrame, program: VertexProgram, ids: np.ndarray) -> Arrays:
    """Slots of the numbered vertices; 0 where the state has none."""
    table = state.select("id", *program.slots).toArrow()
    at, there = _at(ids, table["id"].to_numpy())
    out = {s: np.zeros(len(ids), np.int64) for s in program.slots}
    for s in program.slots:
        out[s][at[there]] = table[s].fill_null(0).to_numpy()[there]
    return out


def refine(change, iterations: int) -> Run:
    """The refinement of ``refine.refine`` by differences. What cells find of the changes of an iteration's aggregates is
    added up and put on top of the old ones, so that no overlays remain."""
    run, p, store = change.run, change.program, change.store
    spark = store.spark
    table = _by_id(change.base)
    ids, own = table["id"].to_numpy(), _numbers(table, p.attributes)
    before, after = (table[x].to_numpy() for x in ("d_old", "d_new"))
    laid = _laid(run.graph, _by_id(run.state(0).select("id"))["id"].to_numpy())
    fresh = lay(change.changed, ids, store, "cells-changed")
    both = laid.cells.withColumn("new", F.lit(False)).unionByName(fresh.cells.withColumn("new", F.lit(True)))
    frame = spark.sparkContext.broadcast((np.searchsorted(ids, laid.ids), own, before, after))
    contribute, starts = p.arrays.contribute, (laid.starts, fresh.starts)
    old = new = p.arrays.initial(own)
    stays = np.flatnonzero(table["stays"].to_numpy())
    left = table.select(["id", *p.attributes, "d_new"]).rename_columns(["id", *p.attributes, "d"]).take(stays)
    kinds = dict(change.base.dtypes)
    found, work = _Iterations(left, ", ".join(f"{x} {kinds.get(x, 'bigint')}" for x in left.column_names), p.slots, store), []
    for k in range(iterations):
        moved = before != after
        for v in p.values:
            moved = moved | ~((new[v] == old[v]) | (np.isnan(new[v]) & np.isnan(old[v])))
        now = spark.sparkContext.broadcast((old, new, moved))

        def step(batches: Iterator[pa.RecordBatch], now=now) -> Iterator[pa.RecordBatch]:
            (place, own, before, after), (old, new, moved) = frame.value, now.value
            shown = moved[place]
            of = lambda values, d, i, w: contribute(At(values, i), d.take(i) if p.uses_degree else 0, w, At(own, i))

            def exchanged(i, w, _):
                """Along all edges that moved sources had."""
                kept = np.flatnonzero(shown[i])
                i, w = place[i[kept]], w[kept]
                a, b = of(new, after, i, w), of(old, before, i, w)
                return kept, {s: a[s] - b[s] for s in p.slots}, None

            def direct(i, w, come):
                """What is sent now comes along added edges and is taken back along deleted ones; the latter count once."""
                sign = np.where(come, 1, -1)
                return None, {s: x * sign for s, x in of(new, after, i, w).items()}, np.where((come != 0) | ~moved[i], 1, 0)

            for batch in batches:
                for row in range(batch.num_rows):
                    added = batch.column("new")[row].as_py()
                    first, send = (starts[1], direct) if added else (starts[0], exchanged)
                    cell = batch.column("cell")[row].as_py()
                    lo, hi = first[cell : cell + 2].tolist()
                    if lo < hi:
                        sums, times = _sums(batch, row, lo, hi - lo, p.slots, send)
                        hit = np.flatnonzero(np.any([times != 0, *[x != 0 for x in sums.values()]], 0))
                        at = np.arange(lo, hi) if added else place[lo:hi]
                        yield pa.RecordBatch.from_pydict({"at": at[hit], **{s: x[hit] for s, x in sums.items()}, "n": times[hit]})

        more, n = _collected(both.mapInArrow(step, ", ".join(f"{x} bigint" for x in ("at", *p.slots, "n"))), p, len(ids))
        slots = _filled(run.state(k + 1), p, ids)
        whole = {s: slots[s] + more[s] for s in p.slots}
        found.put({s: x[stays] for s, x in whole.items()})
        work.append(n)
        if k + 1 < iterations:
            old, new = p.arrays.finalize(slots, own), p.arrays.finalize(whole, own)
        now.destroy()
    found.flush()
    frame.destroy()
    first = change.base.where("stays").select("id", *p.attributes, F.col("d_new").alias("d"))
    return Run(change.graph, p, iterations, [lambda x=x: x for x in [first, *found.kept]], store, _worked(spark, work), merged=True)
