"""What the engines share: runs, values from aggregates, edge and vertex maps."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..graph import Graph
from ..program import VertexProgram
from ..store import Store


@dataclass
class Run:
    """Result and history of one computation.

    ``slices[i]`` gives iteration i: id, attributes, d, slots (i = 0: no slots). ``work``: (iter, edges) rows. ``merged``:
    whether tables hold the iterations as they are, without overlays.
    """

    graph: Graph
    program: VertexProgram
    iterations: int
    slices: list[Callable[[], DataFrame]]
    store: Store
    work: list[DataFrame] = field(default_factory=list)
    merged: bool = False

    def state(self, i: int) -> DataFrame:
        return self.slices[i]()

    def values(self, i: int | None = None) -> DataFrame:
        """id and values of iteration i (the last one by default)."""
        i = self.iterations if i is None else i
        return with_values(self.state(i), self.program, i).select("id", *[F.col(f"c_{v}").alias(v) for v in self.program.values])

    def history(self) -> DataFrame:
        """iter, id, slots: the aggregates of all iterations."""
        return reduce(DataFrame.unionByName, [self.state(i).select(F.lit(i).alias("iter"), "id", *self.program.slots) for i in range(1, self.iterations + 1)])

    def edges_processed(self) -> DataFrame:
        """iter, edges: contributions evaluated."""
        return reduce(DataFrame.unionByName, self.work).groupBy("iter").agg(F.sum("edges").alias("edges"))

    def compact(self) -> Run:
        """The same run without overlays: each iteration in a table of its own, so that those of earlier batches are merged."""
        if self.merged:
            return self
        store = Store(self.store.spark, "compact")
        kept = [store.keep(self.state(i), f"iter={i}") for i in range(self.iterations + 1)]
        return Run(self.graph, self.program, self.iterations, [lambda x=x: x for x in kept], store, self.work)


def attributes(program: VertexProgram) -> dict[str, Column]:
    return {a: F.col(a) for a in program.attributes}


def with_values(frame: DataFrame, program: VertexProgram, i: int, slot: str = "", value: str = "c_") -> DataFrame:
    """``frame`` with value columns: initial ones at iteration 0, else from the slots named with a prefix."""
    own = attributes(program)
    found = program.initial(own) if i == 0 else program.finalize({s: F.col(f"{slot}{s}") for s in program.slots}, own)
    return frame.withColumns({f"{value}{v}": c for v, c in found.items()})


def contribution(program: VertexProgram, value: str = "c_", degree: str = "d") -> dict[str, Column]:
    """The slots that a source with those value columns adds along an edge of weight w."""
    return program.contribute({v: F.col(f"{value}{v}") for v in program.values}, F.col(degree), F.col("w"), attributes(program))


def edge_map(frontier: DataFrame, edges: DataFrame, program: VertexProgram) -> DataFrame:
    """dst and slots of the contributions along the edges of a frontier (id, values c_, d, attributes)."""
    sent = edges.join(frontier.withColumnRenamed("id", "src"), "src")
    return sent.select("dst", *[c.alias(s) for s, c in contribution(program).items()])


def vertex_map(vertices: DataFrame, program: VertexProgram, i: int) -> DataFrame:
    return with_values(vertices, program, i)


def targets(edges: DataFrame) -> DataFrame:
    return edges.select(F.col("dst").alias("id")).distinct()


def combined(contributions: DataFrame, program: VertexProgram) -> DataFrame:
    """One row for each target: slots and the number of contributions n. One exchange, combined before it."""
    return contributions.groupBy(F.col("dst").alias("id")).agg(*[program.aggregate(s) for s in program.slots], F.count("*").alias("n"))


def differs(program: VertexProgram, a: str, b: str, names: tuple[str, ...] | None = None) -> Column:
    """Null-safe: whether any of the columns with prefixes a and b differ."""
    return reduce(lambda x, y: x | y, [~F.col(f"{a}{v}").eqNullSafe(F.col(f"{b}{v}")) for v in names or program.values])


def counted(frame: DataFrame, i: int) -> DataFrame:
    return frame.agg(F.coalesce(F.sum("n"), F.lit(0)).cast("long").alias("edges")).select(F.lit(i).alias("iter"), "edges")


#: Bytes up to which a frontier is broadcast to the edges; a larger one is joined by a shuffle.
FRONTIER_BYTES = 64 << 20


def fits(size: int) -> bool:
    """Whether a side of so many bytes may be broadcast."""
    return size <= FRONTIER_BYTES


def small(frame: DataFrame, rows: int) -> DataFrame:
    """``frame`` of so many rows, with a broadcast hint where they fit at eight bytes a column, 32 for text."""
    return F.broadcast(frame) if fits(rows * sum(32 if kind == "string" else 8 for _, kind in frame.dtypes)) else frame


def sized(frame: DataFrame) -> DataFrame:
    """A kept frontier, with a broadcast hint where its counted rows, eight bytes a column, are small: hubs then need no
    shuffle of edges."""
    return F.broadcast(frame) if fits(8 * frame.count() * len(frame.columns)) else frame
