"""Restarts: the synchronous engine, and the one that pushes changes only."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..graph import Graph
from ..program import VertexProgram
from ..store import Store
from . import arrays
from .common import Run, combined, contribution, counted, differs, edge_map, sized, small, with_values


def _next(base: DataFrame, arrived: DataFrame, program: VertexProgram) -> DataFrame:
    """All vertices with their new aggregates: vertices without input have the identity."""
    joined = base.join(arrived, "id", "left")
    return joined.select(*base.columns, *[program.filled(F.col(s)).alias(s) for s in program.slots], F.coalesce("n", F.lit(0)).alias("n"))


def run_full(graph: Graph, program: VertexProgram, iterations: int = 10, start: DataFrame | None = None, converged: float | None = None) -> Run:
    """Every iteration reads every edge. ``start``: (id, slots) to go on from instead of the initial values.

    With ``converged``, stops once no value moves by more than that (one small result for each iteration comes to the
    driver); ``iterations`` is then the most.
    """
    store = Store(graph.edges.sparkSession, program.name)
    base = store.keep(graph.base(program), "iter=0")
    state, first, kept, work, rows = base, 0, [base], [], base.count()
    if converged is None and arrays.suits(program, graph, rows):
        return arrays.run_full(graph, program, iterations, start, store, base)
    senders = ["id", "d", *program.attributes, *[f"c_{v}" for v in program.values]]
    if start is not None:
        state, first = base.join(start, "id", "left").select(*base.columns, *[program.filled(F.col(s)).alias(s) for s in program.slots]), 1
    for i in range(iterations):
        arrived = combined(edge_map(small(with_values(state, program, i + first).select(*senders), rows), graph.edges, program), program)
        fresh = store.keep(_next(base, arrived, program), f"iter={i + 1}")
        work.append(counted(fresh, i + 1))
        if converged is not None:
            move = with_values(state, program, i + first, value="a_").select("id", *[f"a_{v}" for v in program.values]).join(with_values(fresh, program, 1, value="b_"), "id")
            # a vertex that gets its first value, or loses its value, has moved too
            far = move.agg(*[F.max(F.when(F.isnull(f"a_{v}") != F.isnull(f"b_{v}"), F.lit(float("inf"))).otherwise(F.coalesce(F.abs(F.col(f"a_{v}") - F.col(f"b_{v}")), F.lit(0)).cast("double"))).alias(v) for v in program.values]).head()
            if all(x is None or x <= converged for x in far):
                kept.append(fresh)
                break
        state = fresh
        kept.append(fresh)
    slim = [k.drop("n") for k in kept]
    return Run(graph, program, len(kept) - 1, [lambda x=x: x for x in slim], store, work)


def run_settled(graph: Graph, program: VertexProgram, start: DataFrame | None = None) -> Run:
    """Minima and maxima until no value changes; as many iterations as there are vertices are enough for any of them."""
    return run_full(graph, program, graph.vertices.count() + 1, start, converged=0)


def push_changes(before: DataFrame, now: DataFrame, i: int, graph: Graph, program: VertexProgram, store: Store, name: str) -> DataFrame:
    """Iteration i + 1 from iterations i - 1 and i on one graph: differences along the edges of changed vertices."""
    old = with_values(before, program, i - 1, value="o_").select("id", *[f"o_{v}" for v in program.values])
    both = with_values(now, program, i).join(old, "id")
    frontier = sized(store.keep(both.where(differs(program, "c_", "o_")).select("id", "d", *program.attributes, *[f"{p}{v}" for p in ("c_", "o_") for v in program.values]), f"{name}-frontier-{i}"))
    fresh, stale = contribution(program), contribution(program, "o_")
    sent = graph.edges.join(frontier.withColumnRenamed("id", "src"), "src").select("dst", *[(fresh[s] - stale[s]).alias(s) for s in program.slots])
    arrived = combined(sent, program).select("id", *[F.col(s).alias(f"x_{s}") for s in program.slots], F.col("n").alias("m"))
    joined = now.drop("n").join(arrived, "id", "left")
    return store.keep(joined.select("id", "d", *program.attributes, *[(F.col(s) + F.coalesce(f"x_{s}", F.lit(0))).alias(s) for s in program.slots], F.coalesce("m", F.lit(0)).alias("n")), f"{name}-{i + 1}")


def run_delta(graph: Graph, program: VertexProgram, iterations: int = 10) -> Run:
    """Restart with selective scheduling: after the first iteration only changed values are pushed, as differences."""
    program.require_push()
    store = Store(graph.edges.sparkSession, f"{program.name}-delta")
    base = store.keep(graph.base(program), "iter=0")
    arrived = combined(edge_map(with_values(base, program, 0), graph.edges, program), program)
    kept = [base, store.keep(_next(base, arrived, program), "iter=1")]
    for i in range(1, iterations):
        kept.append(push_changes(kept[i - 1], kept[i], i, graph, program, store, "iter"))
    work = [counted(k, i) for i, k in enumerate(kept) if i]
    slim = [k.drop("n") for k in kept]
    return Run(graph, program, iterations, [lambda x=x: x for x in slim], store, work)


def run_threshold(graph: Graph, program: VertexProgram, iterations: int, eps: float) -> Run:
    """Restart that pushes a value only when it is over ``eps`` from the value last sent (one numeric value). Its states
    also hold what was sent (s_); ``refine_threshold`` brings it up to date."""
    program.require_push()
    program = replace(program, meta={**program.meta, "eps": eps})
    (v,) = program.values
    store = Store(graph.edges.sparkSession, f"{program.name}-eps")
    base = store.keep(graph.base(program), "iter=0")
    arrived = combined(edge_map(with_values(base, program, 0), graph.edges, program), program)
    first = with_values(_next(base, arrived, program), program, 0, value="s_")
    kept = [base, store.keep(first, "iter=1")]
    for i in range(1, iterations):
        now = with_values(kept[i], program, i)
        move = F.abs(F.col(f"c_{v}") - F.col(f"s_{v}")) > eps
        frontier = sized(store.keep(now.where(move).select("id", "d", *program.attributes, f"c_{v}", f"s_{v}"), f"frontier-{i}"))
        fresh, stale = contribution(program), contribution(program, "s_")
        sent = graph.edges.join(frontier.withColumnRenamed("id", "src"), "src").select("dst", *[(fresh[s] - stale[s]).alias(s) for s in program.slots])
        arrived = combined(sent, program).select("id", *[F.col(s).alias(f"x_{s}") for s in program.slots], F.col("n").alias("m"))
        joined = now.drop("n").join(arrived, "id", "left")
        kept.append(store.keep(joined.select("id", "d", *program.attributes, *[(F.col(s) + F.coalesce(f"x_{s}", F.lit(0))).alias(s) for s in program.slots], F.coalesce("m", F.lit(0)).alias("n"), F.when(move, F.col(f"c_{v}")).otherwise(F.col(f"s_{v}")).alias(f"s_{v}")), f"iter={i + 1}"))
    work = [counted(k, i) for i, k in enumerate(kept) if i]
    return Run(graph, program, iterations, [lambda x=x.drop("n"): x for x in kept], store, work)
