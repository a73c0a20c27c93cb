"""Cost measures: edges processed, changed vertices, sizes of histories, times and their spread."""

from __future__ import annotations

import statistics
import time
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .history import History
from .operators.common import Run, with_values


def total_edges(run: Run) -> int:
    return run.edges_processed().agg(F.sum("edges")).head()[0] or 0


def ratio(run: Run, against: Run) -> float:
    return total_edges(run) / max(1, total_edges(against))


def changed_by_iteration(run: Run, eps: float = 0.0) -> DataFrame:
    """iter, changed: vertices with a value that moved by more than ``eps``."""
    p, out = run.program, []
    for i in range(1, run.iterations + 1):
        now = with_values(run.state(i), p, i).select("id", *[f"c_{v}" for v in p.values])
        old = with_values(run.state(i - 1), p, i - 1, value="o_").select("id", *[f"o_{v}" for v in p.values])
        move = reduce(lambda a, b: a | b, [F.abs(F.col(f"c_{v}") - F.col(f"o_{v}")) > eps for v in p.values])
        out.append(now.join(old, "id").agg(F.lit(i).alias("iter"), F.count_if(move).alias("changed")))
    return reduce(DataFrame.unionByName, out)


def history_rows(run: Run) -> DataFrame:
    """layout, kept: aggregates that each layout stores, and values that edge-level tracking would."""
    full, changed, prefix = (History.of(run, layout).rows for layout in ("full", "changed", "prefix"))
    name = lambda x: F.lit(x).alias("layout")
    parts = [full.agg(name("full"), F.count("*").alias("kept")), changed.agg(name("changed"), F.count("*").alias("kept")), prefix.agg(name("prefix"), F.coalesce(F.sum(F.size("g")), F.lit(0)).cast("long").alias("kept")), run.graph.edges.agg(name("edges"), (F.count("*") * run.iterations).alias("kept"))]
    return reduce(DataFrame.unionByName, parts)


def state_overhead(run: Run) -> float:
    """History of the first iteration relative to the state of a restart (values, aggregates and edges), in rows times
    columns: the worst case, before aggregates stop changing."""
    vertices, edges = run.state(1).count(), run.graph.edges.count()
    slots, values = len(run.program.slots), len(run.program.values)
    return vertices * slots / max(1, vertices * (slots + values) + 3 * edges)


def timed(action) -> tuple[float, object]:
    start = time.perf_counter()
    result = action()
    return time.perf_counter() - start, result


def spread(seconds: list[float]) -> dict[str, float]:
    return {"mean": statistics.fmean(seconds), "min": min(seconds), "max": max(seconds), "variance": statistics.pvariance(seconds)}
