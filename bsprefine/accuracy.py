"""Accuracy against a restart."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .operators.common import Run


def wrong(result: Run, truth: Run, thresholds=(0.01, 0.1)) -> DataFrame:
    """threshold, wrong: vertices with a value whose relative error is at least the threshold."""
    names = result.program.values
    a = result.values().select("id", *[F.col(v).alias(f"a_{v}") for v in names])
    joined = a.join(truth.values(), "id")
    error = F.greatest(*[F.abs(F.col(f"a_{v}") - F.col(v)) / F.greatest(F.abs(F.col(v)), F.lit(1e-12)) for v in names], F.lit(0.0))
    joined = joined.select(error.alias("error"))
    counts = [F.struct(F.lit(float(t)).alias("threshold"), F.count_if(F.col("error") >= t).alias("wrong")) for t in thresholds]
    return joined.agg(F.array(*counts).alias("counts")).select(F.inline("counts"))


def equal(a: Run, b: Run, every_iteration: bool = True) -> bool:
    """Exactly the same aggregates."""
    x, y = (a.history(), b.history()) if every_iteration else (a.state(a.iterations).select("id", *a.program.slots), b.state(b.iterations).select("id", *b.program.slots))
    return x.exceptAll(y).isEmpty() and y.exceptAll(x).isEmpty()
