"""Fixed-point helpers: contributions are integers, so sums are exact, free of order and reversible."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Parts of one in a contribution.
UNIT = 1_000_000_000_000


def fixed(x: Column, unit: int = UNIT) -> Column:
    """floor(x * unit) as BIGINT."""
    return F.floor(x * F.lit(float(unit))).cast("long")


def real(g: Column, unit: int = UNIT) -> Column:
    return g.cast("double") / F.lit(float(unit))


def fits(most_inputs: int, most_contribution: float, unit: int = UNIT) -> bool:
    """Whether a sum of that many contributions stays below the largest BIGINT; else use a smaller unit or DECIMAL."""
    return most_inputs * most_contribution * unit < 2**63
