"""Vertex programs: pure builders of columns, so that the same expression serves old and new inputs."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import Column
from pyspark.sql import functions as F

Columns = dict[str, Column]


@dataclass(frozen=True)
class ArrayForm:
    """A program's functions over numpy arrays, with the same results bit for bit; null attributes are NaN there."""

    initial: Callable
    contribute: Callable
    finalize: Callable


@dataclass(frozen=True)
class VertexProgram:
    """A synchronous vertex program.

    ``initial(attributes)`` and ``finalize(aggregates, attributes)`` give value columns; ``contribute(values, degree,
    weight, attributes)`` gives one integer column for each slot. ``combine`` is sum, min or max; the identity of a sum
    is 0, that of min and max is null. ``uses_degree``: contributions depend on the source's out-degree, which can
    change without its value. ``difference``: contributions may be exchanged by their difference; otherwise by a
    withdrawal and a fresh one. ``arrays``: the same functions over arrays, for sums with many slots.
    """

    name: str
    values: tuple[str, ...]
    slots: tuple[str, ...]
    initial: Callable[[Columns], Columns]
    contribute: Callable[[Columns, Column, Column, Columns], Columns]
    finalize: Callable[[Columns, Columns], Columns]
    combine: str = "sum"
    attributes: tuple[str, ...] = ()
    uses_degree: bool = False
    difference: bool = True
    arrays: ArrayForm | None = None
    meta: dict = field(default_factory=dict)

    @property
    def decomposable(self) -> bool:
        return self.combine == "sum"

    def require_push(self) -> None:
        if not self.decomposable:
            raise ValueError(f"{self.name}: {self.combine} can't withdraw a contribution; use a pull engine")

    def require_pull(self) -> None:
        if self.decomposable:
            raise ValueError(f"{self.name}: sums are refined by pushing")

    def aggregate(self, slot: str) -> Column:
        return {"sum": F.sum, "min": F.min, "max": F.max}[self.combine](slot).alias(slot)

    def filled(self, column: Column) -> Column:
        return F.coalesce(column, F.lit(0).cast("long")) if self.combine == "sum" else column

    def better(self, a: Column, b: Column) -> Column:
        """The winner of two aggregates; a null one loses."""
        return (F.least if self.combine == "min" else F.greatest)(a, b)
