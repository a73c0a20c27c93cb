"""Histories of aggregates: all of them, changed ones only, or arrays without holes; with a cut; and edge by edge."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .operators.common import Run, contribution, differs, with_values
from .store import Store

LAYOUTS = ("full", "changed", "prefix")


@dataclass
class History:
    """The aggregates of a run's iterations up to ``cut``.

    full: (iter, id, slots). changed: rows only where an aggregate differs from the one before (iteration 0 counts as
    the identity). prefix: (id, g), g an array of the slots of iterations 1, 2, ... up to the last change. A dense
    slice is read from each by the last entry at or before an iteration. ``changed_at_cut``: ids whose values differ
    between the last two iterations kept, from which a hybrid run goes on.
    """

    run: Run
    layout: str
    cut: int
    rows: DataFrame
    base: DataFrame
    changed_at_cut: DataFrame

    @classmethod
    def of(cls, run: Run, layout: str = "full", cut: int | None = None) -> History:
        if layout not in LAYOUTS:
            raise ValueError(f"layout is one of {LAYOUTS}")
        cut = run.iterations if cut is None else cut
        store = Store(run.store.spark, f"history-{layout}")
        rows = None
        for i in range(1, cut + 1):
            now = run.state(i).select(F.lit(i).alias("iter"), "id", *run.program.slots)
            if layout != "full":
                if i > 1:
                    before = run.state(i - 1).select("id", *[F.col(s).alias(f"o_{s}") for s in run.program.slots])
                    now = now.join(before, "id", "left").where(differs(run.program, "", "o_", run.program.slots)).select("iter", "id", *run.program.slots)
                else:
                    none = [F.lit(0).cast("long") if run.program.decomposable else F.lit(None).cast("long")] * len(run.program.slots)
                    off = [~F.col(s).eqNullSafe(n) for s, n in zip(run.program.slots, none)]
                    any_off = off[0]
                    for o in off[1:]:
                        any_off = any_off | o
                    now = now.where(any_off)
            rows = now if rows is None else rows.unionByName(now)
        rows = store.keep(rows, "changed" if layout != "full" else "full")
        if layout == "prefix":
            last = rows.groupBy("id").agg(F.max("iter").alias("last"))
            dense = store.keep(run.history().where(F.col("iter") <= cut), "dense").join(last, "id").where("iter <= last")
            arrays = dense.groupBy("id").agg(F.array_sort(F.collect_list(F.struct("iter", *run.program.slots))).alias("g"))
            rows = store.keep(arrays, "prefix")
        a = with_values(run.state(cut), run.program, cut).select("id", *[f"c_{v}" for v in run.program.values])
        b = with_values(run.state(cut - 1), run.program, cut - 1, value="o_").select("id", *[f"o_{v}" for v in run.program.values])
        changed = store.keep(a.join(b, "id").where(differs(run.program, "c_", "o_")).select("id"), "changed_at_cut")
        return cls(run, layout, cut, rows, store.keep(run.state(0), "base"), changed)

    def slice(self, i: int) -> DataFrame:
        """id, attributes, d and slots of iteration i for all vertices."""
        p = self.run.program
        if i == 0:
            return self.base
        if self.layout == "full":
            own = self.rows.where(F.col("iter") == i).select("id", *p.slots)
        elif self.layout == "changed":
            own = self.rows.where(F.col("iter") <= i).groupBy("id").agg(F.max_by(F.struct(*p.slots), "iter").alias("x")).select("id", "x.*")
        else:
            own = self.rows.select("id", F.element_at("g", F.least(F.lit(i), F.size("g"))).alias("x")).select("id", *[f"x.{s}" for s in p.slots])
        return self.base.join(own, "id", "left").select(*self.base.columns, *[p.filled(F.col(s)).alias(s) for s in p.slots])

    def as_run(self) -> Run:
        """A run that reads this history; its iterations end at the cut."""
        return Run(self.run.graph, self.run.program, self.cut, [lambda i=i: self.slice(i) for i in range(self.cut + 1)], self.run.store, self.run.work)


def dependency_edges(run: Run) -> DataFrame:
    """Edge-level tracking: iter, src, dst and the slots that crossed each edge. As large as edges times iterations, so
    for tests and measures only."""
    out = None
    p = run.program
    for i in range(run.iterations):
        state = with_values(run.state(i), p, i)
        sent = run.graph.edges.join(state.withColumnRenamed("id", "src"), "src")
        rows = sent.select(F.lit(i).alias("iter"), "src", "dst", *[c.alias(s) for s, c in contribution(p).items()])
        out = rows if out is None else out.unionByName(rows)
    return out
