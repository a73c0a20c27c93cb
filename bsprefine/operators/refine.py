"""Dependency-driven refinement: correct the aggregates of every iteration for a batch of mutations.

For each iteration three kinds of contributions meet in one aggregation: those of deleted edges go (old value, old
context), those of added edges come (new value, new context), and on retained edges whose source's contribution differs
the old one is exchanged for the new. A source whose context changed resends in every iteration, the first included.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from ..graph import KEY, Batch, Graph
from ..store import Store
from . import arrays
from .common import Run, contribution, counted, differs, fits, sized, with_values
from .full import push_changes


class Change:
    """The old run seen from the new graph: vertices of both graphs, old states filled in, contexts side by side."""

    def __init__(self, run: Run, batch: Batch, store: Store):
        self.run, self.batch, self.store, self.program = run, batch, store, run.program
        come = lambda frame, yes: frame.select(*KEY, "w", F.lit(yes).alias("come"))
        self.changed = store.keep(come(batch.added, True).unionByName(come(batch.deleted, False)), "changed")
        self.added, self.deleted = (self.changed.where(x).drop("come") for x in ("come", "not come"))
        self.graph = run.graph.after(batch) or run.graph.apply(Batch(self.added, self.deleted, batch.removed, batch.created, batch.attributes))
        # out-degrees change by the batch alone: no pass over the edges
        moves = self.changed.groupBy(F.col("src").alias("id")).agg(F.sum(F.when(F.col("come"), 1).otherwise(-1)).alias("x"), F.lit(True).alias("watched"))
        old = run.state(0).select("id", *self.program.attributes, F.col("d").alias("d_old"))
        new = self.graph.vertices.select("id", *[F.col(a).alias(f"n_{a}") for a in self.program.attributes], F.lit(True).alias("stays"))
        both = old.join(new, "id", "full_outer").join(moves, "id", "left")
        d_old = F.coalesce("d_old", F.lit(0))
        d_new = d_old + F.coalesce("x", F.lit(0)) if self.program.uses_degree else d_old
        attributes = [F.coalesce(a, f"n_{a}").alias(a) for a in self.program.attributes]
        both = both.select("id", *attributes, d_old.cast("long").alias("d_old"), d_new.cast("long").alias("d_new"), F.coalesce("stays", F.lit(False)).alias("stays"), F.coalesce("watched", F.lit(False)).alias("watched"))
        seen = Observation()
        self.base = store.keep(both.observe(seen, F.count_if("watched").alias("watched")), "base")
        self.columns = ["id", *self.program.attributes, "d_old", "d_new"]
        self.watch, self.watched = self.base.where("watched").select(*self.columns), seen.get["watched"]

    @property
    def retained(self) -> DataFrame:
        """Edges of both graphs."""
        gone = self.deleted.select(*KEY)
        return self.run.graph.edges.join(F.broadcast(gone) if fits(4 * self.store.bytes("changed")) else gone, KEY, "left_anti")

    def old(self, i: int, among: DataFrame | None = None) -> DataFrame:
        """Old state i (slots filled in) of the vertices, or of those among some ids."""
        base = self.base if among is None else self.base.join(sized(among), "id", "left_semi")
        if i == 0:
            return base
        slots = self.run.state(i).select("id", *self.program.slots)
        if among is not None:
            slots = slots.join(sized(among), "id", "left_semi")
        return base.join(slots, "id", "left").select(*self.base.columns, *[self.program.filled(F.col(s)).alias(s) for s in self.program.slots])

    def active(self, i: int, overlay: DataFrame | None, extra: DataFrame | None = None) -> DataFrame:
        """Sources that may send otherwise: watched ones and those of the overlay, with old (o_) and new (c_) values."""
        ids = self.watch.select("id") if overlay is None else self.watch.select("id").union(overlay.select("id"))
        if extra is not None:
            ids = ids.union(extra)
        frame = self.old(i, self.store.keep(ids.distinct(), f"ids-{i}"))
        p = self.program
        if i == 0 or overlay is None:
            frame = with_values(with_values(frame, p, i, value="o_"), p, i)
        else:
            frame = frame.join(overlay.select("id", *[F.col(s).alias(f"n_{s}") for s in p.slots], F.lit(True).alias("hit")), "id", "left")
            frame = frame.withColumns({f"n_{s}": F.when(F.col("hit"), F.col(f"n_{s}")).otherwise(F.col(s)) for s in p.slots})
            frame = with_values(with_values(frame, p, i, value="o_"), p, i, slot="n_")
        moved = differs(p, "c_", "o_") | (F.col("d_old") != F.col("d_new")) if p.uses_degree else differs(p, "c_", "o_")
        keep = ["id", *p.attributes, "d_old", "d_new", *[f"{x}{v}" for x in ("o_", "c_") for v in p.values]]
        return self.store.keep(frame.select(*keep, moved.alias("moved")), f"active-{i}")

    def sources(self, i: int, overlay: DataFrame | None, rows: int) -> DataFrame:
        """Vertices that may send otherwise in iteration i, as src: the ``rows`` of the overlay, which brings old (o_) and
        new (c_) values along. Nothing is joined, written or counted."""
        p = self.program
        if overlay is None:
            frame = with_values(with_values(self.watch, p, 0, value="o_"), p, 0).withColumn("moved", F.col("d_old") != F.col("d_new"))
        else:
            frame = overlay
        frame = frame.select(F.col("id").alias("src"), *self.columns[1:], *[f"{x}{v}" for x in ("o_", "c_") for v in p.values], "moved")
        return F.broadcast(frame) if fits(8 * rows * len(frame.columns)) else frame

    def corrected(self, arrived: DataFrame, i: int) -> DataFrame:
        """The overlay of i: vertices whose aggregates of iteration i change, and watched ones, with their contexts, new
        slots, old and new values. They are written, so that no later plan repeats their expressions. arrived: id,
        slots, stay."""
        p = self.program
        touched = reduce(lambda a, b: a | b, [F.col(f"x_{s}") != 0 for s in p.slots])
        delta = arrived.select("id", *[F.col(s).alias(f"x_{s}") for s in p.slots], "stay").where(touched | F.col("stay"))
        where = delta.join(self.base, "id").join(self.run.state(i).select("id", *p.slots), "id", "left")
        old = {s: p.filled(F.col(s)) for s in p.slots}
        both = where.select(*self.columns, *[old[s].alias(f"b_{s}") for s in p.slots], *[(old[s] + F.col(f"x_{s}")).alias(s) for s in p.slots])
        both = with_values(with_values(both, p, i, slot="b_", value="o_"), p, i)
        moved = differs(p, "c_", "o_") | (F.col("d_old") != F.col("d_new"))
        return both.withColumn("moved", moved).drop(*[f"b_{s}" for s in p.slots])

    def new_slices(self, overlays: list[DataFrame]) -> list:
        """States of the new graph's vertices: old ones with the overlays on top."""
        p = self.program

        def at(i: int) -> DataFrame:
            stays = self.old(i).where("stays").select("id", *p.attributes, F.col("d_new").alias("d"), *(p.slots if i else ()))
            if i == 0:
                return stays
            over = overlays[i].select("id", *[F.col(s).alias(f"n_{s}") for s in p.slots], F.lit(True).alias("hit"))
            joined = stays.join(over, "id", "left")
            return joined.select("id", *p.attributes, "d", *[F.when(F.col("hit"), F.col(f"n_{s}")).otherwise(F.col(s)).alias(s) for s in p.slots])

        return [lambda i=i: at(i) for i in range(len(overlays))]


def refine(run: Run, batch: Batch, pair: bool | None = None, fused: bool = True, iterations: int | None = None) -> Run:
    """The run on the graph after the batch, exact in every iteration.

    ``pair``: exchange contributions by a withdrawal and a fresh one (two rows for an edge) instead of the difference;
    by default where the program says so. ``fused``: one aggregation an iteration; otherwise direct and transitive
    impact are aggregated apart.

    One job an iteration, which writes the overlay. Watched vertices - sources of mutated edges - are in each overlay,
    changed or not, so that it is all that the next iteration needs to know of its senders: sources that send otherwise exchange their contributions along all
    edges they had; what they send now is taken back along deleted edges, so that no edge is looked up among those. The
    counts come with the write.
    """
    p = run.program
    p.require_push()
    pair = not p.difference if pair is None else pair
    t = run.iterations if iterations is None else iterations
    store = Store(run.store.spark, f"{p.name}-refine")
    change = Change(run, batch, store)
    if fused and not pair and arrays.suits(p, run.graph, change.base.count()):
        return arrays.refine(change, t)
    stale, fresh = contribution(p, "o_", "d_old"), contribution(p, "c_", "d_new")
    overlays: list[DataFrame | None] = [None]
    zeros = change.watch.select(F.col("id").alias("dst"), *[F.lit(0).cast("long").alias(s) for s in p.slots], F.lit(0).alias("k"), F.lit(True).alias("stay"))
    rows, work = change.watched, []
    for i in range(t):
        source = change.sources(i, overlays[i], rows)
        moved = run.graph.edges.join(source.where("moved"), "src")
        if pair:
            two = F.array(F.struct(*[(-stale[s]).alias(s) for s in p.slots], F.lit(1).alias("k")), F.struct(*[fresh[s].alias(s) for s in p.slots], F.lit(1).alias("k")))
            moved = moved.select("dst", F.inline(two))
        else:
            moved = moved.select("dst", *[(fresh[s] - stale[s]).alias(s) for s in p.slots], F.lit(1).alias("k"))
        # a deleted edge counts once, whether its source sends otherwise or not
        times = F.when(F.col("come") | ~F.col("moved"), 1).otherwise(-1 if pair else 0)
        direct = change.changed.join(source, "src").select("dst", *[F.when(F.col("come"), fresh[s]).otherwise(-fresh[s]).alias(s) for s in p.slots], times.alias("k"), F.lit(False).alias("stay")).unionByName(zeros)
        moved = moved.withColumn("stay", F.lit(False))
        total = lambda frame, key: frame.groupBy(F.col(key).alias("id")).agg(*[F.sum(s).alias(s) for s in p.slots], F.sum("k").alias("k"), F.max("stay").alias("stay"))
        arrived = total(direct.unionByName(moved), "dst") if fused else total(total(direct, "dst").unionByName(total(moved, "dst")), "id")
        seen, left = Observation(), Observation()
        arrived = arrived.observe(seen, F.sum("k").alias("edges"))
        overlays.append(store.keep(change.corrected(arrived, i + 1).observe(left, F.count(F.lit(1)).alias("rows")), f"overlay-{i + 1}"))
        rows = left.get["rows"]
        work.append(store.spark.createDataFrame([(i + 1, seen.get["edges"] or 0)], "iter int, edges long"))
    return Run(change.graph, p, t, change.new_slices(overlays), store, work)


def refine_threshold(run: Run, batch: Batch) -> Run:
    """A run of ``run_threshold`` on the graph after the batch, equal to a restart with the same tolerance.

    What a vertex sent last is state of its own: it follows the value only when that has moved by more than the
    tolerance. The overlay therefore also holds vertices whose last sent value differs between the versions, though
    their aggregates agree again; all others send in both versions what they sent in the old one.
    """
    p, eps = run.program, run.program.meta["eps"]
    (v,) = p.values
    store = Store(run.store.spark, f"{p.name}-refine-eps")
    change = Change(run, batch, store)
    start = list(p.initial({a: F.col(a) for a in p.attributes}).values())[0]

    def sent(frame: DataFrame, slot: str, last: str, name: str) -> DataFrame:
        now = with_values(frame, p, 1, slot=slot, value="now_")
        return now.withColumn(name, F.when(F.abs(F.col(f"now_{v}") - F.col(last)) > eps, F.col(f"now_{v}")).otherwise(F.col(last))).drop(f"now_{v}")

    stale, fresh = contribution(p, "o_", "d_old"), contribution(p, "c_", "d_new")
    zeros = [F.lit(0).cast("long").alias(s) for s in p.slots]
    overlays, rows, work = [None], change.watched, []
    for i in range(run.iterations):
        if i:
            frame = sent(sent(overlays[i], "b_", "old_sent", f"o_{v}"), "", "sent", f"c_{v}")
        else:
            frame = change.watch.withColumns({f"o_{v}": start, f"c_{v}": start, "watched": F.lit(True)})
        moved = ~F.col(f"o_{v}").eqNullSafe(F.col(f"c_{v}")) | (F.col("d_old") != F.col("d_new"))
        source = frame.select(F.col("id").alias("src"), *change.columns[1:], f"o_{v}", f"c_{v}", "watched", moved.alias("moved"))
        source = F.broadcast(source) if fits(8 * rows * len(source.columns)) else source
        none = F.lit(None).cast("double").alias("x_sent")
        along = run.graph.edges.join(source.where("moved"), "src").select("dst", *[(fresh[s] - stale[s]).alias(s) for s in p.slots], F.lit(1).alias("k"), none)
        direct = change.changed.join(source, "src").select("dst", *[F.when(F.col("come"), fresh[s]).otherwise(-fresh[s]).alias(s) for s in p.slots], F.when(F.col("come") | ~F.col("moved"), 1).otherwise(0).alias("k"), none)
        stays = source.where(F.col("watched") | ~F.col(f"o_{v}").eqNullSafe(F.col(f"c_{v}"))).select(F.col("src").alias("dst"), *zeros, F.lit(0).alias("k"), F.col(f"c_{v}").alias("x_sent"))
        arrived = along.unionByName(direct).unionByName(stays).groupBy(F.col("dst").alias("id")).agg(*[F.sum(s).alias(f"x_{s}") for s in p.slots], F.sum("k").alias("k"), F.max("x_sent").alias("x_sent"))
        seen, left = Observation(), Observation()
        arrived = arrived.observe(seen, F.sum("k").alias("edges"))
        touched = reduce(lambda a, b: a | b, [F.col(f"x_{s}") != 0 for s in p.slots]) | F.col("x_sent").isNotNull()
        held = run.state(i + 1).select("id", *p.slots, F.col(f"s_{v}").alias("old_sent"))
        where = arrived.where(touched).join(change.base, "id").join(held, "id", "left").withColumn("old_sent", F.coalesce("old_sent", start))
        old = {s: p.filled(F.col(s)) for s in p.slots}
        where = where.select(*change.columns, "watched", *[old[s].alias(f"b_{s}") for s in p.slots], *[(old[s] + F.col(f"x_{s}")).alias(s) for s in p.slots], "old_sent", F.coalesce("x_sent", "old_sent").alias("sent"))
        overlays.append(store.keep(where.observe(left, F.count(F.lit(1)).alias("rows")), f"overlay-{i + 1}"))
        rows = left.get["rows"]
        work.append(store.spark.createDataFrame([(i + 1, seen.get["edges"] or 0)], "iter int, edges long"))

    def at(i: int) -> DataFrame:
        plain = change.new_slices(overlays)[i]()
        if not i:
            return plain
        last = run.state(i).select("id", F.col(f"s_{v}").alias("old_sent"))
        new = overlays[i].select("id", "sent")
        return plain.join(last, "id", "left").join(new, "id", "left").select(*plain.columns, F.coalesce("sent", "old_sent", start).alias(f"s_{v}"))

    return Run(change.graph, p, run.iterations, [lambda i=i: at(i) for i in range(run.iterations + 1)], store, work)


def hybrid(run: Run, batch: Batch, cut: int, iterations: int) -> Run:
    """Refinement up to iteration ``cut``, the last that the history holds; beyond it, changes from one iteration to
    the next are pushed on the new graph, starting from vertices whose values differ between cut - 1 and cut."""
    head = refine(run, batch, iterations=cut).compact()
    store = Store(run.store.spark, f"{run.program.name}-hybrid")
    kept = [head.state(i) for i in range(cut + 1)]
    work = list(head.work)
    for i in range(cut, iterations):
        kept.append(push_changes(kept[i - 1], kept[i], i, head.graph, run.program, store, "beyond"))
        work.append(counted(kept[-1], i + 1))
    slim = [k.drop("n") for k in kept]
    return Run(head.graph, run.program, iterations, [lambda x=x: x for x in slim], store, work)
