"""Min and max: aggregates that can't withdraw a contribution are re-evaluated from the new inputs, or kept as
multisets."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..graph import Batch
from ..store import Store
from .common import Run, combined, contribution, counted, edge_map, sized, with_values
from .refine import Change


def _all_new(change: Change, i: int, overlay: DataFrame | None) -> DataFrame:
    """New values of all staying vertices at iteration i."""
    return with_values(change.new_slices([None] * i + [overlay])[i]() if i else change.new_slices([None])[0](), change.program, i)


def refine_pull(run: Run, batch: Batch, shortcut: bool = False) -> Run:
    """Refinement of any program by re-reading the inputs of touched vertices.

    With ``shortcut`` (min and max only), new and better contributions are folded in without reading other inputs; a
    vertex is pulled only where a contribution that held its old aggregate vanished or got worse.
    """
    p = run.program
    if shortcut:
        p.require_pull()
    (slot, *_rest) = p.slots
    store = Store(run.store.spark, f"{p.name}-pull")
    change = Change(run, batch, store)
    into = change.graph.edges
    overlays: list[DataFrame | None] = [None]
    work = []
    for i in range(run.iterations):
        active = change.active(i, overlays[i])
        moved = sized(active.where("moved").withColumnRenamed("id", "src"))
        source = sized(active.withColumnRenamed("id", "src"))
        stale, fresh = contribution(p, "o_", "d_old"), contribution(p, "c_", "d_new")
        folded = None
        if shortcut:
            q = lambda frame, **cols: frame.select("dst", *[c.alias(n) for n, c in cols.items()])
            gone = q(change.deleted.join(source, "src"), lost=stale[slot], got=F.lit(None).cast("long"))
            come = q(change.added.join(source, "src"), lost=F.lit(None).cast("long"), got=fresh[slot])
            kept = q(change.retained.join(moved, "src"), lost=stale[slot], got=fresh[slot])
            rows = gone.unionByName(come).unionByName(kept).withColumnRenamed("dst", "id")
            rows = store.keep(rows, f"rows-{i + 1}")
            held = change.old(i + 1, rows.select("id").distinct()).select("id", F.col(slot).alias("held"))
            worse = F.col("got").isNull() | (p.better(F.col("got"), F.col("lost")) != F.col("got"))
            touched = rows.join(held, "id").groupBy("id").agg(F.max(F.coalesce((F.col("lost") == F.col("held")) & worse, F.lit(False))).alias("pull"), (F.min if p.combine == "min" else F.max)("got").alias("best"), F.first("held").alias("held"), F.count("*").alias("n"))
            touched = store.keep(touched, f"touched-{i + 1}")
            folded = touched.where("not pull").select("id", p.better(F.col("held"), F.col("best")).alias(slot))
            work.append(counted(touched, i + 1))
            goal = touched.where("pull").select("id")
        else:
            ends = change.added.select("dst").union(change.deleted.select("dst")).union(change.retained.join(moved.select("src"), "src", "left_semi").select("dst"))
            goal = store.keep(ends.select(F.col("dst").alias("id")).distinct(), f"goal-{i + 1}")
        pulled = into.join(goal.withColumnRenamed("id", "dst"), "dst", "left_semi")
        arrived = combined(edge_map(_all_new(change, i, overlays[i]), pulled.select("src", "dst", "w"), p), p)
        work.append(counted(arrived := store.keep(arrived, f"pulled-{i + 1}"), i + 1))
        new = goal.join(arrived, "id", "left").select("id", *[p.filled(F.col(s)).alias(s) for s in p.slots])
        if folded is not None:
            new = new.unionByName(folded.select("id", *p.slots))
        new = store.keep(new, f"new-{i + 1}")
        old = change.old(i + 1, new.select("id")).select("id", *[F.col(s).alias(f"o_{s}") for s in p.slots])
        off = " or ".join(f"not ({s} <=> o_{s})" for s in p.slots)
        overlays.append(store.keep(new.join(old, "id").where(off).select("id", *p.slots), f"overlay-{i + 1}"))
    return Run(change.graph, p, run.iterations, change.new_slices(overlays), store, work)


def multisets(run: Run) -> list[DataFrame]:
    """For each iteration (from 1): id, val, cnt, how often each contribution stands at a vertex."""
    p = run.program
    (slot,) = p.slots
    return [edge_map(with_values(run.state(i), p, i), run.graph.edges, p).where(F.col(slot).isNotNull()).groupBy(F.col("dst").alias("id"), F.col(slot).alias("val")).agg(F.count("*").alias("cnt")) for i in range(run.iterations)]


def refine_multiset(run: Run, batch: Batch) -> Run:
    """Refinement with a count for each contribution value of a vertex: a lost minimum gives way to the next value
    without reading inputs."""
    p = run.program
    p.require_pull()
    (slot,) = p.slots
    best = F.min if p.combine == "min" else F.max
    store = Store(run.store.spark, f"{p.name}-multiset")
    change = Change(run, batch, store)
    counts = [store.keep(m, f"counts-{i + 1}") for i, m in enumerate(multisets(run))]
    overlays: list[DataFrame | None] = [None]
    work = []
    for i in range(run.iterations):
        active = change.active(i, overlays[i])
        source, moved = sized(active.withColumnRenamed("id", "src")), sized(active.where("moved").withColumnRenamed("id", "src"))
        stale, fresh = contribution(p, "o_", "d_old")[slot], contribution(p, "c_", "d_new")[slot]
        row = lambda frame, val, cnt: frame.select(F.col("dst").alias("id"), val.alias("val"), F.lit(cnt).cast("long").alias("cnt"))
        kept = change.retained.join(moved, "src")
        rows = row(change.deleted.join(source, "src"), stale, -1).unionByName(row(change.added.join(source, "src"), fresh, 1)).unionByName(row(kept, stale, -1)).unionByName(row(kept, fresh, 1))
        delta = store.keep(rows.where("val is not null").groupBy("id", "val").agg(F.sum("cnt").alias("cnt"), F.count("*").alias("n")), f"delta-{i + 1}")
        work.append(counted(delta, i + 1))
        goal = delta.select("id").distinct()
        merged = counts[i].join(goal, "id", "left_semi").unionByName(delta.select("id", "val", "cnt")).groupBy("id", "val").agg(F.sum("cnt").alias("cnt")).where("cnt > 0")
        new = goal.join(merged.groupBy("id").agg(best("val").alias(slot)), "id", "left")
        old = change.old(i + 1, goal).select("id", F.col(slot).alias("held"))
        overlays.append(store.keep(new.join(old, "id").where(f"not (held <=> {slot})").select("id", slot), f"overlay-{i + 1}"))
    return Run(change.graph, p, run.iterations, change.new_slices(overlays), store, work)
