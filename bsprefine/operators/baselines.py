"""Baselines: going on from old results, tagging and resetting, a general dataflow over differences, and one parent for
each vertex of a path problem."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..algorithms import HOP, sssp, sssp_hops
from ..graph import KEY, Batch, Graph
from ..store import Store
from .common import Run, combined, contribution, counted, edge_map, sized, with_values
from .full import run_full


def run_naive(run: Run, batch: Batch, iterations: int = 10, converged: float | None = None) -> Run:
    """Go on from the old result on the new graph: right for additions to monotone path problems, unsound in general."""
    start = run.state(run.iterations).select("id", *run.program.slots)
    return run_full(run.graph.apply(batch), run.program, iterations, start, converged)


def carried_paths(graph: Graph, batch: Batch, source: int, hops: int) -> DataFrame:
    """(id, dist) after additions, by paths of at most ``hops`` hops: the settled old result goes on until it is settled.

    Fewest hops are carried along, so the settled lengths are known to be those within ``hops``. Where they aren't, or
    nothing is settled after so many rounds, old results don't tell what stays within the bound, and a restart does.
    """
    old = run_full(graph, sssp_hops(source), hops, converged=0)
    if old.iterations < hops:
        new = run_naive(old, batch, hops, converged=0)
        values = new.values()
        if new.iterations < hops and (values.agg(F.max(F.expr(f"dist % {HOP}"))).head()[0] or 0) <= hops:
            return values.select("id", F.expr(f"dist div {HOP}").alias("dist"))
    return run_full(graph.apply(batch), sssp(source), hops).values()


def _net(frame: DataFrame) -> DataFrame:
    """A collection of differences with each record once: multiplicities are added up and zeros go."""
    return frame.groupBy(*[c for c in frame.columns if c != "times"]).agg(F.sum("times").alias("times")).where("times != 0")


def _signed(frame: DataFrame, times: int) -> DataFrame:
    return frame.withColumn("times", F.lit(times).cast("long"))


def differential(run: Run, batch: Batch) -> Run:
    """General incremental dataflow over collections of differences (record, iteration, multiplicity).

    Edges, contexts, values, contributions and sums are collections; the new version of each is the old one and its
    differences. The differences of a join are those of one side with the old other side, and the new one side with the
    differences of the other; those of a sum withdraw the old record and put in the new one. Nothing is known of vertex
    programs but their functions: the work is the number of contribution records before they are netted.
    """
    p = run.program
    p.require_push()
    store = Store(run.store.spark, f"{p.name}-differences")
    new = run.graph.apply(batch)
    base = store.keep(new.base(p), "iter=0")
    d_edges = store.keep(_signed(batch.added, 1).unionByName(_signed(batch.deleted, -1)), "d-edges")
    d_base = store.keep(_net(_signed(base, 1).unionByName(_signed(run.state(0).select(*base.columns), -1))), "d-base")
    sums, work = [None], []
    record = lambda frame, i: with_values(frame, p, i).select("id", *p.attributes, "d", *[f"c_{v}" for v in p.values])

    def new_rows(frame: DataFrame, i: int) -> DataFrame:
        """Contexts ``frame`` of the new version with their sums of iteration i."""
        if not i:
            return frame
        old = frame.join(run.state(i).select("id", *p.slots), "id", "left")
        put = sums[i].where("times > 0").select("id", *[F.col(s).alias(f"n_{s}") for s in p.slots], F.lit(True).alias("hit"))
        joined = old.join(put, "id", "left")
        return joined.select(*frame.columns, *[p.filled(F.when(F.col("hit"), F.col(f"n_{s}")).otherwise(F.col(s))).alias(s) for s in p.slots])

    for i in range(run.iterations):
        ids = d_base.select("id") if sums[i] is None else d_base.select("id").union(sums[i].select("id"))
        ids = sized(store.keep(ids.distinct(), f"ids-{i}"))
        put = record(new_rows(base.join(ids, "id", "left_semi"), i), i)
        gone = record(run.state(i).join(ids, "id", "left_semi"), i)
        d_values = sized(store.keep(_net(_signed(put, 1).unionByName(_signed(gone, -1))), f"d-values-{i}").withColumnRenamed("id", "src"))
        heads = record(run.state(i), i).withColumnRenamed("id", "src")
        first = d_edges.join(heads.join(F.broadcast(d_edges.select("src").distinct()), "src", "left_semi"), "src")
        second = new.edges.join(d_values, "src")
        own = contribution(p)
        sent = first.select("dst", *[c.alias(s) for s, c in own.items()], "times").unionByName(second.select("dst", *[c.alias(s) for s, c in own.items()], "times"))
        netted = sent.groupBy("dst", *p.slots).agg(F.sum("times").alias("times"), F.count("*").alias("n"))
        total = netted.groupBy(F.col("dst").alias("id")).agg(*[F.sum(F.col(s) * F.col("times")).alias(f"x_{s}") for s in p.slots], F.sum("n").alias("n"))
        total = store.keep(total, f"d-totals-{i + 1}")
        work.append(counted(total, i + 1))
        moved = reduce(lambda a, b: a | b, [F.col(f"x_{s}") != 0 for s in p.slots])
        held = total.where(moved).join(run.state(i + 1).select("id", *p.slots), "id", "left")
        old = {s: p.filled(F.col(s)) for s in p.slots}
        pair = F.array(F.struct(*[old[s].alias(s) for s in p.slots], F.lit(-1).alias("times")), F.struct(*[(old[s] + F.col(f"x_{s}")).alias(s) for s in p.slots], F.lit(1).alias("times")))
        sums.append(store.keep(held.select("id", F.inline(pair)), f"d-sums-{i + 1}"))
    return Run(new, p, run.iterations, [lambda i=i: new_rows(base, i) for i in range(run.iterations + 1)], store, work)


def tag(run: Run, batch: Batch) -> DataFrame:
    """(id): targets of mutated edges, out-neighbours of sources whose context changed, and all downstream."""
    store = Store(run.store.spark, "tag")
    new = run.graph.apply(batch)
    mutated = batch.added.select(*KEY).union(batch.deleted.select(*KEY))
    first = mutated.select(F.col("dst").alias("id"))
    if run.program.uses_degree:
        first = first.union(new.edges.join(mutated.select("src").distinct(), "src", "left_semi").select("dst"))
    seen = fresh = store.keep(first.distinct(), "tagged-0")
    step = 0
    while not fresh.isEmpty():
        step += 1
        reached = new.edges.join(sized(fresh).withColumnRenamed("id", "src"), "src", "left_semi").select(F.col("dst").alias("id")).distinct()
        fresh = store.keep(reached.join(seen, "id", "left_anti"), f"fresh-{step}")
        seen = store.keep(seen.union(fresh), f"tagged-{step}")
    return seen


def run_tag(run: Run, batch: Batch) -> Run:
    """Throw tagged values away and recompute them from the start; other vertices supply their old value of each
    iteration."""
    p = run.program
    store = Store(run.store.spark, f"{p.name}-tag")
    tagged = store.keep(tag(run, batch), "tagged")
    new = run.graph.apply(batch)
    base = store.keep(new.base(p), "iter=0")
    inside = store.keep(base.join(tagged, "id", "left_semi"), "inside")
    outside = base.join(tagged, "id", "left_anti")
    edges = store.keep(new.edges.join(tagged.withColumnRenamed("id", "dst"), "dst", "left_semi"), "edges")
    kept, work, state = [base], [], base
    for i in range(run.iterations):
        arrived = combined(edge_map(with_values(state, p, i), edges, p), p)
        reset = inside.join(arrived, "id", "left").select(*base.columns, *[p.filled(F.col(s)).alias(s) for s in p.slots], F.coalesce("n", F.lit(0)).alias("n"))
        old = outside.join(run.state(i + 1).select("id", *p.slots), "id", "left").select(*base.columns, *[p.filled(F.col(s)).alias(s) for s in p.slots], F.lit(0).cast("long").alias("n"))
        state = store.keep(reset.unionByName(old), f"iter={i + 1}")
        work.append(counted(state, i + 1))
        state = state.drop("n")
        kept.append(state)
    return Run(new, p, run.iterations, [lambda x=x: x for x in kept], store, work)


def shortest(graph: Graph, source: int, unit: bool = False, state: DataFrame | None = None, seeds: DataFrame | None = None, store: Store | None = None):
    """(id, dist, parent) by relaxing until nothing moves, and the number of edges looked at. Ties take the least
    parent."""
    store = store or Store(graph.edges.sparkSession, "relax")
    w = F.lit(1).cast("long") if unit else F.col("w")
    if state is None:
        here = F.when(F.col("id") == source, F.lit(0).cast("long"))
        state = graph.vertices.select("id", here.alias("dist"), F.lit(None).cast("long").alias("parent"))
        seeds = state.where("dist is not null").select("id", "dist")
    state, seeds, step, looked = store.keep(state, "state-0"), store.keep(seeds, "seeds-0"), 0, 0
    while not seeds.isEmpty():
        step += 1
        sent = graph.edges.join(sized(seeds.withColumnRenamed("id", "src")), "src").select(F.col("dst").alias("id"), F.struct((F.col("dist") + w).alias("d"), F.col("src").alias("p")).alias("x"))
        offers = store.keep(sent.groupBy("id").agg(F.min("x").alias("x"), F.count("*").alias("n")), f"offers-{step}")
        looked += offers.agg(F.sum("n")).head()[0] or 0
        joined = state.join(offers, "id", "left")
        win = F.col("x").isNotNull() & (F.col("dist").isNull() | (F.col("x.d") < F.col("dist")))
        moved = store.keep(joined.select("id", F.when(win, F.col("x.d")).otherwise(F.col("dist")).alias("dist"), F.when(win, F.col("x.p")).otherwise(F.col("parent")).alias("parent"), F.coalesce(win, F.lit(False)).alias("moved")), f"state-{step}")
        state, seeds = moved.drop("moved"), moved.where("moved").select("id", "dist")
    return state, looked


def refine_monotone(graph: Graph, state: DataFrame, batch: Batch, source: int, unit: bool = False):
    """Shortest paths after a batch from one parent for each vertex: (state, edges looked at).

    Additions relax. A deletion of a parent's edge invalidates the subtree below it, which takes the best offers of
    valid in-neighbours and relaxes from there. There are no iterations to keep apart.
    """
    store = Store(graph.edges.sparkSession, "monotone")
    new = graph.apply(batch)
    w = F.lit(1).cast("long") if unit else F.col("w")
    lost = state.join(batch.deleted.select(F.col("src").alias("parent"), F.col("dst").alias("id")), ["parent", "id"], "left_semi").select("id")
    bad = fresh = store.keep(lost.distinct(), "bad-0")
    step = 0
    while not fresh.isEmpty():
        step += 1
        below = state.join(fresh.withColumnRenamed("id", "parent"), "parent", "left_semi").select("id")
        fresh = store.keep(below.join(bad, "id", "left_anti"), f"fresh-{step}")
        bad = store.keep(bad.union(fresh), f"bad-{step}")
    known = new.vertices.select("id").join(state, "id", "left").join(bad.withColumn("bad", F.lit(True)), "id", "left")
    here = F.when(F.col("id") == source, F.lit(0).cast("long"))
    cleared = store.keep(known.select("id", F.when(F.col("bad"), None).otherwise(F.coalesce("dist", here)).alias("dist"), F.when(F.col("bad"), None).otherwise(F.col("parent")).alias("parent")), "cleared")
    # offers to invalid vertices, and along added edges, from vertices that stayed valid
    valid = cleared.where("dist is not null").select(F.col("id").alias("src"), "dist")
    look = new.edges.join(bad.withColumnRenamed("id", "dst"), "dst", "left_semi").select("src", "dst", "w").unionByName(batch.added)
    offers = store.keep(look.join(valid, "src").groupBy(F.col("dst").alias("id")).agg(F.min(F.struct((F.col("dist") + w).alias("d"), F.col("src").alias("p"))).alias("x"), F.count("*").alias("n")), "offers")
    looked = offers.agg(F.sum("n")).head()[0] or 0
    win = F.col("x").isNotNull() & (F.col("dist").isNull() | (F.col("x.d") < F.col("dist")))
    start = cleared.join(offers, "id", "left").select("id", F.when(win, F.col("x.d")).otherwise(F.col("dist")).alias("dist"), F.when(win, F.col("x.p")).otherwise(F.col("parent")).alias("parent"), win.alias("moved"))
    start = store.keep(start, "start")
    out, more = shortest(new, source, unit, start.drop("moved"), start.where("moved").select("id", "dist"), store)
    return out, looked + more
