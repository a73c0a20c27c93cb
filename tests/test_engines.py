"""Engines on literal graphs: hand values, equality with a restart in every iteration, invariants and negatives."""

import math
from dataclasses import replace

import numpy as np
import pandas as pd
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from bsprefine import algorithms as A
from bsprefine import metrics
from bsprefine.accuracy import equal, wrong
from bsprefine.graph import Batch, Graph, expand, net, validate
from bsprefine.history import History, dependency_edges
from bsprefine.operators import arrays, baselines, pull, triangles
from bsprefine.operators.full import run_delta, run_full, run_threshold
from bsprefine.operators.baselines import differential
from bsprefine.operators.refine import hybrid, refine, refine_threshold
from bsprefine.plans import choose, update
from bsprefine import sources
from bsprefine.sources import literal

EDGES = [(0, 1, 2), (1, 0, 1), (2, 0, 5), (2, 1, 1), (2, 3, 1), (3, 2, 2), (3, 4, 1)]


@pytest.fixture(scope="module")
def graph(spark):
    return Graph.of(literal(spark, EDGES).cache())


def batch(spark, add=(), delete=()):
    return Batch(literal(spark, list(add)), literal(spark, list(delete))) if add and delete else Batch(literal(spark, list(add)) if add else literal(spark, EDGES).where("false"), literal(spark, list(delete)) if delete else literal(spark, EDGES).where("false"))


BATCHES = {
    "add": ([(1, 2, 3)], []),
    "delete": ([], [(2, 0, 5)]),
    "mixed": ([(1, 2, 3), (4, 0, 1)], [(2, 3, 1), (0, 1, 2)]),
    "reweight": ([(2, 0, 1)], [(2, 0, 5)]),
    "first_out_edge": ([(4, 1, 1)], []),
    "last_out_edge": ([], [(0, 1, 2)]),
    "new_vertex": ([(7, 0, 1), (1, 7, 2)], []),
    "empty": ([], []),
}


def plain_rank(edges, vertices, t):
    out = {}
    for a, *_ in edges:
        out[a] = out.get(a, 0) + 1
    c, g = dict.fromkeys(vertices, 1.0), {}
    for _ in range(t):
        g = dict.fromkeys(vertices, 0)
        for a, b, *_ in edges:
            g[b] += int(c[a] / out[a] * 1e12)
        c = {v: 0.15 + 0.85 * (g[v] / 1e12) for v in vertices}
    return g


def test_rank_by_hand(spark, graph):
    got = {r.id: r.g for r in run_full(graph, A.rank(), 3).state(3).collect()}
    assert got == plain_rank(EDGES, range(5), 3)
    first = {r.id: r.g for r in run_full(graph, A.rank(), 1).state(1).collect()}
    assert first[4] == 500_000_000_000 and first[0] == 1_000_000_000_000 + 333_333_333_333


@pytest.mark.parametrize("name", BATCHES)
def test_refine_equals_restart_in_every_iteration(spark, graph, name):
    change = batch(spark, *BATCHES[name])
    old = run_full(graph, A.rank(), 3)
    truth = run_full(graph.apply(change), A.rank(), 3)
    new = refine(old, change)
    assert equal(new, truth)
    if name == "empty":
        assert metrics.total_edges(new) == 0


@pytest.mark.parametrize("engine", ["pair", "unfused", "diff", "hybrid", "tag", "pull", "delta", "changed", "prefix"])
def test_other_engines_equal_restart(spark, graph, engine):
    change = batch(spark, *BATCHES["mixed"])
    p, t = A.rank(), 4
    old = run_full(graph, p, t)
    new = {
        "pair": lambda: refine(old, change, pair=True),
        "unfused": lambda: refine(old, change, fused=False),
        "diff": lambda: differential(old, change),
        "hybrid": lambda: hybrid(History.of(old, "full", cut=2).as_run(), change, 2, t),
        "tag": lambda: baselines.run_tag(old, change),
        "pull": lambda: pull.refine_pull(old, change),
        "delta": lambda: run_delta(graph.apply(change), p, t),
        "changed": lambda: refine(History.of(old, "changed").as_run(), change),
        "prefix": lambda: refine(History.of(old, "prefix").as_run(), change),
    }[engine]()
    assert equal(new, run_full(graph.apply(change), p, t))


def _priors(df):
    return df.select("id", *[F.when(F.col("id") % 3 == k, 0.8).otherwise(0.1).alias(f"phi{k}") for k in range(3)])


@pytest.mark.parametrize("name", ["label", "cotrain", "belief", "factor", "indegree"])
def test_programs_refine(spark, graph, name):
    seed = lambda df: df.withColumn("seed", F.when(F.col("id") == 3, F.lit(1 if name == "label" else 1.0)))
    start = lambda df: df.select("id", (1 + F.col("id") / 10).alias("x0"), (1 + F.col("id") % 2).cast("double").alias("x1"))
    program, decorate = {"label": (A.label(3), seed), "cotrain": (A.cotrain(), seed), "belief": (A.belief(3), _priors), "factor": (A.factor(), start), "indegree": (A.indegree(), lambda df: df)}[name]
    own = Graph(graph.edges, decorate(graph.vertices))
    change = batch(spark, [(1, 2, 3), (7, 0, 1)], [(2, 3, 1)])
    change.attributes = decorate(spark.createDataFrame([(7,)], "id bigint"))
    assert equal(refine(run_full(own, program, 3), change), run_full(own.apply(change), program, 3))


@pytest.mark.parametrize("program", [A.sssp(0), A.bfs(0), A.components(), A.maxreach()], ids=lambda p: p.name)
def test_minima_and_maxima(spark, graph, program):
    change = batch(spark, [(1, 2, 3), (4, 0, 1)], [(0, 1, 2), (3, 4, 1)])
    old, truth = run_full(graph, program, 4), run_full(graph.apply(change), program, 4)
    assert equal(pull.refine_pull(old, change), truth)
    assert equal(pull.refine_pull(old, change, shortcut=True), truth)
    assert equal(pull.refine_multiset(old, change), truth)


def test_monotone_paths(spark, graph):
    change = batch(spark, [(1, 2, 3)], [(3, 4, 1)])
    state, _ = baselines.shortest(graph, 2)
    new, _ = baselines.refine_monotone(graph, state, change, 2)
    truth, _ = baselines.shortest(graph.apply(change), 2)
    assert new.select("id", "dist").exceptAll(truth.select("id", "dist")).isEmpty()


def test_wrong_programs_are_rejected(spark, graph):
    with pytest.raises(ValueError):
        refine(run_full(graph, A.sssp(0), 1), batch(spark))
    with pytest.raises(ValueError):
        pull.refine_multiset(run_full(graph, A.rank(), 1), batch(spark))


def test_inverse_gives_the_same_history_back(spark, graph):
    change = batch(spark, *BATCHES["mixed"])
    old = run_full(graph, A.rank(), 3)
    back = refine(refine(old, change).compact(), change.inverse())
    assert equal(back, old)


def test_two_batches_are_one(spark, graph):
    old = run_full(graph, A.rank(), 3)
    split = refine(refine(old, batch(spark, [(1, 2, 3)])).compact(), batch(spark, [(4, 0, 1)], [(2, 3, 1)]))
    assert equal(split, refine(old, batch(spark, [(1, 2, 3), (4, 0, 1)], [(2, 3, 1)])))


def test_vertex_deletion(spark, graph):
    gone = spark.createDataFrame([(2,)], "id bigint")
    change = Batch(graph.edges.where("false"), expand(graph, gone), removed=gone)
    new = refine(run_full(graph, A.rank(), 3), change)
    truth = run_full(Graph(graph.edges.where("src != 2 and dst != 2"), graph.vertices.where("id != 2")), A.rank(), 3)
    assert equal(new, truth)


def test_sources_of_mutations_resend_everything(spark, graph):
    """Without the changed out-degree in the frontier the first iteration would touch the new edge's target only."""
    old = run_full(graph, A.rank(), 1)
    work = metrics.total_edges(refine(old, batch(spark, [(1, 2, 3)])))
    assert work == 2  # the new edge, and 1 -> 0 with half of its old contribution


def test_pair_form_counts_two_on_retained_edges(spark, graph):
    old, change = run_full(graph, A.rank(), 3), batch(spark, [(1, 2, 3)])
    one, two = metrics.total_edges(refine(old, change)), metrics.total_edges(refine(old, change, pair=True))
    assert two == 2 * one - 3  # the added edge once in each of three iterations


def test_naive_reuse_is_wrong_and_refinement_is_not(spark, graph):
    own = Graph(graph.edges, graph.vertices.withColumn("seed", F.when(F.col("id") == 3, F.lit(1))))
    old, change = run_full(own, A.label(3), 4), batch(spark, [(1, 2, 3)], [(2, 3, 1)])
    truth = run_full(own.apply(change), A.label(3), 4)
    bad = {r.threshold: r.wrong for r in wrong(baselines.run_naive(old, change, 4), truth).collect()}
    good = {r.threshold: r.wrong for r in wrong(refine(old, change), truth).collect()}
    assert bad[0.01] > 0 and set(good.values()) == {0}


def test_net_and_validate(spark, graph):
    rows = [("add", 1, 2, 3, 1), ("del", 1, 2, 3, 2), ("del", 9, 9, 1, 1), ("add", 0, 1, 2, 1), ("del", 8, 7, 1, 1), ("add", 2, 0, 6, 1), ("add", 4, 0, 1, 1), ("add", 4, 0, 2, 2)]
    found = validate(graph, net(spark.createDataFrame(rows, "op string, src bigint, dst bigint, w bigint, seq bigint")))
    assert {tuple(r) for r in found.added.collect()} == {(2, 0, 6), (4, 0, 2)}
    assert {tuple(r) for r in found.deleted.collect()} == {(2, 0, 5)}


def test_triangles(spark, graph):
    change = batch(spark, [(1, 2, 3), (0, 3, 1)], [(3, 2, 2)])
    counts = triangles.per_vertex(triangles.cycles(graph.edges))
    truth = triangles.per_vertex(triangles.cycles(graph.apply(change).edges))
    for got in (triangles.refine(counts, graph, change), triangles.reset(counts, graph, change)):
        assert got.exceptAll(truth).isEmpty() and truth.exceptAll(got).isEmpty()
    assert triangles.count(graph.apply(change).edges).head()[0] == truth.agg(F.sum("n")).head()[0] / 3


def _met(edges):
    """Cycles through each vertex by trying all triples of edges."""
    out, pairs = {}, {(a, b) for a, b, *_ in edges}
    for a, b in pairs:
        for b2, c in pairs:
            if b2 == b and (c, a) in pairs:
                out[a] = out.get(a, 0) + 1
    return out


@pytest.mark.parametrize("seed", [1, 2])
def test_triangles_against_all_triples(spark, seed):
    """Random graphs with loops, a hub, changed weights and edges that are mutated in several places of one cycle."""
    import random

    draw = random.Random(seed)
    pairs = [(a, b) for a in range(9) for b in range(9) if draw.random() < (0.9 if 0 in (a, b) else 0.35)]
    old = [(a, b, 1) for a, b in pairs if draw.random() < 0.7]
    gone = [e for e in old if draw.random() < 0.3]
    come = [(a, b, 2) for a, b in pairs if (a, b, 1) not in old] + [(a, b, 3) for a, b, _ in gone[:2]]
    new = [e for e in old if e not in gone] + come
    own, change = Graph.of(literal(spark, old)), batch(spark, come, gone)
    found = lambda frame: {r.id: r.n for r in frame.collect()}
    counts = triangles.per_vertex(triangles.cycles(own.edges))
    assert found(counts) == _met(old)
    assert found(triangles.refine(counts, own, change)) == found(triangles.reset(counts, own, change)) == _met(new)
    plain = _met([e for e in new if e[0] != e[1]])
    assert triangles.count(literal(spark, new)).head()[0] == sum(plain.values()) // 3


def test_history_layouts_and_edges(spark, graph):
    run = run_full(graph, A.rank(), 4)
    for layout in ("full", "changed", "prefix"):
        assert equal(History.of(run, layout).as_run(), run)
    assert dependency_edges(run).count() == 4 * len(EDGES)
    assert metrics.changed_by_iteration(run).count() == 4


@pytest.mark.parametrize("name", ["mixed", "new_vertex", "delete"])
def test_thresholds_are_refined(spark, graph, name):
    change = batch(spark, *BATCHES[name])
    old, want = run_threshold(graph, A.rank(), 6, 0.05), run_threshold(graph.apply(change), A.rank(), 6, 0.05)
    got = refine_threshold(old, change)
    shown = lambda run, i: sorted(map(tuple, run.state(i).select("id", "g", "s_rank").collect()))
    for i in (1, 3, 6):
        assert shown(got, i) == shown(want, i)


def test_thresholds_send_less(spark, graph):
    exact, rough = run_delta(graph, A.rank(), 6), run_threshold(graph, A.rank(), 6, 0.05)
    assert metrics.total_edges(rough) < metrics.total_edges(exact)
    assert equal(run_threshold(graph, A.rank(), 3, 0.0), run_delta(graph, A.rank(), 3))


def test_convergence_stops(spark, graph):
    assert run_full(graph, A.bfs(0), 1).iterations == 1
    assert run_full(graph, A.rank(), 60, converged=1e-3).iterations < 60


def test_chooser(spark, graph):
    old = run_full(graph, A.rank(), 2)
    assert choose(old, batch(spark, [(1, 2, 3), (4, 0, 1)])).engine == "delta_restart"
    assert choose(run_full(graph, A.sssp(0), 2), batch(spark, [(1, 2, 3)])).engine == "refine_pull"
    run, plan = update(old, batch(spark, [(1, 2, 3)]), "refine")
    assert equal(run, run_full(graph.apply(batch(spark, [(1, 2, 3)])), A.rank(), 2)) and "refine" in plan.explain()


def test_engine_plans_have_no_product(spark, graph):
    plan = refine(run_full(graph, A.rank(), 2), batch(spark, [(1, 2, 3)])).values()._jdf.queryExecution().toString()
    assert "CartesianProduct" not in plan and "BroadcastNestedLoopJoin" not in plan


def test_paths_run_until_nothing_changes(spark):
    """A vertex reached late has moved; a path that a batch makes longer needs more rounds than the first run had."""
    from bsprefine.operators.full import run_settled

    line = [(k, k + 1, 1) for k in range(4)] + [(0, 20, 1), (20, 21, 1), (21, 22, 1)]
    g = Graph.of(literal(spark, line).cache())
    change = Batch(literal(spark, [(22, 1, 1)]), literal(spark, [(0, 1, 1)]))
    first = run_settled(g, A.bfs(0))
    assert {r[0]: r[1] for r in first.values().collect()}[4] == 4
    new = pull.refine_pull(first, change, shortcut=True)
    last = run_settled(new.graph, new.program, new.state(new.iterations).select("id", *new.program.slots))
    found = {r[0]: r[1] for r in last.values().collect()}
    assert [found[k] for k in (0, 20, 22, 1, 4)] == [0, 1, 3, 4, 7]


@pytest.mark.parametrize("bound", [3, 15, 40])
def test_carried_paths_keep_the_bound_of_hops(spark, bound):
    """A chain longer than a dozen edges, before and after: each result is that of as many rounds of a restart."""
    chain = [(i, i + 1, 1) for i in range(34)]
    graph = Graph.of(literal(spark, [*chain[:17], *chain[18:], (0, 30, 100)]).cache())
    change = Batch(literal(spark, [(17, 18, 1)]), graph.edges.where("false"))
    got = {r.id: r.dist for r in baselines.carried_paths(graph, change, 0, bound).collect()}
    want = {i: i if i <= bound else None for i in range(35)}
    for i in range(30, 35):
        if i > bound and i - 29 <= bound:
            want[i] = 100 + i - 30
    assert got == want


@pytest.mark.parametrize("scale", [1.0, 200.0])
def test_similar_edges_over_many_cells(spark, tmp_path, monkeypatch, scale):
    """Against whole numbers of any size: cells of few vectors, copies, a vector of zeros (which once ended the job), one of
    another length, missing ones; with sums of squares that doubles hold and ones that they don't."""
    import random

    monkeypatch.setattr(sources, "CELL", 7)
    draw = random.Random(3)
    rows = [(i, [float(np.float32(draw.gauss(0, scale))) for _ in range(6)]) for i in range(40)]
    rows += [(40, rows[3][1]), (41, [0.0] * 6), (42, [1.0, 2.0]), (43, [2.0, 4.5]), (44, None), (45, [1.0, None, 0.0, 0.0, 0.0, 0.0])]
    spark.createDataFrame(rows, "vec_id bigint, embedding array<float>").repartition(3).write.parquet(f"{tmp_path}/embeddings.parquet")
    want = {}
    whole = {i: [math.floor(x * 1048576) for x in v] for i, v in rows if v and None not in v and any(v)}
    for i, x in whole.items():
        for j, y in whole.items():
            if i < j and len(x) == len(y):
                cos = float(sum(a * b for a, b in zip(x, y))) / math.sqrt(float(sum(a * a for a in x)) * float(sum(b * b for b in y)))
                if cos > 0.3:
                    want[i, j] = math.floor(cos * 1e6)
    got = [(r.src, r.dst, r.w) for r in sources.similar_edges(spark, str(tmp_path)).collect()]
    assert len(got) == len(want) > 50 and {(a, b): w for a, b, w in got} == want
    near = [(r.src, r.dst, r.w) for r in sources.similar_edges_lsh(spark, str(tmp_path), bucket=0.5).collect()]
    assert len(near) == len({x[:2] for x in near}) >= 0.9 * len(want) and all(want[a, b] == w for a, b, w in near)
    both = sorted(tuple(r) for r in sources.both_ways(literal(spark, [(1, 2, 5), (3, 1, 2)])).collect())
    assert both == [(1, 2, 5), (1, 3, 2), (2, 1, 5), (3, 1, 2)]


@pytest.mark.parametrize("cell", [40, 8_000_000])
def test_undirected_triangles_over_cells(spark, monkeypatch, cell):
    """Against all triples, with a hub, in one cell and in many; paths are opened in short runs."""
    import random
    from itertools import combinations

    monkeypatch.setattr(triangles, "CELL_EDGES", cell)
    draw = random.Random(5)
    pairs = {(a, b) for a, b in combinations(range(30), 2) if a == 0 or draw.random() < 0.3}
    want = sum((a, b) in pairs and (b, c) in pairs and (a, c) in pairs for a, b, c in combinations(range(30), 3))
    assert triangles.undirected(literal(spark, sorted(pairs))).collect()[0].triangles == want
    assert triangles.undirected(literal(spark, [(1, 2)]).where("src > 5")).collect()[0].triangles == 0
    monkeypatch.setattr(triangles, "PATHS", 7)
    assert triangles.closed(*(np.array(x) for x in zip(*sorted(pairs)))) == want


def test_array_form_equals_columns(spark, monkeypatch):
    """Restart, refinement, a second refinement and going on from old results: every iteration and the edges worked on, in
    many cells; with deletions, a new vertex, one without edges and vertices without inputs."""
    import random

    monkeypatch.setattr(arrays, "CELL_EDGES", 5)
    draw = random.Random(11)
    pairs = sorted({(draw.randrange(0, 90, 3), draw.randrange(0, 90, 3)) for _ in range(150)})
    edges = literal(spark, [(a, b, draw.randrange(1, 10**6)) for a, b in pairs if a != b] + [(200, 3, 77)]).cache()
    seeded = lambda df: df.withColumn("seed", F.when(F.col("id") % 4 == 1, F.expr("cast(id % 3 as int)")))
    graph = Graph(edges, seeded(Graph.of(edges).vertices.unionByName(spark.range(1).select(F.lit(500).cast("bigint").alias("id")))))
    change = Batch(literal(spark, [(3, 700, 9), (700, 6, 5), (500, 9, 123456)]), edges.where("src % 4 = 0"))
    change.attributes = seeded(change.added.select(F.explode(F.array("src", "dst")).alias("id")).distinct())
    more = Batch(literal(spark, [(501, 9, 12)]), edges.where("src % 4 = 2 and dst % 2 = 0"))
    found = []
    laid = []
    monkeypatch.setattr(arrays, "lay", lambda edges, ids, store, name, lay=arrays.lay: laid.append(name) or lay(edges, ids, store, name))
    for program in (A.label(3), replace(A.label(3), arrays=None)):
        old = run_full(graph, program, 4)
        new = refine(old, change).compact()
        found.append([old, new, refine(new, more), baselines.run_naive(old, change, 2)])
    assert graph.laid.count > 10
    assert laid == ["cells", "cells-changed", "cells", "cells-changed", "cells"]  # a graph once, for all runs on it
    for mine, truth in zip(*found):
        assert equal(mine, truth) and mine.state(0).exceptAll(truth.state(0).select(*mine.state(0).columns)).isEmpty()
        assert {tuple(r) for r in mine.edges_processed().collect()} == {tuple(r) for r in truth.edges_processed().collect()}
    assert "Exchange" not in found[0][0].state(1)._jdf.queryExecution().toString()


def test_edges_are_packed_before_they_are_shuffled():
    """A row for each cell that has edges, with all of them in their order, whether keys are short or long."""
    j, count, n = np.array([7, 0, 9, 7, 1], np.int32), 5, 10
    parts = [{"i": np.arange(3, dtype=np.int32), "j": j[:3], "w": np.arange(3), "come": np.ones(3, np.int8)}, {"i": np.arange(3, 5, dtype=np.int32), "j": j[3:], "w": np.arange(3, 5), "come": np.zeros(2, np.int8)}]
    rows = arrays._by_cell(parts, count, n).to_pylist()
    read = {r["cell"]: [np.frombuffer(r[x], kind).tolist() for x, kind in arrays.PACKED.items()] for r in rows}
    assert read == {0: [[1, 4], [0, 1], [1, 4], [1, 0]], 3: [[0, 3], [7, 7], [0, 3], [1, 0]], 4: [[2], [9], [2], [1]]}
    for most in (9, 1 << 20):
        assert arrays._order(j, most).tolist() == [1, 4, 0, 3, 2]


@pytest.mark.parametrize("hi, top", [(5, 9), (1 << 17, 9), (5, 1 << 40), (1 << 17, 1 << 40)])
def test_narrow_cells_keep_their_edges(hi, top):
    """Targets and weights that fit fewer bytes and such that don't, without signs."""
    cell = {"i": np.arange(4, dtype=np.int32), "j": np.array([3, 3, 4, hi - 1], np.int32), "w": np.array([-1, 2, 3, top])}
    narrow = arrays._narrow(cell, 3, hi)
    assert narrow["j"].itemsize == (2 if hi == 5 else 4) and narrow["w"].itemsize == (4 if top == 9 else 8)
    row = pa.RecordBatch.from_pydict({x: pa.array([narrow[x].tobytes() if x in narrow else b""], pa.binary()) for x in arrays.PACKED})
    sums, n = arrays._sums(row, 0, 3, hi - 3, ("g",), lambda i, w, _: (None, {"g": w * 10}, None))
    want = np.zeros(hi - 3, np.int64)
    np.add.at(want, cell["j"] - 3, cell["w"] * 10)
    assert (sums["g"] == want).all() and n.sum() == 4


def test_packed_edges_equal_rows(spark, tmp_path, monkeypatch):
    """Edges, vertices, degrees, halves and batches of packed edges are those of rows, and so is a run on them; ids below
    0 too, and an id whose place is beyond 64 bits is refused."""
    import random

    from bsprefine import packed, workloads

    draw = random.Random(9)
    pairs = sorted({tuple(sorted((draw.randrange(-40, 400), draw.randrange(-40, 400)))) for _ in range(6000)})
    some = pd.DataFrame([(a, b, draw.randrange(1, 10**6)) for a, b in pairs if a != b], columns=["src", "dst", "w"])
    rows = sources.both_ways(spark.createDataFrame(some)).cache()
    cut = packed.both_ways(spark.createDataFrame(pd.concat([packed.pack(some[:1000]), packed.pack(some[1000:])]), packed.KIND))
    same = lambda a, b: sorted(map(tuple, a.collect())) == sorted(map(tuple, b.collect()))
    assert same(packed.rows(cut), rows) and packed.count(cut) == rows.count() == 2 * len(some)
    assert same(packed.endpoints(cut), workloads.endpoints(rows)) and same(packed.out_degree(cut), rows.groupBy("src").count())
    seeds = lambda ids: ids.withColumn("seed", F.when(F.col("id") % 5 == 0, F.expr("cast(pmod(id, 3) as int)")))
    for thin, side in ((1, None), (3, None), (1, "hi"), (1, "lo")):
        graph, batch = workloads.packed_graph_and_batch(cut, seeds, thin=thin, side=side)
        own, change = workloads.graph_and_batch(rows, seeds, thin=thin)
        if side:
            change = Batch(workloads.degree_batch(rows, side), rows.where("false"))
        assert batch.added.count() and same(graph.edges, own.edges) and same(graph.vertices, own.vertices)
        assert same(batch.added, change.added) and same(batch.deleted, change.deleted) and same(batch.attributes, seeds(workloads.endpoints(change.added)))
    monkeypatch.setattr(arrays, "HELD", 500)
    graph, batch = workloads.packed_graph_and_batch(cut, seeds)
    own, change = workloads.graph_and_batch(rows, seeds)
    assert equal(refine(run_full(graph, A.label(3), 3), batch), refine(run_full(own, replace(A.label(3), arrays=None), 3), change))
    with pytest.raises(OverflowError):
        workloads._residue(np.array([1 << 60]), np.array([1]), 7919, 104729, 1000)


def test_layouts_follow_batches(spark, monkeypatch):
    """Cells that take in batch after batch give what a restart on rows gives, with new vertices between, before and after the
    old ones, and an edge that comes back; edges are laid out anew where cells would grow too large."""
    import random

    monkeypatch.setattr(arrays, "CELL_EDGES", 9)
    draw = random.Random(5)
    pairs = sorted({(draw.randrange(6, 90, 3), draw.randrange(6, 90, 3)) for _ in range(150)})
    edges = literal(spark, [(a, b, draw.randrange(1, 10**6)) for a, b in pairs if a != b]).cache()
    seeded = lambda df: df.withColumn("seed", F.when(F.col("id") % 4 == 1, F.expr("cast(id % 3 as int)")))
    changes = [
        Batch(literal(spark, [(3, 9, 7), (9, 31, 1 << 40), (700, 6, 5), (6, 700, 4)]), edges.where("src % 4 = 0")),
        Batch(edges.where("src % 8 = 0").withColumn("w", F.lit(3).cast("bigint")), edges.where("src % 4 = 2 and dst % 2 = 0")),
        Batch(literal(spark, [(1000 + a, b, 1) for a in range(40) for b in range(1000, 1040) if 1000 + a != b]), edges.where("false")),
    ]
    laid = []
    monkeypatch.setattr(arrays, "lay", lambda edges, ids, store, name, lay=arrays.lay: laid.append(name) or lay(edges, ids, store, name))
    graph = Graph(edges, seeded(Graph.of(edges).vertices))
    mine, rows = run_full(graph, A.label(3), 3), Graph(graph.edges, graph.vertices)
    for change in changes:
        change.attributes = seeded(change.added.select(F.explode(F.array("src", "dst")).alias("id")).distinct())
        graph, rows = graph.advance(change), rows.apply(change)
        mine, truth = refine(mine, change), run_full(rows, replace(A.label(3), arrays=None), 3)
        assert mine.graph is graph and equal(mine, truth) and equal(run_full(graph, A.label(3), 3), truth)
    assert laid == ["cells", "cells-changed", "cells-changed", "cells-changed", "cells"]


def _label_values(edges, ids, seed, c, t):
    for _ in range(t):
        g = np.zeros((len(ids), 10))
        for a, b, w in edges:
            g[ids[b]] += np.floor(c[ids[a]] * w * 1e6)
        total = g.sum(1)[:, None]
        c = np.where(seed[:, None] >= 0, seed[:, None] == np.arange(10), np.where(total > 0, g / np.where(total > 0, total, 1), 0.1))
    return c


def test_naive_error_takes_all_ten_batches(spark, monkeypatch):
    """Wrong vertices after each of ten batches, which bring all edges of the other half, against loops."""
    from bsprefine import queries

    d, t = "/root/testdata/sf0.001", 2
    monkeypatch.setattr(queries, "T", t)
    found = {(r.engine, r.batch, r.threshold): r.wrong for r in queries.naive_error(spark, d).collect()}
    pairs = [tuple(r) for r in sources.similar_edges(spark, d).collect()]
    edges = sorted(pairs + [(b, a, w) for a, b, w in pairs])
    seeds = {r.vec_id: r.label for r in sources.table(spark, d, "embeddings").collect() if r.vec_id % 5 == 0}
    place, drawn = (lambda a, b: (a * 7919 + b * 104729) % 1000), (lambda a, b: (a * 97 + b * 89) % 1000)
    there, named, want, c = [e for e in edges if place(*e[:2]) < 500], set(), {}, None
    for b in range(-1, 10):
        if b >= 0:
            there = [e for e in there if not (place(*e[:2]) < 500 and drawn(*e[:2]) // 5 == b)] + [e for e in edges if place(*e[:2]) // 50 == 10 + b]
        old, named = sorted(named), named | {x for e in there for x in e[:2]}
        ids = {x: k for k, x in enumerate(sorted(named))}
        seed = np.array([seeds.get(x, -1) for x in ids])
        first = np.where(seed[:, None] >= 0, seed[:, None] == np.arange(10), 0.1)
        start = first.copy()
        for k, x in enumerate(old):
            start[ids[x]] = c[k]
        c, truth = _label_values(there, ids, seed, start, t), _label_values(there, ids, seed, first, t)
        error = (np.abs(c - truth) / np.maximum(np.abs(truth), 1e-12)).max(1)
        if b >= 0:
            want |= {("naive_reuse", b, x): int((error >= x).sum()) for x in (0.01, 0.1)} | {("refine", b, x): 0 for x in (0.01, 0.1)}
    assert len(there) + sum(place(*e[:2]) < 500 and drawn(*e[:2]) < 50 for e in edges) == len(edges)
    assert found == want


def test_sums_of_a_cell_across_chunks(monkeypatch):
    """A target whose edges lie in several chunks, a target without edges, and edges that are left out."""
    monkeypatch.setattr(arrays, "CHUNK", 3)
    to, w = np.array([4, 4, 4, 4, 4, 5, 7, 7], np.int32), np.arange(1, 9)
    row = {"i": np.arange(8, dtype=np.int32), "j": to, "w": w, "come": np.zeros(8, np.int8)}
    cell = pa.RecordBatch.from_pydict({x: pa.array([v.tobytes()], pa.binary()) for x, v in row.items()})
    sums, n = arrays._sums(cell, 0, 4, 5, ("g",), lambda i, w, _: (None, {"g": w * 10}, np.ones(len(i), np.int64)))
    assert sums["g"].tolist() == [150, 60, 0, 150, 0] and n.tolist() == [5, 1, 0, 2, 0]

    def odd(i, w, _):
        kept = np.flatnonzero(w % 2)
        return kept, {"g": w[kept]}, np.ones(len(kept), np.int64)

    sums, n = arrays._sums(cell, 0, 4, 5, ("g",), odd)
    assert sums["g"].tolist() == [9, 0, 0, 7, 0] and n.tolist() == [3, 0, 0, 1, 0]


def test_wide_buckets_meet_once(spark, tmp_path, monkeypatch):
    """Where buckets hold more pairs than there are, all vectors meet once, with the edges that their buckets give."""
    import random

    draw = random.Random(4)
    rows = [(i, [float(np.float32(draw.gauss(0, 1))) for _ in range(4)]) for i in range(60)]
    spark.createDataFrame(rows, "vec_id bigint, embedding array<float>").write.parquet(f"{tmp_path}/embeddings.parquet")
    edges = lambda **more: sorted(tuple(r) for r in sources.similar_edges_lsh(spark, str(tmp_path), **more).collect())
    narrow = dict(tables=2, bucket=0.25)
    once, few = edges(tables=2), edges(**narrow)
    asked = []
    monkeypatch.setattr(sources, "_all_compared", lambda vectors, count, threshold: asked.append(count) or sources._compared(vectors, threshold))
    assert once == edges(tables=2) and few == edges(**narrow) and 0 < len(few) < len(once)
    assert asked == [60]  # of the two, the wide ones only
