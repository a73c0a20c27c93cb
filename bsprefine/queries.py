"""Registered queries of the graph methods: each computes over the whole graph of its tables; SQL says the same."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import algorithms as A
from . import oracles as O
from . import packed
from . import sources as S
from . import workloads as W
from .accuracy import wrong
from .graph import Batch, Graph, expand, symmetrise
from .history import History, dependency_edges
from .metrics import changed_by_iteration, history_rows
from .operators import baselines, pull, triangles
from .operators.full import run_delta, run_full, run_settled, run_threshold
from .operators.refine import hybrid, refine, refine_threshold
from .store import Store

QUERIES: dict = {}
SQL: dict[str, str] = {}


def register(name: str, sql: str | None = None):
    def put(f):
        QUERIES[name] = f
        if sql is not None:
            SQL[name] = sql
        return f

    return put


def _edges(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A derived graph, kept: every iteration reads it."""
    found = {"visit": S.visit_edges, "trade": S.trade_edges, "supply": lambda s, d: S.both_ways(S.supply_edges(s, d)), "rating": lambda s, d: S.both_ways(S.rating_edges(s, d)), "similar": lambda s, d: S.both_ways(S.similar_edges(s, d)), "docword": lambda s, d: S.both_ways(S.docword_edges(s, d)), "bigram": S.bigram_edges}[name](spark, sf_dir)
    return Store(spark, f"edges-{name}").keep(found, name)


def _similar_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Similar vectors in one direction, packed and kept."""
    return Store(spark, "edges-similar").keep(S.similar_edges(spark, sf_dir, packed=True), "similar")


def _source(edges: DataFrame) -> int:
    return edges.agg(F.min("src")).head()[0] or 0


def _g(run) -> DataFrame:
    return run.state(run.iterations).select("id", "g")


def _rounded(run, digits: int = 6) -> DataFrame:
    return run.values().select("id", *[F.round(v, digits).alias(v) for v in run.program.values])


# ---- rank -----------------------------------------------------------------------------------------------------------

#: Iterations of the experiments.
T = 10


@register("q_rank_full", O.rank(O.VISIT, O.whole(), 10))
def rank_full(spark, d):
    return _g(run_full(Graph.of(_edges(spark, d, "visit")), A.rank(), 10))


@register("q_rank_delta", O.rank(O.VISIT, O.whole(), 10))
def rank_delta(spark, d):
    return _g(run_delta(Graph.of(_edges(spark, d, "visit")), A.rank(), 10))


def _refined(engine, thin: int = 20, add: bool = True, delete: bool = True, t: int = T):
    def query(spark, d):
        graph, batch = W.graph_and_batch(_edges(spark, d, "trade"), thin=thin, add=add, delete=delete)
        return _g(engine(run_full(graph, A.rank(), t), batch))

    return query


_AFTER = O.rank(O.TRADE, O.mutated(thin=20), T)
for _name, _engine in {
    "q_rank_refine": refine,
    "q_rank_refine_pair": lambda r, b: refine(r, b, pair=True),
    "q_rank_unfused": lambda r, b: refine(r, b, fused=False),
    "q_rank_hybrid": lambda r, b: hybrid(History.of(r, "full", cut=3).as_run(), b, 3, T),
    "q_rank_changed_layout": lambda r, b: refine(History.of(r, "changed").as_run(), b),
    "q_rank_prefix_layout": lambda r, b: refine(History.of(r, "prefix").as_run(), b),
    "q_rank_pull": pull.refine_pull,
    "q_rank_tag": baselines.run_tag,
    "q_diff_rank": baselines.differential,
    "q_rank_restart": lambda r, b: run_full(r.graph.apply(b), r.program, T),
}.items():
    register(_name, _AFTER)(_refined(_engine))
register("q_rank_add_only", O.rank(O.TRADE, O.mutated(thin=20, delete=False), T))(_refined(refine, delete=False))
register("q_rank_delete_only", O.rank(O.TRADE, O.mutated(add=False), T))(_refined(refine, thin=1, add=False))
register("q_rank_empty_batch", O.rank(O.TRADE, O.mutated(batches=()), T))(_refined(refine, add=False, delete=False))


@register("q_rank_two_batches", O.rank(O.TRADE, O.mutated(batches=(0, 1), thin=20), T))
def rank_two_batches(spark, d):
    edges = _edges(spark, d, "trade")
    graph, first = W.graph_and_batch(edges, thin=20)
    return _g(refine(refine(run_full(graph, A.rank(), T), first).compact(), W.batch(edges, 1, thin=20)))


_GONE = "SELECT id FROM (SELECT src AS id FROM e UNION SELECT dst FROM e) WHERE id % 97 = 5"


@register("q_rank_vertex_ops", O.rank(O.TRADE, f"gone AS ({_GONE}), g0 AS ({O.loaded()}), g AS (SELECT * FROM g0 WHERE src NOT IN (SELECT id FROM gone) AND dst NOT IN (SELECT id FROM gone)), v AS (SELECT id FROM (SELECT src AS id FROM g0 UNION SELECT dst FROM g0 UNION SELECT 900000001) WHERE id NOT IN (SELECT id FROM gone))", T))
def rank_vertex_ops(spark, d):
    """Some vertices go with all their edges; an isolated one is new."""
    graph, _ = W.graph_and_batch(_edges(spark, d, "trade"))
    gone = graph.vertices.where("id % 97 = 5")
    created = spark.range(1).select(F.lit(900000001).cast("bigint").alias("id"))
    batch = Batch(graph.edges.where("false"), expand(graph, gone), removed=gone, created=created)
    return _g(refine(run_full(graph, A.rank(), T), batch))


def _eps_sql(graph: str) -> str:
    return O.run(O.TRADE, graph, "SELECT id, g FROM r WHERE i = $T", "SELECT 0, id, CAST(1 AS DOUBLE), CAST(1 AS DOUBLE), CAST(0 AS BIGINT) FROM v", "SELECT i + 1, id, c, CASE WHEN i = 0 THEN s ELSE CASE WHEN abs(c - s) > 0.001 THEN c ELSE s END END, g FROM (SELECT i, id, s, 0.15::DOUBLE + 0.85::DOUBLE * (CAST(g AS DOUBLE) / 1e12) AS c, g FROM (SELECT r.i, p.dst AS id, CAST(sum(p.k * CAST(floor((CASE WHEN p.k = 1 THEN r.s ELSE 0 END) / p.d * 1e12) AS BIGINT)) AS BIGINT) AS g, max(CASE WHEN p.k = 0 THEN r.s END) AS s FROM r JOIN p ON p.src = r.id WHERE r.i < $T GROUP BY r.i, p.dst))", T, "i, id, c, s, g").replace("CASE WHEN i = 0 THEN s ELSE CASE WHEN abs(c - s) > 0.001 THEN c ELSE s END END", "CASE WHEN abs(c - s) > 0.001 THEN c ELSE s END")


@register("q_rank_eps_restart", _eps_sql(O.whole()))
def rank_eps_restart(spark, d):
    return _g(run_threshold(Graph.of(_edges(spark, d, "trade")), A.rank(), T, 0.001))


@register("q_rank_eps", _eps_sql(O.mutated(thin=20)))
def rank_eps(spark, d):
    """Selective scheduling with a tolerance, refined for a batch: what a restart with that tolerance gives."""
    graph, batch = W.graph_and_batch(_edges(spark, d, "trade"), thin=20)
    return _g(refine_threshold(run_threshold(graph, A.rank(), T, 0.001), batch))


# ---- other sums -----------------------------------------------------------------------------------------------------


@register("q_belief_full", O.belief(O.TRADE, O.whole(), T))
def belief_full(spark, d):
    edges = _edges(spark, d, "trade")
    return _rounded(run_full(Graph(edges, W.belief_attributes(spark, d)(W.endpoints(edges))), A.belief(), T))


@register("q_belief_refine", O.belief(O.TRADE, O.mutated(thin=20), T))
def belief_refine(spark, d):
    graph, batch = W.graph_and_batch(_edges(spark, d, "trade"), W.belief_attributes(spark, d), thin=20)
    return _rounded(refine(run_full(graph, A.belief(), T), batch))


_TWO_WAYS = "SELECT src, dst, w FROM s1 UNION ALL SELECT dst, src, w FROM s1"
_SIM = f"vx AS ({O.VECTORS}), s1 AS ({O.SIMILAR}), "


def _long(run) -> DataFrame:
    values = run.values()
    names = run.program.values
    return values.select("id", F.inline(F.array(*[F.struct(F.lit(k).alias("label"), F.round(v, 6).alias("score")) for k, v in enumerate(names)])))


@register("q_label_full", O.label(_TWO_WAYS, O.whole(), T, more=_SIM))
def label_full(spark, d):
    pairs = _similar_pairs(spark, d)
    edges = packed.both_ways(pairs)
    return _long(run_full(Graph(packed.rows(edges), W.label_attributes(spark, d)(packed.endpoints(pairs)), packed=edges), A.label(), T))


@register("q_label_refine", O.label(_TWO_WAYS, O.mutated(), T, more=_SIM))
def label_refine(spark, d):
    graph, batch = W.packed_graph_and_batch(packed.both_ways(_similar_pairs(spark, d)), W.label_attributes(spark, d))
    return _long(refine(run_full(graph, A.label(), T), batch))


def _text_batch(spark, d):
    edges = _edges(spark, d, "docword")
    store = Store(spark, "docword-parts")  # places of text ids are hashes: found once, not in every iteration
    own, come = store.keep(W.loaded(edges, W.PLACE_TEXT), "loaded"), store.keep(W.additions(edges, place=W.PLACE_TEXT), "additions")
    attributes = W.cotrain_attributes(spark, d)
    return Graph(own, attributes(W.endpoints(own))), Batch(come, own.where("false"), attributes=attributes(W.endpoints(come)))


@register("q_cotrain_refine", O.cotrain(f"SELECT src, dst, w FROM ({O.DOCWORD}) UNION ALL SELECT dst, src, w FROM ({O.DOCWORD})", f"g AS (SELECT * FROM e WHERE {O.PLACE_TEXT} < 550), v AS (SELECT src AS id FROM g UNION SELECT dst FROM g)", T))
def cotrain_refine(spark, d):
    graph, batch = _text_batch(spark, d)
    return _rounded(refine(run_full(graph, A.cotrain(), T), batch))


@register("q_factor_refine", O.factor(f"SELECT src, dst, w FROM ({O.RATING}) UNION ALL SELECT dst, src, w FROM ({O.RATING})", O.mutated(thin=20), T))
def factor_refine(spark, d):
    graph, batch = W.graph_and_batch(_edges(spark, d, "rating"), W.factor_attributes, thin=20)
    return _rounded(refine(run_full(graph, A.factor(), T), batch), 5)


@register("q_indegree_refine", f"WITH e AS ({O.TRADE}), {O.mutated()} SELECT v.id, count(g.dst) AS g FROM v LEFT JOIN g ON g.dst = v.id GROUP BY v.id")
def indegree_refine(spark, d):
    graph, batch = W.graph_and_batch(_edges(spark, d, "trade"))
    return _g(refine(run_full(graph, A.indegree(), 1), batch))


# ---- paths and other minima -----------------------------------------------------------------------------------------

_FIRST = "SELECT min(src) FROM e"


def _paths(engine, program=A.sssp, t: int = 8):
    def query(spark, d):
        edges = _edges(spark, d, "trade")
        graph, batch = W.graph_and_batch(edges)
        return engine(run_full(graph, program(_source(edges)), t), batch).values()

    return query


register("q_sssp_full", O.path(O.TRADE, O.mutated(), _FIRST, 8))(_paths(lambda r, b: run_full(r.graph.apply(b), r.program, 8)))
register("q_sssp_refine_pull", O.path(O.TRADE, O.mutated(), _FIRST, 8))(_paths(pull.refine_pull))
register("q_sssp_shortcut", O.path(O.TRADE, O.mutated(), _FIRST, 8))(_paths(lambda r, b: pull.refine_pull(r, b, shortcut=True)))
register("q_sssp_multiset", O.path(O.TRADE, O.mutated(), _FIRST, 8))(_paths(pull.refine_multiset))
register("q_bfs_refine", O.path(O.TRADE, O.mutated(), _FIRST, 6, unit=True))(_paths(lambda r, b: pull.refine_pull(r, b, shortcut=True), A.bfs, 6))


def _settled(engine, program, prepare):
    """Before and after the batch until nothing changes: refinement of the settled run, then more rounds where the batch
    made paths longer. Without SQL: rounds over the whole graph up to a fixed point have no bound but its size."""

    def query(spark, d):
        edges = prepare(spark, d)
        graph, batch = W.graph_and_batch(edges)
        new = engine(run_settled(graph, program(_source(edges))), batch)
        return run_settled(new.graph, new.program, new.state(new.iterations).select("id", *new.program.slots)).values()

    return query


_trade = lambda spark, d: _edges(spark, d, "trade")


@register("q_sssp_full_settled")
def sssp_full_settled(spark, d):
    edges = _trade(spark, d)
    graph, batch = W.graph_and_batch(edges)
    return run_settled(graph.apply(batch), A.sssp(_source(edges))).values()


register("q_sssp_refine_pull_settled")(_settled(pull.refine_pull, A.sssp, _trade))
register("q_sssp_shortcut_settled")(_settled(lambda r, b: pull.refine_pull(r, b, shortcut=True), A.sssp, _trade))
register("q_sssp_multiset_settled")(_settled(pull.refine_multiset, A.sssp, _trade))
register("q_bfs_refine_settled")(_settled(lambda r, b: pull.refine_pull(r, b, shortcut=True), A.bfs, _trade))


@register("q_sssp_monotone", O.path(O.TRADE, O.mutated(), _FIRST, 40))
def sssp_monotone(spark, d):
    edges = _edges(spark, d, "trade")
    graph, batch = W.graph_and_batch(edges)
    source = _source(edges)
    return baselines.refine_monotone(graph, baselines.shortest(graph, source)[0], batch, source)[0].select("id", "dist")


@register("q_sssp_naive_adds", O.path(O.TRADE, O.mutated(delete=False), _FIRST, 40))
def sssp_naive(spark, d):
    """Going on from old results is right for added edges."""
    edges = _edges(spark, d, "trade")
    graph, batch = W.graph_and_batch(edges, delete=False)
    return baselines.carried_paths(graph, batch, _source(edges), 40)


_SYM = f"e0 AS ({O.VISIT}), "


def _symmetric(engine, program, t: int):
    def query(spark, d):
        edges = Store(spark, "sym").keep(symmetrise(_edges(spark, d, "visit")), "edges")
        graph, batch = W.graph_and_batch(edges)
        return engine(run_full(graph, program, t), batch).values()

    return query


_BOTH = f"SELECT src, dst, max(w) AS w FROM (SELECT src, dst, w FROM ({O.VISIT}) UNION ALL SELECT dst, src, w FROM ({O.VISIT})) GROUP BY ALL"
register("q_components_refine", O.extreme(_BOTH, O.mutated(), 4, "min", "low"))(_symmetric(lambda r, b: pull.refine_pull(r, b, shortcut=True), A.components(), 4))
register("q_maxreach_refine", O.extreme(_BOTH, O.mutated(), 3, "max", "high"))(_symmetric(pull.refine_multiset, A.maxreach(), 3))
register("q_components_refine_settled")(_settled(lambda r, b: pull.refine_pull(r, b, shortcut=True), lambda _: A.components(), lambda spark, d: Store(spark, "sym").keep(symmetrise(_edges(spark, d, "visit")), "edges")))
register("q_maxreach_refine_settled")(_settled(pull.refine_multiset, lambda _: A.maxreach(), lambda spark, d: Store(spark, "sym").keep(symmetrise(_edges(spark, d, "visit")), "edges")))


# ---- triangles ------------------------------------------------------------------------------------------------------


@register("q_triangles_full", O.cycles(O.TRADE, O.whole(), "SELECT CAST(count(*) / 3 AS BIGINT) AS triangles FROM t"))
def triangles_full(spark, d):
    return triangles.count(_edges(spark, d, "trade"))


@register("q_triangles_refine", O.cycles(O.TRADE, O.mutated(), "SELECT a AS id, count(*) AS n FROM t GROUP BY a"))
def triangles_refine(spark, d):
    graph, batch = W.graph_and_batch(_edges(spark, d, "trade"))
    return triangles.refine(triangles.per_vertex(triangles.cycles(graph.edges)), graph, batch)


@register("q_triangles_reset", O.cycles(O.TRADE, O.mutated(thin=20), "SELECT a AS id, count(*) AS n FROM t GROUP BY a"))
def triangles_reset(spark, d):
    graph, batch = W.graph_and_batch(_edges(spark, d, "trade"), thin=20)
    return triangles.reset(triangles.per_vertex(triangles.cycles(graph.edges)), graph, batch)


@register("q_triangles_pervertex", O.cycles(O.VISIT, O.whole(), "SELECT a AS id, count(*) AS n FROM t GROUP BY a"))
def triangles_pervertex(spark, d):
    return triangles.per_vertex(triangles.cycles(_edges(spark, d, "visit")))


@register("q_triangles_feedforward", f"WITH g AS ({O.TRADE}) SELECT count(*) AS triangles FROM g a JOIN g b ON a.dst = b.src JOIN g c ON c.src = a.src AND c.dst = b.dst")
def triangles_feedforward(spark, d):
    return triangles.feed_forward(_edges(spark, d, "trade"))


@register("q_triangles_undirected", f"WITH g AS ({O.COPURCHASE}) SELECT count(*) AS triangles FROM g a JOIN g b ON a.dst = b.src JOIN g c ON c.src = a.src AND c.dst = b.dst")
def triangles_undirected(spark, d):
    return triangles.undirected(Store(spark, "pairs").keep(S.copurchase_edges(spark, d), "pairs"))


# ---- measures -------------------------------------------------------------------------------------------------------


@register("q_work_by_iteration", O.rank(O.TRADE, O.mutated(batches=()), T, "SELECT CAST(i AS INT) AS iter, (SELECT count(*) FROM g) AS edges FROM (SELECT DISTINCT i FROM r WHERE i > 0)"))
def work_by_iteration(spark, d):
    graph, _ = W.graph_and_batch(_edges(spark, d, "trade"))
    return run_full(graph, A.rank(), T).edges_processed()


@register("q_changed_by_iteration", O.rank(O.TRADE, O.mutated(batches=()), T, "SELECT CAST(r.i AS INT) AS iter, count(*) FILTER (abs(r.c - q.c) > 0.001) AS changed FROM r JOIN r q ON q.id = r.id AND q.i = r.i - 1 GROUP BY r.i"))
def changed(spark, d):
    graph, _ = W.graph_and_batch(_edges(spark, d, "trade"))
    return changed_by_iteration(run_full(graph, A.rank(), T), 0.001)


@register("q_history_size", O.rank(O.TRADE, O.mutated(batches=()), T, f"SELECT layout, n AS kept FROM (SELECT 'full' AS layout, count(*) AS n FROM r WHERE i > 0 UNION ALL SELECT 'changed', count(*) FROM (SELECT g, i, lag(g, 1, 0) OVER (PARTITION BY id ORDER BY i) AS b FROM r WHERE i > 0) WHERE g <> b UNION ALL SELECT 'prefix', CAST(coalesce(sum(m), 0) AS BIGINT) FROM (SELECT id, max(i) AS m FROM (SELECT id, g, i, lag(g, 1, 0) OVER (PARTITION BY id ORDER BY i) AS b FROM r WHERE i > 0) WHERE g <> b GROUP BY id) UNION ALL SELECT 'edges', (SELECT count(*) FROM g) * {T})"))
def history_size(spark, d):
    graph, _ = W.graph_and_batch(_edges(spark, d, "trade"))
    return history_rows(run_full(graph, A.rank(), T))


@register("q_dependency_edges", O.rank(O.VISIT, O.mutated(batches=()), 3, "SELECT CAST(r.i AS INT) AS iter, p.src, p.dst, CAST(floor(r.c / p.d * 1e12) AS BIGINT) AS g FROM r JOIN p ON p.src = r.id AND p.k = 1 WHERE r.i < 3"))
def dependency(spark, d):
    graph, _ = W.graph_and_batch(_edges(spark, d, "visit"))
    return dependency_edges(run_full(graph, A.rank(), 3))


@register("q_history_roundtrip", O.rank(O.TRADE, O.mutated(batches=()), T, "SELECT CAST(i AS INT) AS iter, id, g FROM r WHERE i > 0"))
def history_roundtrip(spark, d):
    graph, _ = W.graph_and_batch(_edges(spark, d, "trade"))
    return History.of(run_full(graph, A.rank(), T), "prefix").as_run().history()


@register("q_tag_set", f"WITH RECURSIVE e AS ({O.TRADE}), {O.mutated(thin=60)}, m AS (({O.added(thin=60)}) UNION ALL ({O.deleted(thin=60)})), t AS (SELECT dst AS id FROM m UNION SELECT g.dst FROM g WHERE g.src IN (SELECT src FROM m) UNION SELECT g.dst FROM t JOIN g ON g.src = t.id) SELECT DISTINCT id FROM t")
def tag_set(spark, d):
    graph, batch = W.graph_and_batch(_edges(spark, d, "trade"), thin=60)
    return baselines.tag(run_full(graph, A.rank(), 1), batch)


@register("q_naive_error", None)
def naive_error(spark, d):
    """Wrong vertices at 1 and 10 per cent after each of the ten batches, which bring the whole other half of the edges, for
    results carried on and for refined ones. Tables of a batch go when the next one doesn't need them."""
    graph, batches = W.packed_graph_and_batches(packed.both_ways(_similar_pairs(spark, d)), W.label_attributes(spark, d), range(10))
    naive = good = run_full(graph, A.label(), T)
    store, out = Store(spark, "naive-error"), []
    for b, batch in enumerate(batches):
        graph.advance(batch)
        old = [naive.store, good.store]
        naive, refined = baselines.run_naive(naive, batch, T), refine(good, batch)
        good, truth = refined.compact(), run_full(naive.graph, A.label(), T)
        found = [wrong(run, truth, (0.01, 0.1)).select(F.lit(engine).alias("engine"), F.lit(b).alias("batch"), "threshold", "wrong") for engine, run in (("naive_reuse", naive), ("refine", good))]
        out.append(store.keep(reduce(DataFrame.unionByName, found), f"batch-{b}"))
        for gone in [*old, refined.store, truth.store, *([graph.laid.store] if graph.laid else [])]:
            if gone not in (naive.store, good.store):
                gone.drop()
        graph = naive.graph
    return reduce(DataFrame.unionByName, out)


# ---- experiments: sizes of batches, and degrees of the vertices that they touch ---------------------------------------


def _of_batch(edges: str, attributes, program, shown):
    """Refinement for batch 0 of a graph, every ``thin``-th mutation of it; or for additions of high or low degree."""

    def query(thin: int = 1, side: str | None = None):
        def run(spark, d):
            if edges == "similar":
                graph, batch = W.packed_graph_and_batch(packed.both_ways(_similar_pairs(spark, d)), attributes(spark, d), thin=thin, side=side)
                return shown(refine(run_full(graph, program(), T), batch))
            own = _edges(spark, d, edges)
            graph, batch = W.graph_and_batch(own, attributes(spark, d), thin=thin)
            if side:
                batch = Batch(W.degree_batch(own, side), own.where("false"))
                if attributes(spark, d):
                    batch.attributes = attributes(spark, d)(W.endpoints(batch.added))
            return shown(refine(run_full(graph, program(), T), batch))

        return run

    return query


_BOTH_RATINGS = f"SELECT src, dst, w FROM ({O.RATING}) UNION ALL SELECT dst, src, w FROM ({O.RATING})"
_EXPERIMENTS = {
    "rank": (_of_batch("trade", lambda spark, d: None, A.rank, _g), lambda graph: O.rank(O.TRADE, graph, T)),
    "belief": (_of_batch("trade", W.belief_attributes, A.belief, _rounded), lambda graph: O.belief(O.TRADE, graph, T)),
    "label": (_of_batch("similar", W.label_attributes, A.label, _long), lambda graph: O.label(_TWO_WAYS, graph, T, more=_SIM)),
    "factor": (_of_batch("rating", lambda spark, d: W.factor_attributes, A.factor, lambda run: _rounded(run, 5)), lambda graph: O.factor(_BOTH_RATINGS, graph, T)),
}
for _name, (_query, _sql) in _EXPERIMENTS.items():
    for _thin, _size in ((100, "small"), (10, "medium"), (1, "large")):
        register(f"q_size_{_name}_{_size}", _sql(O.mutated(thin=_thin)))(_query(thin=_thin))
    for _side in ("hi", "lo"):
        register(f"q_degree_{_name}_{_side}", _sql(O.of_degree(_side)))(_query(side=_side))


# ---- choice of engine and streams -----------------------------------------------------------------------------------


@register("q_rank_auto", _AFTER)
def rank_auto(spark, d):
    from .plans import update

    graph, batch = W.graph_and_batch(_edges(spark, d, "trade"), thin=20)
    return _g(update(run_full(graph, A.rank(), T), batch)[0])


@register("q_stream_tumbling", "SELECT time_bucket(INTERVAL 6 HOUR, ts, TIMESTAMP '2000-01-01') AS lo, event_type, count(*) AS n FROM events GROUP BY ALL")
def stream_tumbling(spark, d):
    from .streaming import tumbling

    return tumbling(spark, d)


@register("q_stream_sliding", "SELECT lo, count(*) AS n FROM (SELECT time_bucket(INTERVAL 3 HOUR, ts, TIMESTAMP '2000-01-01') - k * INTERVAL 3 HOUR AS lo FROM events, range(2) AS t(k)) GROUP BY lo")
def stream_sliding(spark, d):
    from .streaming import sliding

    return sliding(spark, d)


@register("q_stream_session", "SELECT user_id, min(ts) AS lo, count(*) AS n FROM (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS s FROM (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 2 HOUR THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY user_id, s")
def stream_session(spark, d):
    from .streaming import sessions

    return sessions(spark, d)


@register("q_stream_dedupe", "SELECT DISTINCT user_id, event_type FROM events")
def stream_dedupe(spark, d):
    from .streaming import deduplicated

    return deduplicated(spark, d)


@register("q_stream_degree", f"WITH e AS ({O.VISIT}) SELECT src AS id, count(*) AS d FROM e GROUP BY src")
def stream_degree(spark, d):
    from .streaming import degrees

    return degrees(spark, d)


@register("q_stream_apply", f"WITH e AS ({O.TRADE}), {O.mutated()} SELECT src, dst, w FROM g")
def stream_apply(spark, d):
    from .streaming import applied

    return applied(spark, d)
