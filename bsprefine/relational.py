"""Queries of the operators around the methods: scans, edge derivations, graph maintenance, joins, aggregates, windows,
sets, functions, streams and user functions; with DuckDB statements that say the same."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import oracles as O
from . import sources as S
from . import workloads as W
from .graph import Graph, context_change, expand, net, symmetrise, validate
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


def t(spark: SparkSession, d: str, name: str) -> DataFrame:
    return S.table(spark, d, name)


# ---- scans and edges ------------------------------------------------------------------------------------------------


@register("q_scan_pruned", "SELECT l_returnflag, count(*) AS n, CAST(sum(l_quantity) AS BIGINT) AS qty FROM lineitem WHERE l_shipdate >= TIMESTAMP '1998-01-01' AND l_shipdate < TIMESTAMP '1999-01-01' GROUP BY ALL")
def scan_pruned(spark, d):
    lines = t(spark, d, "lineitem").where("l_shipdate >= timestamp_ntz'1998-01-01' and l_shipdate < timestamp_ntz'1999-01-01'")
    return lines.groupBy("l_returnflag").agg(F.count("*").alias("n"), F.sum("l_quantity").cast("bigint").alias("qty"))


for _name, _make, _sql in (
    ("q_visit_edges", S.visit_edges, O.VISIT),
    ("q_trade_edges", S.trade_edges, O.TRADE),
    ("q_supply_edges", S.supply_edges, O.SUPPLY),
    ("q_rating_edges", S.rating_edges, O.RATING),
    ("q_copurchase_edges", S.copurchase_edges, O.COPURCHASE),
    ("q_bigram_edges", S.bigram_edges, O.BIGRAM),
    ("q_docword_edges", S.docword_edges, O.DOCWORD),
    ("q_hostpath_edges", S.hostpath_edges, O.HOSTPATH),
    ("q_chat_edges", S.chat_edges, O.CHAT),
    ("q_similar_edges", S.similar_edges, f"WITH vx AS ({O.VECTORS}) {O.SIMILAR}"),
):
    register(_name, _sql)(_make)


@register("q_similar_edges_lsh")
def similar_lsh(spark, d):
    return S.similar_edges_lsh(spark, d)


@register("q_place_edges", "SELECT c_custkey AS src, CAST(1000000000 + c_nationkey AS BIGINT) AS dst, CAST(1 AS BIGINT) AS w FROM customer UNION ALL SELECT CAST(1000000000 + n_nationkey AS BIGINT), CAST(2000000000 + n_regionkey AS BIGINT), 1 FROM nation")
def place(spark, d):
    return S.place_edges(spark, d)


@register("q_edgelist_roundtrip", O.VISIT)
def edgelist_roundtrip(spark, d):
    """Written as text, read back."""
    path = Store(spark, "edgelist").root
    S.visit_edges(spark, d).select(F.concat_ws(" ", "src", "dst", "w").alias("value")).write.text(path)
    return S.edge_list(spark, path)


# ---- graph maintenance ----------------------------------------------------------------------------------------------

#: Mutations with conflicts: deletions and re-additions of one edge, additions twice, deletions of absent edges, loops.
_MUTATIONS = f"""SELECT 'del' AS op, src, dst, w, CAST(1 AS BIGINT) AS seq FROM e WHERE {O.DRAW} < 40
UNION ALL SELECT 'add', src, dst, w + 1, 2 FROM e WHERE {O.DRAW} < 20 UNION ALL SELECT 'add', src, dst, w, 1 FROM e WHERE {O.PLACE} >= 500 AND {O.PLACE} < 560
UNION ALL SELECT 'add', src, dst, w, 2 FROM e WHERE {O.PLACE} >= 500 AND {O.PLACE} < 520 UNION ALL SELECT 'add', src, src, w, 3 FROM e WHERE {O.DRAW} < 3"""
_NETTED = "SELECT op, src, dst, w, seq FROM (SELECT *, row_number() OVER (PARTITION BY src, dst ORDER BY seq DESC, op, w) AS nth FROM m WHERE src <> dst) WHERE nth = 1"
_WITH = f"WITH e AS ({O.TRADE}), g AS ({O.loaded()}), m AS ({_MUTATIONS}), n AS ({_NETTED})"
_ADDS = "SELECT n.src, n.dst, n.w FROM n LEFT JOIN g USING (src, dst) WHERE n.op = 'add' AND (g.w IS NULL OR g.w <> n.w)"
_DELS = "SELECT src, dst, g.w FROM n JOIN g USING (src, dst) WHERE n.op = 'del' OR g.w <> n.w"


def mutations(edges: DataFrame) -> DataFrame:
    rows = lambda where, op, w, seq, dst="dst": edges.where(where).select(F.lit(op).alias("op"), "src", F.col(dst).alias("dst"), F.expr(w).alias("w"), F.lit(seq).cast("bigint").alias("seq"))
    out = rows(f"{W.DRAW} < 40", "del", "w", 1)
    for more in (rows(f"{W.DRAW} < 20", "add", "w + 1", 2), rows(f"{W.PLACE} >= 500 and {W.PLACE} < 560", "add", "w", 1), rows(f"{W.PLACE} >= 500 and {W.PLACE} < 520", "add", "w", 2), rows(f"{W.DRAW} < 3", "add", "w", 3, "src")):
        out = out.unionByName(more)
    return out


def _validated(spark, d):
    edges = S.trade_edges(spark, d)
    graph = Graph.of(W.loaded(edges))
    return graph, validate(graph, net(mutations(edges)))


@register("q_net_batch", f"{_WITH} SELECT op, src, dst, w, seq FROM n")
def net_batch(spark, d):
    return net(mutations(S.trade_edges(spark, d)))


@register("q_valid_adds", f"{_WITH} {_ADDS}")
def valid_adds(spark, d):
    return _validated(spark, d)[1].added


@register("q_valid_deletes", f"{_WITH} {_DELS}")
def valid_deletes(spark, d):
    return _validated(spark, d)[1].deleted


@register("q_apply_batch", f"{_WITH} SELECT src, dst, w FROM g WHERE (src, dst) NOT IN (SELECT (src, dst) FROM ({_DELS})) UNION ALL {_ADDS}")
def apply_batch(spark, d):
    graph, batch = _validated(spark, d)
    return graph.apply(batch).edges


@register("q_degree_change", f"WITH e AS ({O.TRADE}), {O.mutated()}, a AS (SELECT src AS id, count(*) AS d_old FROM g0 GROUP BY src), b AS (SELECT src AS id, count(*) AS d_new FROM g GROUP BY src) SELECT id, coalesce(d_old, 0) AS d_old, coalesce(d_new, 0) AS d_new FROM a FULL JOIN b USING (id) WHERE coalesce(d_old, 0) <> coalesce(d_new, 0)")
def degree_change(spark, d):
    graph, batch = W.graph_and_batch(S.trade_edges(spark, d))
    return context_change(graph, graph.apply(batch))


@register("q_vertex_delete", f"WITH e AS ({O.TRADE}) SELECT src, dst, w FROM e WHERE src % 97 = 5 OR dst % 97 = 5")
def vertex_delete(spark, d):
    graph = Graph.of(S.trade_edges(spark, d))
    return expand(graph, graph.vertices.where("id % 97 = 5"))


@register("q_symmetrise", f"WITH e AS ({O.TRADE}) SELECT src, dst, max(w) AS w FROM (SELECT src, dst, w FROM e UNION ALL SELECT dst, src, w FROM e) GROUP BY ALL")
def symmetrised(spark, d):
    return symmetrise(S.trade_edges(spark, d))


for _side, _order in (("hi", "DESC"), ("lo", "ASC")):
    register(f"q_{_side}_batch", f"WITH e AS ({O.SUPPLY}), dg AS (SELECT src, count(*) AS d FROM ({O.loaded()}) GROUP BY src), x AS (SELECT src FROM (SELECT src, ntile(10) OVER (ORDER BY d {_order}, src) AS k FROM dg) WHERE k = 1) SELECT src, dst, w FROM ({O.added()}) WHERE src IN (SELECT src FROM x)")(lambda spark, d, side=_side: W.degree_batch(S.supply_edges(spark, d), side).select("src", "dst", "w"))


# ---- filters and joins ----------------------------------------------------------------------------------------------


@register("q_filter_predicates", "SELECT CASE WHEN c_acctbal < 0 THEN 'low' WHEN c_acctbal < 5000 THEN 'mid' ELSE 'high' END AS bucket, count(*) AS n FROM customer WHERE c_mktsegment IN ('BUILDING', 'MACHINERY') AND c_acctbal BETWEEN -500 AND 9000 AND c_name LIKE 'Customer%' AND c_nationkey IS NOT NULL GROUP BY ALL")
def filter_predicates(spark, d):
    own = t(spark, d, "customer").where(F.col("c_mktsegment").isin("BUILDING", "MACHINERY") & F.col("c_acctbal").between(-500, 9000) & F.col("c_name").like("Customer%") & F.col("c_nationkey").isNotNull())
    return own.groupBy(F.when(F.col("c_acctbal") < 0, "low").when(F.col("c_acctbal") < 5000, "mid").otherwise("high").alias("bucket")).agg(F.count("*").alias("n"))


_BOTH = f"WITH e AS ({O.TRADE}), {O.mutated()}, a AS (SELECT src AS id, count(*) AS d_old FROM g0 GROUP BY src), b AS (SELECT src AS id, count(*) AS d_new FROM g GROUP BY src)"


def _degrees(spark, d):
    graph, batch = W.graph_and_batch(S.trade_edges(spark, d))
    old, new = graph.out_degree().withColumnRenamed("d", "d_old"), graph.apply(batch).out_degree().withColumnRenamed("d", "d_new")
    return old.join(new, "id", "full_outer")


@register("q_null_safe_changed", f"{_BOTH} SELECT id, d_old, d_new FROM a FULL JOIN b USING (id) WHERE d_old IS DISTINCT FROM d_new")
def null_safe_changed(spark, d):
    return _degrees(spark, d).where(~F.col("d_old").eqNullSafe(F.col("d_new"))).select("id", "d_old", "d_new")


@register("q_join_full", f"{_BOTH} SELECT id, d_old, d_new FROM a FULL JOIN b USING (id)")
def join_full(spark, d):
    return _degrees(spark, d).select("id", "d_old", "d_new")


@register("q_join_broadcast", f"WITH e AS ({O.TRADE}), c AS (SELECT c_custkey AS id, r_name FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey) SELECT x.r_name AS src_region, y.r_name AS dst_region, count(*) AS edges FROM e JOIN c x ON x.id = e.src JOIN c y ON y.id = e.dst GROUP BY ALL")
def join_broadcast(spark, d):
    """Nations and regions have a fixed, small size; customers are joined as Spark sees fit."""
    place = t(spark, d, "nation").join(F.broadcast(t(spark, d, "region")), F.expr("n_regionkey = r_regionkey")).select("n_nationkey", "r_name")
    own = t(spark, d, "customer").join(F.broadcast(place), F.expr("c_nationkey = n_nationkey")).select("c_custkey", "r_name")
    e = S.trade_edges(spark, d)
    e = e.join(own.select(F.col("c_custkey").alias("src"), F.col("r_name").alias("src_region")), "src").join(own.select(F.col("c_custkey").alias("dst"), F.col("r_name").alias("dst_region")), "dst")
    return e.groupBy("src_region", "dst_region").agg(F.count("*").alias("edges"))


@register("q_join_merge", "SELECT o_orderpriority, CAST(sum(CAST(round(l_extendedprice * 100) AS BIGINT) * (100 - CAST(round(l_discount * 100) AS BIGINT))) AS BIGINT) AS revenue FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY ALL")
def join_merge(spark, d):
    lines = t(spark, d, "lineitem").select(F.col("l_orderkey").alias("o_orderkey"), (F.round(F.col("l_extendedprice") * 100).cast("bigint") * (100 - F.round(F.col("l_discount") * 100).cast("bigint"))).alias("r"))
    return t(spark, d, "orders").select("o_orderkey", "o_orderpriority").hint("merge").join(lines, "o_orderkey").groupBy("o_orderpriority").agg(F.sum("r").alias("revenue"))


@register("q_join_left", f"WITH e AS ({O.TRADE}) SELECT c_custkey AS id, count(e.src) AS n_in FROM customer LEFT JOIN e ON e.dst = c_custkey GROUP BY ALL")
def join_left(spark, d):
    inputs = S.trade_edges(spark, d).groupBy(F.col("dst").alias("id")).agg(F.count("*").alias("n"))
    return t(spark, d, "customer").select(F.col("c_custkey").alias("id")).join(inputs, "id", "left").select("id", F.coalesce("n", F.lit(0)).alias("n_in"))


_MONTH = "l_shipdate >= TIMESTAMP '1995-03-01' AND l_shipdate < TIMESTAMP '1995-04-01'"
for _kind, _sql in (("semi", "IN"), ("anti", "NOT IN")):

    def _exists(spark, d, kind=_kind):
        lines = t(spark, d, "lineitem").where("l_shipdate >= timestamp_ntz'1995-03-01' and l_shipdate < timestamp_ntz'1995-04-01'").select(F.col("l_partkey").alias("p_partkey"))
        return t(spark, d, "part").select("p_partkey").join(lines, "p_partkey", f"left_{kind}")

    register(f"q_join_{_kind}", f"SELECT p_partkey FROM part WHERE p_partkey {_sql} (SELECT l_partkey FROM lineitem WHERE {_MONTH})")(_exists)


@register("q_join_theta", "SELECT a.s_nationkey AS nation, count(*) AS pairs FROM supplier a JOIN supplier b ON a.s_nationkey = b.s_nationkey AND a.s_acctbal < b.s_acctbal GROUP BY ALL")
def join_theta(spark, d):
    """Pairs counted without making them: suppliers of a nation with less, from ranks of equal balances."""
    own = t(spark, d, "supplier").select("s_nationkey", "s_acctbal")
    less = F.rank().over(Window.partitionBy("s_nationkey").orderBy("s_acctbal")) - 1
    return own.select(F.col("s_nationkey").alias("nation"), less.alias("less")).groupBy("nation").agg(F.sum("less").cast("bigint").alias("pairs")).where("pairs > 0")


@register("q_join_range", "SELECT lo, count(*) AS n FROM (SELECT time_bucket(INTERVAL 6 HOUR, ts, TIMESTAMP '2000-01-01') AS lo FROM events) GROUP BY lo")
def join_range(spark, d):
    """Events to the six-hour ranges of a generated table: a range join by the day, then the bounds."""
    events = t(spark, d, "events").select("ts", F.to_date("ts").alias("day"))
    days = events.select("day").distinct()
    ranges = days.select("day", F.explode(F.sequence(F.lit(0), F.lit(3))).alias("k")).select("day", (F.col("day").cast("timestamp_ntz") + F.make_dt_interval(hours=F.col("k") * 6)).alias("lo"))
    joined = events.join(ranges, "day").where(F.expr("ts >= lo and ts < lo + interval 6 hours"))
    return joined.groupBy("lo").agg(F.count("*").alias("n"))


@register("q_join_interval", "SELECT a.user_id, count(*) AS pairs FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'view' AND b.event_type = 'purchase' AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR GROUP BY ALL")
def join_interval(spark, d):
    """Equi-join on user and hour bucket (the event's and the next), then the interval."""
    events = t(spark, d, "events").select("user_id", "ts", "event_type", F.date_trunc("hour", F.col("ts").cast("timestamp")).alias("h"))
    a = events.where("event_type = 'view'").select("user_id", F.col("ts").alias("ta"), F.explode(F.array("h", F.expr("h + interval 1 hour"))).alias("h"))
    b = events.where("event_type = 'purchase'").select("user_id", F.col("ts").alias("tb"), "h")
    return a.join(b, ["user_id", "h"]).where(F.expr("tb >= ta and tb <= ta + interval 1 hour")).groupBy("user_id").agg(F.count("*").alias("pairs"))


@register("q_history_asof", O.rank(O.VISIT, O.whole(), 5, "SELECT CAST(q.i AS INT) AS want, r.id, r.g FROM (VALUES (1), (3), (4)) q(i) JOIN r ON r.i = q.i"))
def history_asof(spark, d):
    """The last stored aggregate at or before each wanted iteration, from a history of changes."""
    from . import algorithms as A
    from .history import History
    from .operators.full import run_full

    run = run_full(Graph.of(Store(spark, "visit").keep(S.visit_edges(spark, d), "visit")), A.rank(), 5)
    rows = History.of(run, "changed").rows.select("id", "iter", "g", F.lit(0).alias("ask"))
    asks = run.state(0).select("id", F.explode(F.array(F.lit(1), F.lit(3), F.lit(4))).alias("iter"), F.lit(None).cast("bigint").alias("g"), F.lit(1).alias("ask"))
    last = F.last("g", ignorenulls=True).over(Window.partitionBy("id").orderBy("iter", "ask"))
    return rows.unionByName(asks).select("id", F.col("iter").alias("want"), last.alias("g"), "ask").where("ask = 1").select("want", "id", F.coalesce("g", F.lit(0)).alias("g"))


@register("q_join_cross", "SELECT r_name, s.c_mktsegment, (SELECT count(*) FROM customer c JOIN nation ON c_nationkey = n_nationkey WHERE n_regionkey = r_regionkey AND c.c_mktsegment = s.c_mktsegment) AS n FROM region CROSS JOIN (SELECT DISTINCT c_mktsegment FROM customer) s")
def join_cross(spark, d):
    """Five regions by five segments: both sides have a fixed size."""
    region, nation = t(spark, d, "region"), t(spark, d, "nation")
    own = t(spark, d, "customer").join(F.broadcast(nation), F.expr("c_nationkey = n_nationkey")).groupBy("n_regionkey", "c_mktsegment").agg(F.count("*").alias("n"))
    grid = region.select("r_name", F.col("r_regionkey").alias("n_regionkey")).crossJoin(t(spark, d, "customer").select("c_mktsegment").distinct())
    return grid.join(own, ["n_regionkey", "c_mktsegment"], "left").select("r_name", "c_mktsegment", F.coalesce("n", F.lit(0)).alias("n"))


@register("q_join_lateral", f"WITH e AS ({O.TRADE}) SELECT src, dst, w FROM (SELECT *, row_number() OVER (PARTITION BY src ORDER BY w DESC, dst) AS k FROM e) WHERE k <= 3")
def join_lateral(spark, d):
    """The three heaviest out-edges of each vertex, as a correlated subquery."""
    S.trade_edges(spark, d).createOrReplaceTempView("_trade")
    return spark.sql("SELECT v.src, x.dst, x.w FROM (SELECT DISTINCT src FROM _trade) v, LATERAL (SELECT dst, w FROM _trade e WHERE e.src = v.src ORDER BY w DESC, dst LIMIT 3) x")


# ---- aggregates, windows, order, sets -------------------------------------------------------------------------------


@register("q_agg_sum", f"WITH e AS ({O.SUPPLY}) SELECT dst, CAST(sum(w) AS BIGINT) AS total, count(*) AS n FROM e GROUP BY dst")
def agg_sum(spark, d):
    return S.supply_edges(spark, d).groupBy("dst").agg(F.sum("w").alias("total"), F.count("*").alias("n"))


@register("q_agg_filter", "SELECT l_returnflag, count(*) FILTER (l_discount > 0.05) AS deep, CAST(sum(l_quantity) FILTER (l_tax < 0.03) AS BIGINT) AS qty FROM lineitem GROUP BY ALL")
def agg_filter(spark, d):
    return t(spark, d, "lineitem").groupBy("l_returnflag").agg(F.count_if(F.col("l_discount") > 0.05).alias("deep"), F.expr("cast(sum(l_quantity) filter (where l_tax < 0.03) as bigint)").alias("qty"))


@register("q_agg_moments", "SELECT l_linestatus, round(var_samp(l_quantity), 4) AS var_q, round(stddev_samp(l_quantity), 4) AS sd_q, round(avg(l_quantity), 4) AS avg_q FROM lineitem GROUP BY ALL")
def agg_moments(spark, d):
    return t(spark, d, "lineitem").groupBy("l_linestatus").agg(F.round(F.var_samp("l_quantity"), 4).alias("var_q"), F.round(F.stddev_samp("l_quantity"), 4).alias("sd_q"), F.round(F.avg("l_quantity"), 4).alias("avg_q"))


@register("q_agg_collect", f"WITH e AS ({O.TRADE}) SELECT src, string_agg(CAST(dst AS VARCHAR), ',' ORDER BY dst) AS next FROM e GROUP BY src")
def agg_collect(spark, d):
    return S.trade_edges(spark, d).groupBy("src").agg(F.array_join(F.transform(F.array_sort(F.collect_list("dst")), lambda x: x.cast("string")), ",").alias("next"))


@register("q_agg_distinct", "SELECT o_custkey, count(DISTINCT l_partkey) AS parts, count(DISTINCT l_suppkey) AS suppliers FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY ALL")
def agg_distinct(spark, d):
    lines = t(spark, d, "lineitem").select(F.col("l_orderkey").alias("o_orderkey"), "l_partkey", "l_suppkey")
    return t(spark, d, "orders").select("o_orderkey", "o_custkey").join(lines, "o_orderkey").groupBy("o_custkey").agg(F.count_distinct("l_partkey").alias("parts"), F.count_distinct("l_suppkey").alias("suppliers"))


@register("q_agg_approx")
def agg_approx(spark, d):
    return t(spark, d, "events").groupBy("event_type").agg(F.approx_count_distinct("user_id").alias("users"), F.percentile_approx("value", 0.5).alias("median"))


@register("q_agg_minby", "SELECT o_custkey, arg_max(o_orderkey, (o_orderdate, o_orderkey)) AS latest FROM orders GROUP BY ALL")
def agg_minby(spark, d):
    return t(spark, d, "orders").groupBy("o_custkey").agg(F.max_by("o_orderkey", F.struct("o_orderdate", "o_orderkey")).alias("latest"))


@register("q_agg_product", f"WITH e AS ({O.TRADE}) SELECT dst, round(exp(sum(ln(1 + w / 100.0))), 6) AS product FROM e GROUP BY dst")
def agg_product(spark, d):
    return S.trade_edges(spark, d).groupBy("dst").agg(F.round(F.exp(F.sum(F.log(1 + F.col("w") / 100))), 6).alias("product"))


_SALES = "FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey JOIN orders ON o_custkey = c_custkey"


def _sales(spark, d):
    place = t(spark, d, "nation").join(F.broadcast(t(spark, d, "region")), F.expr("n_regionkey = r_regionkey"))
    own = t(spark, d, "customer").join(F.broadcast(place), F.expr("c_nationkey = n_nationkey")).select("c_custkey", "c_mktsegment", "n_name", "r_name")
    return t(spark, d, "orders").select(F.col("o_custkey").alias("c_custkey")).join(own, "c_custkey")


@register("q_agg_cube", f"SELECT r_name, c_mktsegment, CAST(grouping_id(r_name, c_mktsegment) AS BIGINT) AS gid, count(*) AS n {_SALES} GROUP BY CUBE (r_name, c_mktsegment)")
def agg_cube(spark, d):
    return _sales(spark, d).cube("r_name", "c_mktsegment").agg(F.grouping_id().alias("gid"), F.count("*").alias("n"))


@register("q_agg_rollup", f"SELECT r_name, n_name, CAST(grouping_id(r_name, n_name) AS BIGINT) AS gid, count(*) AS n {_SALES} GROUP BY ROLLUP (r_name, n_name)")
def agg_rollup(spark, d):
    return _sales(spark, d).rollup("r_name", "n_name").agg(F.grouping_id().alias("gid"), F.count("*").alias("n"))


@register("q_agg_grouping_sets", f"SELECT r_name, c_mktsegment, count(*) AS n {_SALES} GROUP BY GROUPING SETS ((r_name), (c_mktsegment), ())")
def agg_grouping_sets(spark, d):
    sales = _sales(spark, d).select("r_name", "c_mktsegment")
    return sales.groupingSets([["r_name"], ["c_mktsegment"], []], "r_name", "c_mktsegment").agg(F.count("*").alias("n"))


_TYPES = ("click", "login", "logout", "purchase", "view")


@register("q_agg_pivot", "SELECT user_id, " + ", ".join(f"count(*) FILTER (event_type = '{k}') AS n_{k}" for k in _TYPES) + " FROM events GROUP BY ALL")
def agg_pivot(spark, d):
    wide = t(spark, d, "events").groupBy("user_id").pivot("event_type", list(_TYPES)).agg(F.count(F.lit(1)))
    return wide.select("user_id", *[F.coalesce(k, F.lit(0)).alias(f"n_{k}") for k in _TYPES])


_IN = f"WITH e AS ({O.TRADE}), n AS (SELECT dst AS id, count(*) AS n FROM e GROUP BY dst)"


def _inputs(spark, d):
    return S.trade_edges(spark, d).groupBy(F.col("dst").alias("id")).agg(F.count("*").alias("n"))


@register("q_win_rank", f"{_IN} SELECT id, row_number() OVER w AS rn, dense_rank() OVER (PARTITION BY id % 10 ORDER BY n DESC) AS dr, ntile(10) OVER w AS tile FROM n WINDOW w AS (PARTITION BY id % 10 ORDER BY n DESC, id)")
def win_rank(spark, d):
    part = Window.partitionBy(F.col("id") % 10)
    total = part.orderBy(F.desc("n"), "id")
    return _inputs(spark, d).select("id", F.row_number().over(total).alias("rn"), F.dense_rank().over(part.orderBy(F.desc("n"))).alias("dr"), F.ntile(10).over(total).alias("tile"))


@register("q_win_lag", O.rank(O.VISIT, O.whole(), 4, "SELECT CAST(i AS INT) AS iter, id, g - lag(g) OVER (PARTITION BY id ORDER BY i) AS step FROM r WHERE i > 0"))
def win_lag(spark, d):
    from . import algorithms as A
    from .operators.full import run_full

    rows = run_full(Graph.of(Store(spark, "visit").keep(S.visit_edges(spark, d), "visit")), A.rank(), 4).history()
    return rows.select("iter", "id", (F.col("g") - F.lag("g").over(Window.partitionBy("id").orderBy("iter"))).alias("step"))


@register("q_win_frames", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS seen, round(sum(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 4) AS three, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 1 HOUR PRECEDING AND CURRENT ROW) AS hour FROM events")
def win_frames(spark, d):
    user = Window.partitionBy("user_id")
    rows = user.orderBy("ts", "event_id")
    micros = F.unix_micros(F.col("ts").cast("timestamp"))
    events = t(spark, d, "events").withColumn("us", micros)
    return events.select("event_id", F.count("*").over(rows.rowsBetween(Window.unboundedPreceding, 0)).alias("seen"), F.round(F.sum("value").over(rows.rowsBetween(-2, 0)), 4).alias("three"), F.count("*").over(user.orderBy("us").rangeBetween(-3_600_000_000, 0)).alias("hour"))


@register("q_win_lastvalue", "SELECT event_id, last_value(CASE WHEN event_type = 'purchase' THEN value END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS last_purchase FROM events")
def win_lastvalue(spark, d):
    rows = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, 0)
    return t(spark, d, "events").select("event_id", F.last(F.when(F.col("event_type") == "purchase", F.col("value")), ignorenulls=True).over(rows).alias("last_purchase"))


@register("q_topk_rank", O.rank(O.VISIT, O.whole(), 5, "SELECT id, g FROM r WHERE i = 5 ORDER BY g DESC, id LIMIT 10"))
def topk_rank(spark, d):
    from . import algorithms as A
    from .operators.full import run_full

    run = run_full(Graph.of(Store(spark, "visit").keep(S.visit_edges(spark, d), "visit")), A.rank(), 5)
    return run.state(5).select("id", "g").orderBy(F.desc("g"), "id").limit(10)


@register("q_topk_per_group", f"{_IN} SELECT region, id, n FROM (SELECT n_regionkey AS region, id, n, row_number() OVER (PARTITION BY n_regionkey ORDER BY n DESC, id) AS k FROM n JOIN customer ON c_custkey = id JOIN nation ON c_nationkey = n_nationkey) WHERE k <= 3")
def topk_per_group(spark, d):
    own = t(spark, d, "customer").join(F.broadcast(t(spark, d, "nation")), F.expr("c_nationkey = n_nationkey")).select(F.col("c_custkey").alias("id"), F.col("n_regionkey").alias("region"))
    nth = F.row_number().over(Window.partitionBy("region").orderBy(F.desc("n"), "id"))
    return _inputs(spark, d).join(own, "id").withColumn("k", nth).where("k <= 3").select("region", "id", "n")


@register("q_sort_global", "SELECT o_orderkey, o_orderdate FROM orders ORDER BY o_orderdate DESC, o_orderkey LIMIT 100")
def sort_global(spark, d):
    return t(spark, d, "orders").select("o_orderkey", "o_orderdate").orderBy(F.desc("o_orderdate"), "o_orderkey").limit(100)


_OLD_NEW = f"WITH e AS ({O.TRADE}), {O.mutated()}"
for _op, _how in (("union", "UNION"), ("intersect", "INTERSECT"), ("except", "EXCEPT"), ("except_all", "EXCEPT ALL")):

    def _set(spark, d, op=_op):
        graph, batch = W.graph_and_batch(S.trade_edges(spark, d))
        old, new = graph.edges.select("src", "dst", "w"), graph.apply(batch).edges.select("src", "dst", "w")
        return {"union": lambda: old.union(new).distinct(), "intersect": lambda: old.intersect(new), "except": lambda: new.subtract(old), "except_all": lambda: old.exceptAll(new)}[op]()

    register(f"q_set_{_op}", f"{_OLD_NEW} SELECT src, dst, w FROM {'g' if _op == 'except' else 'g0'} {_how} SELECT src, dst, w FROM {'g0' if _op == 'except' else 'g'}")(_set)


# ---- functions ------------------------------------------------------------------------------------------------------


@register("q_fn_string", f"SELECT doc_id, len({O.WORDS}) AS words, substring(md5(text), 1, 8) AS md5_head, substring(lower(lang || '-' || source), 1, 6) AS tag FROM documents WHERE lang = 'en'")
def fn_string(spark, d):
    docs = t(spark, d, "documents").where("lang = 'en'")
    return docs.select("doc_id", F.size(S.letters(F.col("text"))).alias("words"), F.substring(F.md5("text"), 1, 8).alias("md5_head"), F.substring(F.lower(F.concat_ws("-", "lang", "source")), 1, 6).alias("tag"))


@register("q_fn_date", "SELECT o_orderkey, max(date_diff('day', CAST(o_orderdate AS DATE), CAST(l_shipdate AS DATE))) AS delay, CAST(date_trunc('month', min(o_orderdate)) AS DATE) AS month FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY ALL")
def fn_date(spark, d):
    lines = t(spark, d, "lineitem").select(F.col("l_orderkey").alias("o_orderkey"), "l_shipdate")
    joined = t(spark, d, "orders").select("o_orderkey", "o_orderdate").join(lines, "o_orderkey")
    return joined.groupBy("o_orderkey").agg(F.max(F.datediff(F.to_date("l_shipdate"), F.to_date("o_orderdate"))).cast("bigint").alias("delay"), F.trunc(F.min(F.to_date("o_orderdate")), "month").alias("month"))


@register("q_fn_math", "SELECT l_orderkey, l_linenumber, CAST(floor(l_extendedprice) AS BIGINT) AS whole, round(ln(l_extendedprice), 6) AS log_price, (l_orderkey * 7 - 5000) % 11 + CASE WHEN (l_orderkey * 7 - 5000) % 11 < 0 THEN 11 ELSE 0 END AS residue, round(CASE WHEN l_discount = 0 THEN NULL ELSE l_tax / l_discount END, 6) AS share FROM lineitem")
def fn_math(spark, d):
    return t(spark, d, "lineitem").select("l_orderkey", "l_linenumber", F.floor("l_extendedprice").alias("whole"), F.round(F.log("l_extendedprice"), 6).alias("log_price"), F.pmod(F.col("l_orderkey") * 7 - 5000, F.lit(11)).alias("residue"), F.round(F.try_divide("l_tax", "l_discount"), 6).alias("share"))


@register("q_fn_array", f"WITH vx AS ({O.VECTORS}), f AS (SELECT x AS y FROM vx ORDER BY vec_id LIMIT 1) SELECT vec_id, CAST(list_sum(list_transform(range(1, len(x) + 1), lambda i: x[i] * y[i])) AS BIGINT) AS dot, len(list_filter(x, lambda v: v > 0)) AS positive FROM vx, f")
def fn_array(spark, d):
    x = S._vectors(spark, d)
    first = x.orderBy("vec_id").limit(1).select(F.col("x").alias("y"))  # one row
    dot = F.aggregate(F.zip_with("x", "y", lambda a, b: a * b), F.lit(0).cast("bigint"), lambda s, v: s + v)
    return x.crossJoin(F.broadcast(first)).select("vec_id", dot.alias("dot"), F.size(F.filter("x", lambda v: v > 0)).alias("positive"))


@register("q_fn_map", "SELECT conv_id, role, count(*) AS turns FROM conversations GROUP BY ALL")
def fn_map(spark, d):
    """Role -> turns as a map, filtered and flattened again."""
    counts = t(spark, d, "conversations").groupBy("conv_id", "role").agg(F.count("*").alias("n"))
    maps = counts.groupBy("conv_id").agg(F.map_from_entries(F.collect_list(F.struct("role", "n"))).alias("m"))
    return maps.select("conv_id", F.explode(F.map_filter("m", lambda k, v: v > 0)).alias("role", "turns"))


@register("q_fn_json", "SELECT event_type, CAST(sum(CAST(json_extract_string(props, '$.k') AS BIGINT)) AS BIGINT) AS k FROM events GROUP BY ALL")
def fn_json(spark, d):
    return t(spark, d, "events").groupBy("event_type").agg(F.sum(F.from_json("props", "k bigint")["k"]).alias("k"))


# ---- user functions -------------------------------------------------------------------------------------------------


@register("q_udf_solve")
def udf_solve(spark, d):
    """A ridge solve of rank 4 for each customer: too large for a closed form, so an Arrow function solves a batch."""
    import numpy as np

    parts = S.rating_edges(spark, d).select("src", *[(1 + F.pmod(F.col("dst"), F.lit(m)) / 10).alias(f"x{k}") for k, m in enumerate((7, 11, 13, 17))], "w")
    sums = [F.sum(F.col(f"x{i}") * F.col(f"x{j}")).alias(f"a{i}{j}") for i in range(4) for j in range(4)] + [F.sum(F.col(f"x{i}") * F.col("w")).alias(f"b{i}") for i in range(4)]
    names = [f"a{i}{j}" for i in range(4) for j in range(4)] + [f"b{i}" for i in range(4)]

    @F.pandas_udf("array<double>")
    def solve(*cols: pd.Series) -> pd.Series:
        m = np.column_stack([c.to_numpy() for c in cols])
        a, b = m[:, :16].reshape(-1, 4, 4) + 0.1 * np.eye(4), m[:, 16:, None]
        return pd.Series(list(np.linalg.solve(a, b)[:, :, 0]))

    return parts.groupBy("src").agg(*sums).select("src", solve(*names).alias("x")).select("src", *[F.round(F.get("x", F.lit(k)), 4).alias(f"x{k}") for k in range(4)])


@register("q_udaf_vectorsum", f"WITH vx AS ({O.VECTORS}), l AS (SELECT vec_id, label FROM embeddings) SELECT label, CAST(sum(x[1]) AS BIGINT) AS s0, CAST(sum(x[64]) AS BIGINT) AS s63 FROM vx JOIN l USING (vec_id) GROUP BY label")
def udaf_vectorsum(spark, d):
    """Vector sums by a grouped Arrow function over partial sums, so that no label's rows meet in one task."""
    import numpy as np

    rows = t(spark, d, "embeddings").select("label", F.transform("embedding", lambda v: F.floor(v.cast("double") * 1048576).cast("bigint")).alias("x"))

    def partial(batches):
        for batch in batches:
            for label, part in batch.groupby("label"):
                yield pd.DataFrame({"label": [label], "x": [np.stack(part.x.to_list()).sum(0)]})

    @F.pandas_udf("array<bigint>")
    def total(x: pd.Series) -> list:
        return np.stack(x.to_list()).sum(0).tolist()

    sums = rows.mapInPandas(partial, "label int, x array<bigint>").groupBy("label").agg(total("x").alias("x"))
    return sums.select("label", F.get("x", F.lit(0)).alias("s0"), F.get("x", F.lit(63)).alias("s63"))


@F.udtf(returnType="kind string, value bigint")
class _Pair:
    """A withdrawal and a fresh contribution."""

    def eval(self, old: int, new: int):
        yield "withdraw", -old
        yield "contribute", new


@register("q_udtf_pairs", f"WITH e AS ({O.TRADE}) SELECT kind, CAST(sum(value) AS BIGINT) AS total, count(*) AS n FROM (SELECT 'withdraw' AS kind, -w AS value FROM e UNION ALL SELECT 'contribute', w + 1 FROM e) GROUP BY kind")
def udtf_pairs(spark, d):
    S.trade_edges(spark, d).createOrReplaceTempView("_pairs")
    spark.udtf.register("withdraw_and_contribute", _Pair)
    return spark.sql("SELECT kind, sum(value) AS total, count(*) AS n FROM _pairs, LATERAL withdraw_and_contribute(w, w + 1) GROUP BY kind")
