"""DuckDB statements that say the same as the queries: synchronous runs are recursive common table expressions.

A recursive step may aggregate but should name the recursion once, so every vertex gets a pseudo edge to itself that
contributes nothing; vertices without inputs then stay.
"""

from __future__ import annotations

VISIT = """SELECT src, dst, CAST(min(gap // 1000000) + 1 AS BIGINT) AS w FROM (
  SELECT user_id AS src, lead(user_id) OVER d AS dst, epoch_us(lead(ts) OVER d) - epoch_us(ts) AS gap
  FROM events WINDOW d AS (PARTITION BY CAST(ts AS DATE) ORDER BY ts, event_id)) WHERE dst IS NOT NULL AND src <> dst GROUP BY src, dst"""

TRADE = """SELECT src, dst, CAST(1 + (src * 7 + dst * 13) % 9 AS BIGINT) AS w FROM (
  SELECT DISTINCT src, dst FROM (SELECT o_custkey AS src, lead(o_custkey) OVER (PARTITION BY o_orderdate ORDER BY o_orderkey) AS dst FROM orders)
  WHERE dst IS NOT NULL AND src <> dst)"""

SUPPLY = "SELECT l_partkey AS src, 1000000000 + l_suppkey AS dst, CAST(sum(l_quantity) AS BIGINT) AS w FROM lineitem GROUP BY ALL"
RATING = "SELECT o_custkey AS src, 1000000000 + l_partkey AS dst, CAST(sum(l_quantity) AS BIGINT) AS w FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY ALL"
COPURCHASE = "SELECT x.l_partkey AS src, y.l_partkey AS dst, count(*) AS w FROM lineitem x JOIN lineitem y USING (l_orderkey) WHERE x.l_partkey < y.l_partkey GROUP BY ALL"
WORDS = "list_filter(regexp_split_to_array(lower(text), '[^a-z]+'), lambda w: w <> '')"
BIGRAM = f"""SELECT src, dst, count(*) AS w FROM (SELECT ws[i] AS src, ws[i + 1] AS dst FROM (SELECT {WORDS} AS ws FROM documents WHERE lang = 'en'), range(1, len(ws)) AS t(i))
  WHERE src <> dst GROUP BY ALL"""
DOCWORD = f"SELECT '#' || doc_id AS src, dst, count(*) AS w FROM (SELECT doc_id, unnest({WORDS}) AS dst FROM documents WHERE lang = 'en') GROUP BY ALL"
SIMILAR = """SELECT src, dst, CAST(floor(cos * 1e6) AS BIGINT) AS w FROM (
  SELECT a.vec_id AS src, b.vec_id AS dst, CAST(list_sum(list_transform(range(1, len(a.x) + 1), lambda i: a.x[i] * b.x[i])) AS DOUBLE) / sqrt(CAST(a.n AS DOUBLE) * CAST(b.n AS DOUBLE)) AS cos
  FROM vx a JOIN vx b ON a.vec_id < b.vec_id) WHERE cos > 0.3"""
VECTORS = "SELECT vec_id, x, list_sum(list_transform(x, lambda v: v * v)) AS n FROM (SELECT vec_id, list_transform(embedding, lambda v: CAST(floor(CAST(v AS DOUBLE) * 1048576) AS BIGINT)) AS x FROM embeddings)"
HOSTPATH = """SELECT regexp_extract(url, '^[a-z]+://([^/]+)', 1) AS src, dst, count(*) AS w FROM (SELECT url, unnest(regexp_extract_all(html, 'href="([^"]+)"', 1)) AS dst FROM pages) GROUP BY ALL"""
CHAT = "SELECT src, dst, CAST(1 AS BIGINT) AS w FROM (SELECT conv_id * 100 + turn AS src, lead(conv_id * 100 + turn) OVER (PARTITION BY conv_id ORDER BY turn) AS dst FROM conversations) WHERE dst IS NOT NULL AND src <> dst"

PLACE = "(src * 7919 + dst * 104729) % 1000"
DRAW = "(src * 97 + dst * 89) % 1000"
PLACE_TEXT = "CAST('0x' || substring(md5(src || '|' || dst), 1, 8) AS BIGINT) % 1000"


def thinned(thin: int) -> str:
    return f" AND (src * 31 + dst * 17) % {thin} = 0" if thin > 1 else ""


def loaded(edges: str = "e", place: str = PLACE) -> str:
    return f"SELECT * FROM {edges} WHERE {place} < 500"


def added(edges: str = "e", b: int = 0, thin: int = 1, place: str = PLACE) -> str:
    return f"SELECT * FROM {edges} WHERE {place} >= {500 + 50 * b} AND {place} < {550 + 50 * b}{thinned(thin)}"


def deleted(edges: str = "e", b: int = 0, thin: int = 1) -> str:
    return f"SELECT * FROM {edges} WHERE {PLACE} < 500 AND {DRAW} >= {5 * b} AND {DRAW} < {5 * b + 5}{thinned(thin)}"


def mutated(batches=(0,), thin: int = 1, add: bool = True, delete: bool = True) -> str:
    """Statements g0 (loaded) and g (after the batches) over e."""
    out = [f"g0 AS ({loaded()})"]
    last = "g0"
    for k, b in enumerate(batches):
        parts = f"SELECT * FROM {last}" + (f" EXCEPT SELECT * FROM ({deleted(b=b, thin=thin)})" if delete else "")
        out.append(f"s{k} AS ({parts}" + (f" UNION SELECT * FROM ({added(b=b, thin=thin)})" if add else "") + ")")
        last = f"s{k}"
    # vertices stay when their last edge goes
    ends = " UNION ".join(f"SELECT src AS id FROM {x} UNION SELECT dst FROM {x}" for x in ["g0", *[f"s{k}" for k in range(len(batches))]])
    return ", ".join(out) + f", g AS (SELECT * FROM {last}), v AS ({ends})"


def of_degree(side: str) -> str:
    """CTEs g and v: the loaded half, and additions of batch 0 from sources in the top or bottom decile of out-degree."""
    order = "DESC" if side == "hi" else "ASC"
    chosen = f"SELECT src FROM (SELECT src, ntile(10) OVER (ORDER BY d {order}, src) AS k FROM (SELECT src, count(*) AS d FROM ({loaded()}) GROUP BY src)) WHERE k = 1"
    return f"g0 AS ({loaded()}), dx AS ({chosen}), g AS (SELECT src, dst, w FROM g0 UNION ALL SELECT src, dst, w FROM ({added()}) WHERE src IN (SELECT src FROM dx)), v AS (SELECT src AS id FROM g UNION SELECT dst FROM g)"


def whole() -> str:
    return "g AS (SELECT * FROM e), v AS (SELECT src AS id FROM e UNION SELECT dst FROM e)"


def run(edges: str, graph: str, select: str, first: str, step: str, t: int, columns: str, more: str = "", extra: str = "") -> str:
    """first: SELECT of iteration 0; step: SELECT of the next from r and p (edges with the pseudo edges)."""
    return f"""WITH RECURSIVE {more}e AS ({edges}), {graph}, d AS (SELECT src AS id, count(*) AS d FROM g GROUP BY src),
p AS (SELECT g.src, g.dst, g.w, d.d, 1 AS k FROM g JOIN d ON d.id = g.src UNION ALL SELECT id, id, 0, 1, 0 FROM v){extra},
r({columns}) AS ({first} UNION ALL {step.replace("$T", str(t))}) {select.replace("$T", str(t))}"""


def rank(edges: str, graph: str, t: int = 10, select: str = "SELECT id, g FROM r WHERE i = $T") -> str:
    return run(edges, graph, select, "SELECT 0, id, CAST(1 AS DOUBLE), CAST(0 AS BIGINT) FROM v", "SELECT i + 1, id, 0.15::DOUBLE + 0.85::DOUBLE * (CAST(g AS DOUBLE) / 1e12), g FROM (SELECT r.i, p.dst AS id, CAST(sum(p.k * CAST(floor(r.c / p.d * 1e12) AS BIGINT)) AS BIGINT) AS g FROM r JOIN p ON p.src = r.id WHERE r.i < $T GROUP BY r.i, p.dst)", t, "i, id, c, g")


def path(edges: str, graph: str, source: str, t: int, unit: bool = False) -> str:
    step = "CASE WHEN p.k = 1 THEN r.c + " + ("1" if unit else "p.w") + " END"
    return run(edges, graph, "SELECT id, c AS dist FROM r WHERE i = $T", f"SELECT 0, id, CASE WHEN id = ({source}) THEN CAST(0 AS BIGINT) END FROM v", f"SELECT i + 1, id, CASE WHEN id = ({source}) THEN 0 ELSE g END FROM (SELECT r.i, p.dst AS id, CAST(min({step}) AS BIGINT) AS g FROM r JOIN p ON p.src = r.id WHERE r.i < $T GROUP BY r.i, p.dst)", t, "i, id, c")


def extreme(edges: str, graph: str, t: int, best: str, name: str) -> str:
    return run(edges, graph, f"SELECT id, c AS {name} FROM r WHERE i = $T", "SELECT 0, id, CAST(id AS BIGINT) FROM v", f"SELECT i + 1, dst, CAST(c AS BIGINT) FROM (SELECT r.i, p.dst, {'min' if best == 'min' else 'max'}(CASE WHEN p.k = 1 THEN r.c ELSE p.dst END) AS c FROM r JOIN p ON p.src = r.id WHERE r.i < $T GROUP BY r.i, p.dst)", t, "i, id, c")


def belief(edges: str, graph: str, t: int) -> str:
    s = range(5)
    extra = ", st AS (SELECT c_custkey AS id, dense_rank() OVER (ORDER BY c_mktsegment) - 1 AS st FROM customer), ph AS (SELECT v.id, " + ", ".join(f"CASE WHEN st = {k} THEN 0.6::DOUBLE ELSE 0.1::DOUBLE END AS phi{k}" for k in s) + " FROM v LEFT JOIN st USING (id))"
    m = lambda k: " + ".join(f"ph.phi{u} * {'0.5' if u == k else '0.125'}::DOUBLE * r.c{u}" for u in s)
    sums = ", ".join(f"CAST(sum(p.k * CAST(floor(ln({m(k)}) * 1e9) AS BIGINT)) AS BIGINT) AS g{k}" for k in s)
    inner = f"SELECT r.i, p.dst AS id, {sums} FROM r JOIN ph USING (id) JOIN p ON p.src = r.id WHERE r.i < $T GROUP BY r.i, p.dst"
    parts = ", ".join(f"exp(CAST(g{k} - greatest({', '.join(f'g{u}' for u in s)}) AS DOUBLE) / 1e9) AS x{k}" for k in s)
    total = " + ".join(f"x{k}" for k in s)
    step = f"SELECT i + 1, id, {', '.join(f'x{k} / ({total})' for k in s)} FROM (SELECT i, id, {parts} FROM ({inner}))"
    return run(edges, graph, f"SELECT id, {', '.join(f'round(c{k}, 6) AS c{k}' for k in s)} FROM r WHERE i = $T", f"SELECT 0, id, {', '.join(['0.2::DOUBLE'] * 5)} FROM v", step, t, "i, id, c0, c1, c2, c3, c4", extra=extra)


def label(edges: str, graph: str, t: int, select: str | None = None, more: str = "") -> str:
    extra = ", sd AS (SELECT v.id, e2.label AS seed FROM v LEFT JOIN (SELECT vec_id, label FROM embeddings WHERE vec_id % 5 = 0) e2 ON e2.vec_id = v.id), q AS (SELECT p.*, sd.seed FROM p JOIN sd ON sd.id = p.dst)"
    first = "SELECT 0, sd.id, l, CASE WHEN seed IS NULL THEN 0.1::DOUBLE ELSE CAST(seed = l AS INT)::DOUBLE END FROM sd, range(10) AS t(l)"
    step = "SELECT i + 1, id, l, CASE WHEN seed IS NOT NULL THEN CAST(seed = l AS INT)::DOUBLE WHEN tot > 0 THEN CAST(g AS DOUBLE) / CAST(tot AS DOUBLE) ELSE 0.1::DOUBLE END FROM (SELECT *, sum(g) OVER (PARTITION BY id) AS tot FROM (SELECT r.i, q.dst AS id, r.l, q.seed, sum(CAST(floor(r.c * q.w * 1e6) AS BIGINT)) AS g FROM r JOIN q ON q.src = r.id WHERE r.i < $T GROUP BY r.i, q.dst, r.l, q.seed))"
    return run(edges, graph, select or "SELECT id, CAST(l AS INT) AS label, round(c, 6) AS score FROM r WHERE i = $T", first, step, t, "i, id, l, c", more=more, extra=extra)


def cotrain(edges: str, graph: str, t: int) -> str:
    extra = ", sd AS (SELECT v.id, s.seed FROM v LEFT JOIN (SELECT '#' || doc_id AS id, CAST(max(quality) AS DOUBLE) AS seed FROM labels GROUP BY doc_id) s USING (id)), q AS (SELECT p.*, sd.seed FROM p JOIN sd ON sd.id = p.dst)"
    step = "SELECT i + 1, id, coalesce(seed, CASE WHEN g1 > 0 THEN CAST(g0 AS DOUBLE) / 1e9 / CAST(g1 AS DOUBLE) ELSE 0.5 END) FROM (SELECT r.i, q.dst AS id, q.seed, sum(CAST(floor(r.c * q.w * 1e9) AS BIGINT)) AS g0, sum(q.w) AS g1 FROM r JOIN q ON q.src = r.id WHERE r.i < $T GROUP BY r.i, q.dst, q.seed)"
    return run(edges, graph, "SELECT id, round(c, 6) AS score FROM r WHERE i = $T", "SELECT 0, id, coalesce(seed, 0.5::DOUBLE) FROM sd", step, t, "i, id, c", extra=extra)


def factor(edges: str, graph: str, t: int) -> str:
    q = lambda x: f"sum(p.k * CAST(floor(({x}) * 1e6) AS BIGINT))"
    inner = f"SELECT r.i, p.dst AS id, {q('r.x * r.x')} AS a, {q('r.x * r.y')} AS b, {q('r.y * r.y')} AS c, {q('r.x * p.w')} AS u, {q('r.y * p.w')} AS v FROM r JOIN p ON p.src = r.id WHERE r.i < $T GROUP BY r.i, p.dst"
    real = "SELECT i, id, CAST(a AS DOUBLE) / 1e6 + 0.1 AS a, CAST(b AS DOUBLE) / 1e6 AS b, CAST(c AS DOUBLE) / 1e6 + 0.1 AS c, CAST(u AS DOUBLE) / 1e6 AS u, CAST(v AS DOUBLE) / 1e6 AS v"
    step = f"SELECT i + 1, id, (c * u - b * v) / (a * c - b * b), (a * v - b * u) / (a * c - b * b) FROM ({real} FROM ({inner}))"
    return run(edges, graph, "SELECT id, round(x, 5) AS x0, round(y, 5) AS x1 FROM r WHERE i = $T", "SELECT 0, id, 1 + CAST(id % 7 AS DOUBLE) / 10, 1 + CAST(id % 11 AS DOUBLE) / 10 FROM v", step, t, "i, id, x, y")


def cycles(edges: str, graph: str, select: str) -> str:
    return f"WITH e AS ({edges}), {graph}, t AS (SELECT a.src AS a, b.src AS b, c.src AS c FROM g a JOIN g b ON a.dst = b.src JOIN g c ON b.dst = c.src AND c.dst = a.src) {select}"
