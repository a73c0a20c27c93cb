"""Vertex programs of the six workloads and of path problems."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

from ..functions import fixed, real
from ..program import ArrayForm, VertexProgram


def rank(damping: float = 0.85) -> VertexProgram:
    """Link rank: a source's value is shared out over its out-edges."""
    return VertexProgram(
        "rank",
        ("rank",),
        ("g",),
        initial=lambda a: {"rank": F.lit(1.0)},
        contribute=lambda c, d, w, a: {"g": F.when(d > 0, fixed(c["rank"] / d)).otherwise(F.lit(0).cast("long"))},
        finalize=lambda g, a: {"rank": F.lit(round(1 - damping, 12)) + F.lit(damping) * real(g["g"])},
        uses_degree=True,
    )


def _total(columns: list[Column]) -> Column:
    out = columns[0]
    for c in columns[1:]:
        out = out + c
    return out


def belief(states: int = 5, same: float = 0.5, other: float = 0.125) -> VertexProgram:
    """Loopy belief inference: products as sums of fixed-point logarithms and counts of zero factors.

    Vertex attributes phi0, phi1, ... are the priors; the affinity is ``same`` on the diagonal, ``other`` elsewhere.
    """
    s = range(states)

    def contribute(c, d, w, a):
        out = {}
        for t in s:
            m = _total([a[f"phi{u}"] * F.lit(same if u == t else other) * c[f"c{u}"] for u in s])
            out[f"g{t}"] = F.when(m > 0, fixed(F.log(m), 10**9)).otherwise(F.lit(0).cast("long"))
            out[f"z{t}"] = F.when(m > 0, F.lit(0)).otherwise(F.lit(1)).cast("long")
        return out

    def finalize(g, a):
        most = F.greatest(*[F.when(g[f"z{t}"] == 0, g[f"g{t}"]) for t in s])
        parts = [F.when(g[f"z{t}"] == 0, F.exp(real(g[f"g{t}"] - most, 10**9))).otherwise(F.lit(0.0)) for t in s]
        whole = _total(parts)
        return {f"c{t}": F.when(whole > 0, parts[t] / whole).otherwise(F.lit(1.0 / states)) for t in s}

    return VertexProgram(
        "belief",
        tuple(f"c{t}" for t in s),
        tuple(f"g{t}" for t in s) + tuple(f"z{t}" for t in s),
        initial=lambda a: {f"c{t}": F.lit(1.0 / states) for t in s},
        contribute=contribute,
        finalize=finalize,
        attributes=tuple(f"phi{t}" for t in s),
        difference=False,
        meta={"states": states},
    )


def beliefs(values, attributes, states: int = 5):
    """Final beliefs: prior times product, normalised. values: id, c0, ...; attributes: id, phi0, ..."""
    joined = values.join(attributes, "id")
    parts = [F.col(f"phi{t}") * F.col(f"c{t}") for t in range(states)]
    return joined.select("id", *[(parts[t] / _total(parts)).alias(f"b{t}") for t in range(states)])


def label(labels: int = 10) -> VertexProgram:
    """Label propagation with clamped seeds. Vertex attribute seed: a label or null; weights are integers up to 1e6."""
    f = range(labels)
    start = lambda a: {f"c{t}": F.when(a["seed"].isNull(), F.lit(1.0 / labels)).otherwise((a["seed"] == t).cast("double")) for t in f}

    def finalize(g, a):
        whole = _total([g[f"g{t}"] for t in f])
        free = {t: F.when(whole > 0, g[f"g{t}"].cast("double") / whole.cast("double")).otherwise(F.lit(1.0 / labels)) for t in f}
        return {f"c{t}": F.when(a["seed"].isNull(), free[t]).otherwise((a["seed"] == t).cast("double")) for t in f}

    def shared(g, a):
        whole = sum(g[f"g{t}"] for t in f)
        share = np.maximum(whole, 1).astype(np.float64)
        free = lambda t: np.where(whole > 0, g[f"g{t}"].astype(np.float64) / share, 1.0 / labels)
        return {f"c{t}": np.where(np.isnan(a["seed"]), free(t), a["seed"] == t) for t in f}

    def sent(c, d, w, a):
        out, w = {}, w.astype(np.float64)
        for t in f:
            x = c[f"c{t}"] * w
            x *= 1e6
            out[f"g{t}"] = np.floor(x, out=x).astype(np.int64)
        return out

    arrays = ArrayForm(
        initial=lambda a: {f"c{t}": np.where(np.isnan(a["seed"]), 1.0 / labels, a["seed"] == t) for t in f},
        contribute=sent,
        finalize=shared,
    )
    return VertexProgram("label", tuple(f"c{t}" for t in f), tuple(f"g{t}" for t in f), initial=start, contribute=lambda c, d, w, a: {f"g{t}": F.floor(c[f"c{t}"] * w * F.lit(1e6)).cast("long") for t in f}, finalize=finalize, attributes=("seed",), arrays=arrays, meta={"labels": labels})


def cotrain() -> VertexProgram:
    """Co-training expectation step: weighted mean of the inputs, as two sums. Vertex attribute seed: a score or null."""
    clamp = lambda a, x: F.coalesce(a["seed"], x)
    return VertexProgram(
        "cotrain",
        ("score",),
        ("g0", "g1"),
        initial=lambda a: {"score": clamp(a, F.lit(0.5))},
        contribute=lambda c, d, w, a: {"g0": F.floor(c["score"] * w * F.lit(1e9)).cast("long"), "g1": w.cast("long")},
        finalize=lambda g, a: {"score": clamp(a, F.when(g["g1"] > 0, g["g0"].cast("double") / F.lit(1e9) / g["g1"].cast("double")).otherwise(F.lit(0.5)))},
        attributes=("seed",),
    )


def factor(ridge: float = 0.1) -> VertexProgram:
    """Matrix factorisation of rank 2 by simultaneous least squares, in closed form. Vertex attributes x0, x1: start."""

    def contribute(c, d, w, a):
        x, y = c["x0"], c["x1"]
        q = lambda v: F.floor(v * F.lit(1e6)).cast("long")
        return {"a00": q(x * x), "a01": q(x * y), "a11": q(y * y), "b0": q(x * w), "b1": q(y * w)}

    def finalize(g, a):
        u = {k: v.cast("double") / F.lit(1e6) for k, v in g.items()}
        p, q, r = u["a00"] + F.lit(ridge), u["a01"], u["a11"] + F.lit(ridge)
        det = p * r - q * q
        return {"x0": (r * u["b0"] - q * u["b1"]) / det, "x1": (p * u["b1"] - q * u["b0"]) / det}

    return VertexProgram("factor", ("x0", "x1"), ("a00", "a01", "a11", "b0", "b1"), initial=lambda a: {"x0": a["x0"], "x1": a["x1"]}, contribute=contribute, finalize=finalize, attributes=("x0", "x1"), difference=False)


def sssp(source: int) -> VertexProgram:
    """Single-source shortest paths; null: not reached."""
    return _path("sssp", source, lambda c, w: c + w)


#: In sssp_hops, a path's length counts so many times its hops.
HOP = 1 << 20


def sssp_hops(source: int) -> VertexProgram:
    """Shortest paths, and among those the fewest hops: length * HOP + hops, for paths of under HOP hops."""
    return _path("sssp-hops", source, lambda c, w: c + w * F.lit(HOP).cast("long") + F.lit(1).cast("long"))


def bfs(source: int) -> VertexProgram:
    return _path("bfs", source, lambda c, w: c + F.lit(1).cast("long"))


def _path(name: str, source: int, step) -> VertexProgram:
    at_source = lambda x: F.when(F.col("id") == source, F.lit(0).cast("long")).otherwise(x)
    return VertexProgram(name, ("dist",), ("g",), initial=lambda a: {"dist": at_source(F.lit(None).cast("long"))}, contribute=lambda c, d, w, a: {"g": step(c["dist"], w)}, finalize=lambda g, a: {"dist": at_source(g["g"])}, combine="min", meta={"source": source})


def components() -> VertexProgram:
    """Least id that reaches a vertex; connected components on symmetric edges."""
    return VertexProgram("components", ("low",), ("g",), initial=lambda a: {"low": F.col("id").cast("long")}, contribute=lambda c, d, w, a: {"g": c["low"]}, finalize=lambda g, a: {"low": F.least(g["g"], F.col("id").cast("long"))}, combine="min")


def maxreach() -> VertexProgram:
    """Greatest id that reaches a vertex."""
    return VertexProgram("maxreach", ("high",), ("g",), initial=lambda a: {"high": F.col("id").cast("long")}, contribute=lambda c, d, w, a: {"g": c["high"]}, finalize=lambda g, a: {"high": F.greatest(g["g"], F.col("id").cast("long"))}, combine="max")


def indegree() -> VertexProgram:
    """A decomposable count."""
    return VertexProgram("indegree", ("n_in",), ("g",), initial=lambda a: {"n_in": F.lit(0).cast("long")}, contribute=lambda c, d, w, a: {"g": F.lit(1).cast("long")}, finalize=lambda g, a: {"n_in": g["g"]})
