"""Directed 3-cycles and undirected triangles: full counts, and counts corrected for a batch."""

from __future__ import annotations

import math
from collections.abc import Iterator
from typing import Any

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Observation
from pyspark.sql import functions as F

from ..graph import KEY, Batch, Graph
from ..store import Store
from .common import fits, small


def _ranked(edges: DataFrame) -> DataFrame:
    """Edges with the places k_src, k_dst of their ends in the order by degree, then id."""
    degree = edges.select(F.explode(F.array("src", "dst")).alias("id")).groupBy("id").agg(F.count("*").alias("k"))
    place = lambda n: degree.select(F.col("id").alias(n), F.struct("k", F.col("id").alias("i")).alias(f"k_{n}"))
    return edges.select(*KEY).join(place("src"), "src").join(place("dst"), "dst")


def cycles(edges: DataFrame) -> DataFrame:
    """(a, b, c) of each directed 3-cycle once, a being its vertex of least degree (then id), so that no path is opened
    at a hub but between hubs. A cycle may hold a loop: (a, a, b), or (a, a, a)."""
    ranked = _ranked(edges)
    out = ranked.where("k_src <= k_dst").select(F.col("src").alias("a"), F.col("dst").alias("b"))
    back = ranked.where("k_dst <= k_src").select(F.col("src").alias("c"), F.col("dst").alias("a"))
    paths = out.join(back, "a").where("a != c or a = b")
    return paths.join(edges.select(F.col("src").alias("b"), F.col("dst").alias("c")), ["b", "c"]).select("a", "b", "c")


def per_vertex(found: DataFrame, sign: Column | None = None) -> DataFrame:
    """(id, n): cycles through each vertex, times ``sign``; the vertex of a loop counts as often as the cycle meets it, but
    a loop alone once."""
    times = F.lit(1) if sign is None else sign
    met = F.when((F.col("a") == F.col("b")) & (F.col("b") == F.col("c")), F.array("a")).otherwise(F.array("a", "b", "c"))
    return found.select(F.explode(met).alias("id"), times.cast("long").alias("n")).groupBy("id").agg(F.sum("n").alias("n"))


def count(edges: DataFrame) -> DataFrame:
    """One row: triangles of three vertices."""
    return cycles(edges.where("src != dst")).agg(F.count("*").alias("triangles"))


def delta(graph: Graph, batch: Batch) -> DataFrame:
    """(id, n): what the batch changes in the number of 3-cycles at each vertex.

    Cycles with an added edge come, those with a deleted one go. Both are found together: paths open at mutated edges
    only, go on along retained edges or mutated ones of the same kind, and a cycle of several such edges counts at the
    least of them. A mutated edge grows at that end which has fewer edges to go on with, so a hub costs no more than its
    neighbour does. Mutated edges and opened paths are broadcast where their counted rows are small.
    """
    store = Store(graph.edges.sparkSession, "triangles")
    seen, grown = Observation(), Observation()
    signed = lambda frame, sign: frame.select(*KEY, F.lit(sign).alias("sign"))
    rows = F.count(F.lit(1)).alias("rows")
    changed = store.keep(signed(batch.added, 1).unionByName(signed(batch.deleted, -1)).observe(seen, rows), "changed")
    hint = lambda frame, n: F.broadcast(frame) if fits(48 * n) else frame
    gone = changed.where("sign = -1").withColumnRenamed("sign", "tag")
    tagged = graph.edges.select(*KEY).join(hint(gone, seen.get["rows"]), KEY, "left").select(*KEY, F.coalesce("tag", F.lit(0)).alias("tag"))
    tagged = tagged.unionByName(signed(batch.added, 1).withColumnRenamed("sign", "tag"))
    least = F.struct("a", "b") <= F.struct("src", "dst")
    may = F.expr("tag = 0") | ((F.col("tag") == F.col("sign")) & least)
    ends = changed.select(F.col("src").alias("a"), F.col("dst").alias("b"), "sign")
    near = lambda key, end, name: tagged.join(hint(ends.select(F.col(end).alias(key)).distinct(), seen.get["rows"]), key, "left_semi").groupBy(F.col(key).alias(end)).agg(F.count("*").alias(name))
    ends = ends.join(near("src", "b", "after"), "b").join(near("dst", "a", "before"), "a").withColumn("forward", F.expr("after <= before"))
    first = hint(store.keep(ends.select("a", "b", "sign", "forward"), "first"), seen.get["rows"])
    opened = tagged.join(first.where("forward"), F.col("src") == F.col("b")).where(may).select("a", "b", F.col("dst").alias("c"), "sign", "forward")
    opened = opened.unionByName(tagged.join(first.where("not forward"), F.col("dst") == F.col("a")).where(may).select("a", "b", F.col("src").alias("c"), "sign", "forward"))
    last = [F.when(F.col("forward"), F.col(x)).otherwise(F.col(y)) for x, y in (("c", "b"), ("a", "c"))]
    opened = hint(store.keep(opened.select("*", last[0].alias("x"), last[1].alias("y")).observe(grown, rows), "opened"), grown.get["rows"])
    closed = tagged.join(opened, (F.col("src") == F.col("x")) & (F.col("dst") == F.col("y"))).where(may)
    return per_vertex(closed, F.col("sign")).where("n != 0")


def refine(counts: DataFrame, graph: Graph, batch: Batch) -> DataFrame:
    """(id, n) of the new graph from those of the old one."""
    return counts.unionByName(delta(graph, batch)).groupBy("id").agg(F.sum("n").alias("n")).where("n != 0")


def reset(counts: DataFrame, graph: Graph, batch: Batch) -> DataFrame:
    """The alternative: counts within two hops of mutated vertices are thrown away and found again, from paths that open
    at those vertices."""
    new = graph.apply(batch).edges
    ends = batch.added.select(*KEY).union(batch.deleted.select(*KEY))
    hit = ends.select(F.explode(F.array("src", "dst")).alias("id")).distinct()
    both = graph.edges.select(*KEY).union(new.select(*KEY)).distinct()
    both = both.union(both.select("dst", "src")).toDF("id", "to")
    for _ in range(2):
        hit = hit.union(both.join(hit, "id", "left_semi").select(F.col("to").alias("id"))).distinct()
    open_ = new.join(hit.withColumnRenamed("id", "src"), "src", "left_semi").select(F.col("src").alias("a"), F.col("dst").alias("b"))
    paths = open_.join(new.select(F.col("src").alias("b"), F.col("dst").alias("c")), "b")
    again = paths.join(new.select(F.col("src").alias("c"), F.col("dst").alias("a")), ["c", "a"]).groupBy(F.col("a").alias("id")).agg(F.count("*").alias("n"))
    return counts.join(hit, "id", "left_anti").unionByName(again)


def feed_forward(edges: DataFrame) -> DataFrame:
    """One row: transitive triangles a->b, b->c, a->c."""
    x = edges.select(F.col("src").alias("a"), F.col("dst").alias("b"))
    y = edges.select(F.col("src").alias("b"), F.col("dst").alias("c"))
    z = edges.select(F.col("src").alias("a"), F.col("dst").alias("c"))
    return x.join(y, "b").join(z, ["a", "c"], "left_semi").agg(F.count("*").alias("triangles"))


#: Edges that the cells of ``undirected`` hold about, and paths that are closed at once.
CELL_EDGES, PATHS = 8_000_000, 4_000_000


def closed(src: np.ndarray, dst: np.ndarray) -> int:
    """Transitive triangles of unique edges in memory: paths are opened in runs of bounded length and never kept."""
    if not len(src):
        return 0
    ids, ends = np.unique(np.concatenate([src, dst]), return_inverse=True)
    n, keys = len(ids), np.sort(ends[: len(src)] * len(ids) + ends[len(src) :])
    src, dst = keys // n, keys % n
    first = np.searchsorted(src, np.arange(n + 1))
    paths = first[dst + 1] - first[dst]
    src, dst, paths = src[paths > 0], dst[paths > 0], paths[paths > 0]
    upto, found, i = np.cumsum(paths), 0, 0
    while i < len(src):
        j = max(i + 1, int(np.searchsorted(upto, (upto[i - 1] if i else 0) + PATHS, "right")))
        many = paths[i:j]
        begin = np.cumsum(many) - many
        last = keys[np.repeat(first[dst[i:j]] - begin, many) + np.arange(int(many.sum()))] % n
        asked = np.repeat(src[i:j] * n, many) + last
        at = np.minimum(np.searchsorted(keys, asked), len(keys) - 1)
        found, i = found + int((keys[at] == asked).sum()), j
    return found


def undirected(pairs: DataFrame) -> DataFrame:
    """One row: triangles of unique pairs (src < dst). Each pair points to its end of greater degree (then id), which
    bounds the paths through a hub.

    Vertices have one of p colours; a cell for each three colours gets the edges between them, so each edge has p copies
    and no path leaves its cell. p grows with the root of the number of edges, paths with its power 1.5.
    """
    store = Store(pairs.sparkSession, "undirected")
    degree = store.keep(pairs.select(F.explode(F.array("src", "dst")).alias("id")).groupBy("id").agg(F.count("*").alias("k")), "degrees")
    rows = degree.count()
    place = lambda n: small(degree.select(F.col("id").alias(n), F.struct("k", F.col("id").alias("i")).alias(f"k_{n}")), 3 * rows)
    ranked = pairs.select(*KEY).join(place("src"), "src").join(place("dst"), "dst")
    up = F.col("k_src") < F.col("k_dst")
    led = ranked.select(F.when(up, F.col("src")).otherwise(F.col("dst")).alias("src"), F.when(up, F.col("dst")).otherwise(F.col("src")).alias("dst"))
    p = max(1, math.ceil(math.sqrt(6 * pairs.count() / CELL_EDGES)))
    colour = lambda n: F.expr(f"cast(pmod(xxhash64({n}), {p}) as int)")
    lists = led.groupBy("src", colour("src").alias("i"), colour("dst").alias("j")).agg(F.collect_list("dst").alias("dst"))
    three = F.sort_array(F.array("i", "j", "k"))
    cells = lists.withColumn("k", F.explode(F.sequence(F.lit(0), F.lit(p - 1)))).select("src", "dst", (F.col("i") == F.col("j")).alias("alike"), *[F.get(three, F.lit(n)).alias(f"c{n}") for n in range(3)])

    def count_cell(key: tuple[Any, ...], batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        src, dst, alike = [], [], []
        for batch in batches:
            sizes = batch.dst.map(len).to_numpy()
            src.append(np.repeat(batch.src.to_numpy(np.int64), sizes))
            dst.append(np.concatenate(batch.dst.tolist()).astype(np.int64))
            alike.append(np.repeat(batch.alike.to_numpy(bool), sizes))
        src, dst, alike = (np.concatenate(x) for x in (src, dst, alike))
        n = closed(src, dst)
        if len(set(key)) == 2:  # those of one colour are in its own cell
            n -= closed(src[alike], dst[alike])
        yield pd.DataFrame({"n": [n]})

    counts = cells.groupBy("c0", "c1", "c2").applyInPandas(count_cell, "n bigint")
    return counts.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("triangles"))
