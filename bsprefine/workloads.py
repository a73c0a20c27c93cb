"""The experiments' split of a graph into a loaded half and a stream of mutations, and vertex attributes."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import packed as P
from .graph import Batch, Graph, endpoints
from .sources import table
from .store import Store

#: Half of the edges is loaded; the other half comes in ten batches of additions, with deletions drawn from the loaded.
PLACE = "pmod(src * 7919 + dst * 104729, 1000)"
DRAW = "pmod(src * 97 + dst * 89, 1000)"
#: For text ids.
PLACE_TEXT = "pmod(cast(conv(substring(md5(concat_ws('|', src, dst)), 1, 8), 16, 10) as bigint), 1000)"


def loaded(edges: DataFrame, place: str = PLACE) -> DataFrame:
    return edges.where(f"{place} < 500")


def additions(edges: DataFrame, b: int = 0, thin: int = 1, place: str = PLACE) -> DataFrame:
    """Of batch b, every ``thin``-th by a second residue."""
    more = f" and pmod(src * 31 + dst * 17, {thin}) = 0" if thin > 1 else ""
    return edges.where(f"{place} >= {500 + 50 * b} and {place} < {550 + 50 * b}{more}")


def deletions(edges: DataFrame, b: int = 0, thin: int = 1, place: str = PLACE, draw: str = DRAW) -> DataFrame:
    more = f" and pmod(src * 31 + dst * 17, {thin}) = 0" if thin > 1 else ""
    return edges.where(f"{place} < 500 and {draw} >= {5 * b} and {draw} < {5 * b + 5}{more}")


def batch(edges: DataFrame, b: int = 0, add: bool = True, delete: bool = True, thin: int = 1) -> Batch:
    none = edges.where("false")
    return Batch(additions(edges, b, thin) if add else none, deletions(edges, b, thin) if delete else none)


def degree_batch(edges: DataFrame, side: str, b: int = 0) -> DataFrame:
    """Additions of batch b whose source is in the top (hi) or bottom (lo) decile of loaded out-degree, ties by id."""
    return additions(edges, b).join(_decile(loaded(edges).groupBy("src").agg(F.count("*").alias("d")), side), "src", "left_semi")


def _decile(degree: DataFrame, side: str) -> DataFrame:
    decile = F.ntile(10).over(Window.orderBy(F.desc("d") if side == "hi" else F.asc("d"), "src"))  # one row for each source
    return degree.select("src", decile.alias("decile")).where("decile = 1").select("src")


def graph_and_batch(edges: DataFrame, attributes=None, b: int = 0, add: bool = True, delete: bool = True, thin: int = 1) -> tuple[Graph, Batch]:
    """The loaded half and a batch. ``attributes``: function of a frame of ids that adds the vertex attributes."""
    own = loaded(edges)
    change = batch(edges, b, add, delete, thin)
    if attributes is None:
        return Graph.of(own), change
    change.attributes = attributes(endpoints(change.added))
    return Graph(own, attributes(endpoints(own))), change


def _residue(src: np.ndarray, dst: np.ndarray, a: int, b: int, of: int) -> np.ndarray:
    if max(np.abs(src).max(initial=0), np.abs(dst).max(initial=0)) >= 1 << 45:
        raise OverflowError("an id is too large for its edge's place")
    return np.mod(src * a + dst * b, of)


def packed_graph_and_batch(edges: DataFrame, attributes, b: int = 0, thin: int = 1, side: str | None = None) -> tuple[Graph, Batch]:
    """``graph_and_batch`` for packed edges, told apart in one pass and kept; with ``side`` the additions of
    ``degree_batch`` and no deletions."""
    place = lambda src, dst: _residue(src, dst, 7919, 104729, 1000)
    draw = lambda src, dst: _residue(src, dst, 97, 89, 1000) // 5 == b
    thinned = lambda src, dst: _residue(src, dst, 31, 17, thin) == 0
    choices = {
        0: lambda src, dst: place(src, dst) < 500,
        1: lambda src, dst: (place(src, dst) // 50 == 10 + b) & thinned(src, dst),
        2: lambda src, dst: (place(src, dst) < 500) & draw(src, dst) & thinned(src, dst),
    }
    store = Store(edges.sparkSession, "batch")
    parts = store.keep(P.split(edges, choices), "parts")
    own, added, deleted = (parts.where(f"part = {k}").drop("part") for k in choices)
    added, deleted = P.rows(added), P.rows(deleted)
    if side:
        added, deleted = added.join(_decile(P.out_degree(own), side), "src", "left_semi"), deleted.where("false")
    added = store.keep(added.select(*P.EDGE), "added")
    return Graph(P.rows(own), attributes(P.endpoints(own)), packed=own), Batch(added, deleted, attributes=attributes(endpoints(added)))


def packed_graph_and_batches(edges: DataFrame, attributes, batches) -> tuple[Graph, list[Batch]]:
    """The loaded half of packed edges and several batches, kept: the half packed, all mutations in one table by their
    part."""
    place = lambda src, dst: _residue(src, dst, 7919, 104729, 1000)
    draw = lambda src, dst: _residue(src, dst, 97, 89, 1000) // 5
    choices = {}
    for b in batches:
        choices[2 * b] = lambda src, dst, b=b: place(src, dst) // 50 == 10 + b
        choices[2 * b + 1] = lambda src, dst, b=b: (place(src, dst) < 500) & (draw(src, dst) == b)
    store = Store(edges.sparkSession, "batches")
    own = store.keep(P.split(edges, {0: lambda src, dst: place(src, dst) < 500}).drop("part"), "loaded")
    # sorted, so that a batch reads little more than itself
    parts = store.keep(P.rows(P.split(edges, choices)).sortWithinPartitions("part"), "mutations")
    part = lambda k: parts.where(f"part = {k}").select(*P.EDGE)
    changes = [Batch(part(2 * b), part(2 * b + 1), attributes=attributes(endpoints(part(2 * b)))) for b in batches]
    return Graph(P.rows(own), attributes(P.endpoints(own)), packed=own), changes


def belief_attributes(spark: SparkSession, sf_dir: str):
    """Priors of customers: 0.6 for the state of their market segment, 0.1 for the others."""
    segments = table(spark, sf_dir, "customer").select("c_mktsegment").distinct()
    state = segments.select("c_mktsegment", (F.dense_rank().over(Window.orderBy("c_mktsegment")) - 1).alias("state"))  # a handful of rows
    own = table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("id"), "c_mktsegment").join(F.broadcast(state), "c_mktsegment").select("id", "state")
    return lambda ids: ids.join(own, "id", "left").select("id", *[F.when(F.col("state") == t, 0.6).otherwise(0.1).alias(f"phi{t}") for t in range(5)])


def label_attributes(spark: SparkSession, sf_dir: str):
    """Every fifth vector is a seed with its label."""
    seeds = table(spark, sf_dir, "embeddings").where("vec_id % 5 = 0").select(F.col("vec_id").alias("id"), F.col("label").alias("seed"))
    return lambda ids: ids.join(seeds, "id", "left")


def factor_attributes(ids: DataFrame) -> DataFrame:
    return ids.select("id", (1 + F.expr("pmod(id, 7)").cast("double") / 10).alias("x0"), (1 + F.expr("pmod(id, 11)").cast("double") / 10).alias("x1"))


def cotrain_attributes(spark: SparkSession, sf_dir: str):
    """Documents with a quality label are seeds."""
    seeds = table(spark, sf_dir, "labels").groupBy(F.concat(F.lit("#"), F.col("doc_id").cast("string")).alias("id")).agg(F.max("quality").cast("double").alias("seed"))
    return lambda ids: ids.join(seeds, "id", "left")
