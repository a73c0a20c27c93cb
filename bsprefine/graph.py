"""Graph snapshots and mutation batches."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .store import Store

KEY = ["src", "dst"]


def endpoints(edges: DataFrame) -> DataFrame:
    return edges.select(F.explode(F.array("src", "dst")).alias("id")).distinct()


@dataclass
class Graph:
    """edges (src, dst, w), unique by (src, dst) and without self-loops; vertices (id, attributes). ``laid``: the edges as
    the engine over arrays laid them out, for its next run. ``packed``: the edges as packed arrays, where they are kept so.
    ``following``: a batch and the graph after it; ``before``: the other way round."""

    edges: DataFrame
    vertices: DataFrame
    laid: object | None = None
    packed: DataFrame | None = None
    following: tuple[Batch, Graph] | None = None
    before: tuple[Graph, Batch] | None = None

    @classmethod
    def of(cls, edges: DataFrame, vertices: DataFrame | None = None) -> Graph:
        return cls(edges, endpoints(edges) if vertices is None else vertices)

    def out_degree(self) -> DataFrame:
        return self.edges.groupBy(F.col("src").alias("id")).agg(F.count("*").alias("d"))

    def base(self, program) -> DataFrame:
        """id, the program's attributes and the out-degree d (0 where the program doesn't use it)."""
        frame = self.vertices.select("id", *program.attributes)
        if not program.uses_degree:
            return frame.withColumn("d", F.lit(0).cast("long"))
        return frame.join(self.out_degree(), "id", "left").withColumn("d", F.coalesce("d", F.lit(0).cast("long")))

    def after(self, batch: Batch) -> Graph | None:
        """The graph after the batch, where ``advance`` has made it."""
        return self.following[1] if self.following and self.following[0] is batch else None

    def advance(self, batch: Batch) -> Graph:
        """``apply``, with the vertices kept: one graph for all engines that take the batch, so that its edges are laid out
        once, from the layout of this graph, and no plan repeats the batches before."""
        new = self.apply(batch)
        new.vertices = Store(self.edges.sparkSession, "vertices").keep(new.vertices, "vertices")
        self.following, new.before = (batch, new), (self, batch)
        return new

    def apply(self, batch: Batch) -> Graph:
        """The graph after the batch: deletions by anti-join, additions by union. New end points become vertices."""
        if known := self.after(batch):
            return known
        edges = self.edges.join(batch.deleted.select(*KEY), KEY, "left_anti").unionByName(batch.added)
        vertices = self.vertices
        if batch.removed is not None:
            vertices = vertices.join(batch.removed, "id", "left_anti")
        fresh = endpoints(batch.added)
        if batch.created is not None:
            fresh = fresh.unionByName(batch.created.select("id")).distinct()
        fresh = fresh.join(self.vertices.select("id"), "id", "left_anti")
        if batch.attributes is not None:
            fresh = fresh.join(batch.attributes, "id", "left")
        return Graph(edges, vertices.unionByName(fresh, allowMissingColumns=True))


@dataclass
class Batch:
    """Netted and validated: added (src, dst, w) are new to the graph, deleted (src, dst, w) are in it with that w.

    A change of weight is both. removed, created: ids; attributes: those of new vertices.
    """

    added: DataFrame
    deleted: DataFrame
    removed: DataFrame | None = None
    created: DataFrame | None = None
    attributes: DataFrame | None = None

    def inverse(self) -> Batch:
        return Batch(self.deleted, self.added)


def net(mutations: DataFrame) -> DataFrame:
    """The last mutation of each edge, by seq; self-loops go. mutations: op (add, del), src, dst, w, seq."""
    last = Window.partitionBy("src", "dst").orderBy(F.desc("seq"), "op", "w")
    return mutations.where("src != dst").withColumn("nth", F.row_number().over(last)).where("nth = 1").drop("nth")


def validate(graph: Graph, netted: DataFrame) -> Batch:
    """Additions that are there with the same weight and deletions of what isn't there have no effect."""
    old = graph.edges.select("src", "dst", F.col("w").alias("old"))
    adds = netted.where("op = 'add'").join(old, KEY, "left")
    added = adds.where("old is null or not (old <=> w)").select("src", "dst", "w")
    changed = adds.where("old is not null and not (old <=> w)").select("src", "dst", F.col("old").alias("w"))
    gone = netted.where("op = 'del'").select(*KEY).join(old, KEY).select("src", "dst", F.col("old").alias("w"))
    return Batch(added, gone.unionByName(changed))


def expand(graph: Graph, ids: DataFrame) -> DataFrame:
    """Deletions of all edges of the vertices: two equi-joins, no join with OR."""
    out = graph.edges.join(ids.select(F.col("id").alias("src")), "src", "left_semi")
    into = graph.edges.join(ids.select(F.col("id").alias("dst")), "dst", "left_semi")
    return out.unionByName(into.select(*out.columns)).distinct()


def context_change(old: Graph, new: Graph) -> DataFrame:
    """id, d_old, d_new of vertices whose out-degree differs."""
    a, b = old.out_degree().withColumnRenamed("d", "d_old"), new.out_degree().withColumnRenamed("d", "d_new")
    both = a.join(b, "id", "full_outer").select("id", F.coalesce("d_old", F.lit(0)).alias("d_old"), F.coalesce("d_new", F.lit(0)).alias("d_new"))
    return both.where("d_old != d_new")


def symmetrise(edges: DataFrame) -> DataFrame:
    return edges.unionByName(reverse(edges)).groupBy(*KEY).agg(F.max("w").alias("w"))


def reverse(edges: DataFrame) -> DataFrame:
    return edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "w")
