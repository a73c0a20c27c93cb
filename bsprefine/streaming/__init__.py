"""Streams of mutations: micro-batches are netted, validated, applied and refined one after the other.

A batch waits in the source while the one before it is refined. Late rows go to a side table before any operator could
drop them; a batch or a mutation that was committed before is skipped, so that a restart or a second delivery changes
nothing.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..graph import validate, net
from ..operators.common import Run
from ..plans import update
from ..store import Store

SCHEMA = "op string, src bigint, dst bigint, w bigint, seq bigint, ts timestamp"


def mutations(spark: SparkSession, path: str, files: int = 1) -> DataFrame:
    """A stream of mutation files, some at a time."""
    return spark.readStream.schema(SCHEMA).option("maxFilesPerTrigger", files).parquet(path)


class Service:
    """Keeps a run up to date with a stream of mutations."""

    def __init__(self, run: Run, allowed_delay: str = "1 day", policy: str = "auto", batch_done: int = -1):
        self.run, self.delay, self.policy = run, allowed_delay, policy
        self.store = Store(run.store.spark, "stream")
        self.done, self.version, self.newest = batch_done, 0, None
        self.late: list[DataFrame] = []
        self.seen: DataFrame | None = None
        self.plans: list[str] = []

    def take(self, rows: DataFrame, batch_id: int) -> None:
        if batch_id <= self.done:
            return
        rows = self.store.keep(rows, f"rows-{batch_id}")
        if self.newest is not None:
            early = F.col("ts") < F.lit(self.newest) - F.expr(f"interval {self.delay}")
            self.late.append(rows.where(early))
            rows = rows.where(~early)
        if self.seen is not None:
            rows = rows.join(self.seen, "seq", "left_anti")
        rows = self.store.keep(rows, f"fresh-{batch_id}")
        seqs = rows.select("seq").distinct()
        self.seen = self.store.keep(seqs if self.seen is None else self.seen.union(seqs), f"seen-{batch_id}")
        self.newest = max((x for x in (self.newest, rows.agg(F.max("ts")).head()[0]) if x is not None), default=None)
        batch = validate(self.run.graph, net(rows))
        batch.added, batch.deleted = self.store.keep(batch.added, f"added-{batch_id}"), self.store.keep(batch.deleted, f"deleted-{batch_id}")
        run, plan = update(self.run, batch, self.policy)
        run = run.compact()
        run.graph.edges = self.store.keep(run.graph.edges, f"edges-{batch_id}")
        run.graph.vertices = self.store.keep(run.graph.vertices, f"vertices-{batch_id}")
        self.run, self.done, self.version = run, batch_id, self.version + 1
        self.plans.append(plan.explain())

    def consume(self, stream: DataFrame) -> None:
        """Everything that is there now."""
        query = stream.writeStream.foreachBatch(self.take).option("checkpointLocation", f"{self.store.root}/checkpoint").trigger(availableNow=True).start()
        query.awaitTermination()


def _events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events table as a stream; event time without a zone becomes a timestamp before it can be a watermark."""
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    stream = spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").parquet(sf_dir)
    return stream.withColumn("ts", F.col("ts").cast("timestamp"))


def collected(stream: DataFrame, mode: str = "complete") -> DataFrame:
    """Run a stream over what is there, into a kept table of its last complete result (or of appended rows)."""
    spark = stream.sparkSession
    store = Store(spark, "sink")
    parts: list[DataFrame] = []

    def put(rows: DataFrame, batch_id: int) -> None:
        kept = store.keep(rows, f"out-{batch_id}")
        parts[:] = [kept] if mode == "complete" else [*parts, kept]

    query = stream.writeStream.outputMode(mode).foreachBatch(put).option("checkpointLocation", f"{store.root}/checkpoint").trigger(availableNow=True).start()
    query.awaitTermination()
    out = parts[0]
    for part in parts[1:]:
        out = out.unionByName(part)
    return out


def tumbling(spark: SparkSession, sf_dir: str) -> DataFrame:
    counts = _events(spark, sf_dir).withWatermark("ts", "1 day").groupBy(F.window("ts", "6 hours").alias("w"), "event_type").agg(F.count("*").alias("n"))
    return collected(counts).select(F.col("w.start").cast("timestamp_ntz").alias("lo"), "event_type", "n")


def sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    counts = _events(spark, sf_dir).withWatermark("ts", "1 day").groupBy(F.window("ts", "6 hours", "3 hours").alias("w")).agg(F.count("*").alias("n"))
    return collected(counts).select(F.col("w.start").cast("timestamp_ntz").alias("lo"), "n")


def sessions(spark: SparkSession, sf_dir: str) -> DataFrame:
    counts = _events(spark, sf_dir).withWatermark("ts", "1 day").groupBy(F.session_window("ts", "2 hours").alias("w"), "user_id").agg(F.count("*").alias("n"))
    return collected(counts).select("user_id", F.col("w.start").cast("timestamp_ntz").alias("lo"), "n")


def deduplicated(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Users and event types seen, each once within the watermark of the whole table."""
    rows = _events(spark, sf_dir).withWatermark("ts", "3650 days").dropDuplicatesWithinWatermark(["user_id", "event_type"])
    return collected(rows.select("user_id", "event_type"), "append")


def degrees(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Final out-degree of each user, from the mutation stream of the visit graph, with a state for each vertex."""
    import pandas as pd

    from .. import sources as S

    store = Store(spark, "mutation-files")
    edges = S.visit_edges(spark, sf_dir)
    for k in range(3):
        edges.where(F.pmod(F.xxhash64("src", "dst"), F.lit(3)) == k).select(F.lit("add").alias("op"), "src", "dst", "w", F.lit(k).cast("bigint").alias("seq"), F.timestamp_seconds(F.lit(k)).alias("ts")).coalesce(1).write.mode("append").parquet(f"{store.root}/files")

    def step(key, frames, state):
        n = state.get[0] if state.exists else 0
        n += sum(len(f) for f in frames)
        state.update((n,))
        yield pd.DataFrame({"id": [key[0]], "d": [n]})

    stream = mutations(spark, f"{store.root}/files").groupBy("src").applyInPandasWithState(step, "id bigint, d bigint", "n bigint", "update", "NoTimeout")
    rows = collected(stream, "update")
    return rows.groupBy("id").agg(F.max("d").alias("d"))


def applied(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Edges after the trade graph's first batch came in files, with a second delivery of one of them."""
    from .. import algorithms as A
    from .. import sources as S
    from .. import workloads as W
    from ..graph import Graph
    from ..operators.full import run_full

    store = Store(spark, "mutation-files")
    edges = store.keep(S.trade_edges(spark, sf_dir), "edges")
    rows = lambda df, op, k: df.select(F.lit(op).alias("op"), "src", "dst", "w", F.xxhash64("src", "dst", F.lit(op)).alias("seq"), F.timestamp_seconds(F.lit(k)).alias("ts"))
    for k, part in enumerate((rows(W.additions(edges, 0), "add", 0), rows(W.deletions(edges, 0), "del", 1), rows(W.additions(edges, 0), "add", 0))):
        part.coalesce(1).write.mode("append").parquet(f"{store.root}/files")
    service = Service(run_full(Graph.of(W.loaded(edges)), A.indegree(), 1))
    service.consume(mutations(spark, f"{store.root}/files"))
    return service.run.graph.edges.select("src", "dst", "w")
