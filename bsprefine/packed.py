"""Edges as packed arrays: a row holds many edges, src, dst and w as 64-bit integers in machine order. Edges that Python
makes and Python lays out then never become rows."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

EDGE = ("src", "dst", "w")
#: Ids that a task holds before it passes them on.
HELD = 1 << 20
KIND = "src binary, dst binary, w binary"


def pack(edges: pd.DataFrame) -> pd.DataFrame:
    """A row of some edges."""
    return pd.DataFrame({x: [edges[x].to_numpy(np.int64).tobytes()] for x in EDGE})


def is_packed(edges: DataFrame) -> bool:
    return dict(edges.dtypes)["src"] == "binary"


def each(batch: pa.RecordBatch) -> Iterator[dict[str, np.ndarray]]:
    """The edges of the rows of a batch."""
    for row in range(batch.num_rows):
        yield {x: np.frombuffer(batch.column(x)[row].as_buffer(), np.int64) for x in EDGE}


def both_ways(packed: DataFrame) -> DataFrame:
    return packed.select(F.concat("src", "dst").alias("src"), F.concat("dst", "src").alias("dst"), F.concat("w", "w").alias("w"))


def count(packed: DataFrame) -> int:
    return packed.agg(F.coalesce(F.sum(F.octet_length("w").cast("bigint")), F.lit(0))).head()[0] // 8


def rows(packed: DataFrame) -> DataFrame:
    """The edges, one in a row, and their ``part`` where they have one."""
    parted = "part" in packed.columns

    def unpack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row, edges in enumerate(each(batch)):
                part = {"part": np.full(len(edges["w"]), batch.column("part")[row].as_py(), np.int32)} if parted else {}
                yield pa.RecordBatch.from_pydict(part | edges)

    return packed.mapInArrow(unpack, "part int, " * parted + "src bigint, dst bigint, w bigint")


def endpoints(packed: DataFrame) -> DataFrame:
    """A task gives an id once for about HELD ids that its rows name."""

    def found(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        named, held = [], 0
        for batch in batches:
            for part in each(batch):
                named.append(np.unique(np.concatenate([part["src"], part["dst"]])))
                held += len(named[-1])
                if held >= HELD:
                    yield pa.RecordBatch.from_pydict({"id": np.unique(np.concatenate(named))})
                    named, held = [], 0
        if named:
            yield pa.RecordBatch.from_pydict({"id": np.unique(np.concatenate(named))})

    return packed.mapInArrow(found, "id bigint").distinct()


def out_degree(packed: DataFrame) -> DataFrame:
    """src and d, for sources of edges."""

    def counted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in each(batch):
                src, d = np.unique(part["src"], return_counts=True)
                yield pa.RecordBatch.from_pydict({"src": src, "d": d.astype(np.int64)})

    return packed.mapInArrow(counted, "src bigint, d bigint").groupBy("src").agg(F.sum("d").alias("d"))


def split(packed: DataFrame, choices: dict[int, Callable[[np.ndarray, np.ndarray], np.ndarray]]) -> DataFrame:
    """The edges that each choice (of src and dst) takes, packed, with its number as ``part``: one pass for all choices."""

    def chosen(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for edges in each(batch):
                for part, takes in choices.items():
                    at = np.flatnonzero(takes(edges["src"], edges["dst"]))
                    if len(at):
                        yield pa.RecordBatch.from_pydict({"part": pa.array([part], pa.int32())} | {x: pa.array([edges[x][at].tobytes()], pa.binary()) for x in EDGE})

    return packed.mapInArrow(chosen, f"part int, {KIND}")
