"""Token-id files with directly addressable codes.

An id is cut into chunks of eight bits. Level 0 holds the low chunk of every id; a bit for each tells whether the id
goes on in level 1, which holds the next chunk of those ids only, and so on. A rank directory (set bits before each
512-bit block) turns a position of one level into that of the next, so any token is found without decoding others.

A file row is one block: the documents of a range of doc_id, in ascending order. Rows are kept as Parquet, which any
store that Spark reaches can hold; ``block`` rows never split a document.
"""

from __future__ import annotations

import zlib
from functools import reduce

import numpy as np
import pandas as pd
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .codes import word_codes
from .common import Scratch, pick, shuffle_partitions, small, task

BLOCK_BITS = 512


def build(ids: np.ndarray) -> tuple[list[bytes], list[bytes], list[bytes]]:
    """Levels, continuation bitmaps and rank directories of unsigned ids."""
    levels, bitmaps, ranks = [], [], []
    rest = ids.astype(np.uint32)
    while True:
        levels.append((rest & 0xFF).astype(np.uint8).tobytes())
        more = rest > 0xFF
        bits = np.packbits(more, bitorder="little")
        bitmaps.append(bits.tobytes())
        padded = np.zeros(-(-len(more) // BLOCK_BITS) * BLOCK_BITS, np.uint8)
        padded[: len(more)] = more
        sums = padded.reshape(-1, BLOCK_BITS).sum(1, dtype=np.int64)
        ranks.append((np.cumsum(sums) - sums).astype("<i8").tobytes())
        if not more.any():
            return levels, bitmaps, ranks
        rest = rest[more] >> 8


class Codes:
    """Random access to one block."""

    def __init__(self, levels, bitmaps, ranks):
        self.levels = [np.frombuffer(x, np.uint8) for x in levels]
        self.bitmaps = [np.frombuffer(x, np.uint8) for x in bitmaps]
        self.ranks = [np.frombuffer(x, "<i8") for x in ranks]

    def __len__(self) -> int:
        return len(self.levels[0])

    def _rank(self, level: int, at: int) -> int:
        """Ids before position ``at`` of a level that go on in the next."""
        block = min(at // BLOCK_BITS, len(self.ranks[level]) - 1)
        if block < 0:
            return 0
        first = block * BLOCK_BITS // 8
        bits = np.unpackbits(self.bitmaps[level][first : -(-at // 8)], bitorder="little")[: at - block * BLOCK_BITS]
        return int(self.ranks[level][block]) + int(bits.sum())

    def __getitem__(self, at: int) -> int:
        value, shift, level = 0, 0, 0
        while True:
            value |= int(self.levels[level][at]) << shift
            if not self.bitmaps[level][at // 8] >> (at % 8) & 1:
                return value
            at, level, shift = self._rank(level, at), level + 1, shift + 8

    def gather(self, at: np.ndarray) -> np.ndarray:
        """The ids at some positions, in their order; no other id is decoded."""
        out, where = np.zeros(len(at), np.uint32), np.arange(len(at))
        for level, (chunk, bitmap, rank) in enumerate(zip(self.levels, self.bitmaps, self.ranks)):
            out[where] |= chunk[at].astype(np.uint32) << np.uint32(8 * level)
            more = (bitmap[at // 8] >> (at % 8).astype(np.uint8) & 1).astype(bool)
            at, where = at[more], where[more]
            if not len(at):
                break
            rows = np.zeros(len(rank) * BLOCK_BITS // 8, np.uint8)
            rows[: len(bitmap)] = bitmap
            rows, block = rows.reshape(-1, BLOCK_BITS // 8), at // BLOCK_BITS
            before = np.empty(len(at), np.int64)
            for i in range(0, len(at), 8192):
                bits = np.unpackbits(rows[block[i : i + 8192]], axis=1, bitorder="little")
                before[i : i + 8192] = (bits * (np.arange(BLOCK_BITS) < (at[i : i + 8192] % BLOCK_BITS)[:, None])).sum(1)
            at = rank[block] + before
        return out

    def slice(self, start: int, end: int) -> np.ndarray:
        """The ids of positions start to end: one contiguous slice of each level."""
        out = np.zeros(end - start, np.uint32)
        where = np.arange(end - start)
        for level in range(len(self.levels)):
            if end <= start:
                break
            out[where] |= self.levels[level][start:end].astype(np.uint32) << np.uint32(8 * level)
            first = start // 8
            more = np.unpackbits(self.bitmaps[level][first : -(-end // 8)], bitorder="little")[start - first * 8 : end - first * 8].astype(bool)
            start = self._rank(level, start) if more.any() else 0
            where = where[more]
            end = start + len(where)
        return out


BLOCK_SCHEMA = "shard int, block int, doc_ids array<long>, ends array<long>, n_ids long, levels array<binary>, bitmaps array<binary>, ranks array<binary>"


def write(docs: DataFrame, path: str, vocabulary: str, end_id: int = 2, block_ids: int = 1 << 19, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Write the blocks of all documents, in ascending doc_id order over shards and blocks; gives them read back."""

    def blocks(batches):
        codes = word_codes(vocabulary)
        end = np.array([end_id], "<u4").tobytes()
        shard, nth = TaskContext.get().partitionId(), 0
        doc_ids, ends, parts, n = [], [], [], 0

        def row():
            ids = np.frombuffer(b"".join(parts), "<u4")
            return pd.DataFrame([(shard, nth, doc_ids, ends, n, *build(ids))], columns=["shard", "block", "doc_ids", "ends", "n_ids", "levels", "bitmaps", "ranks"])

        for batch in batches:
            for doc_id, part in zip(batch.doc_id.array, codes.encode_many(batch.text)):
                part += end
                parts.append(part)
                n += len(part) // 4
                doc_ids.append(None if pd.isna(doc_id) else int(doc_id))
                ends.append(n)
                if n >= block_ids:
                    yield row()
                    nth, doc_ids, ends, parts, n = nth + 1, [], [], [], 0
        if doc_ids:
            yield row()

    spark = docs.sparkSession
    ordered = pick(docs, id_col, text_col).withColumn("tie", F.xxhash64("text"))
    ordered = ordered.repartitionByRange(shuffle_partitions(spark), "doc_id", "tie").sortWithinPartitions("doc_id", "tie").select("doc_id", "text")
    ordered.mapInPandas(task("codes", blocks), BLOCK_SCHEMA).write.mode("overwrite").option("compression", "lz4").parquet(path)
    return spark.read.schema(BLOCK_SCHEMA).parquet(path)


def _firsts(blocks: DataFrame) -> DataFrame:
    """shard, block, first, n_ids: the global position at which each block begins. Reads the sizes only."""
    sizes = blocks.select("shard", "block", "n_ids")
    shards = sizes.groupBy("shard").agg(F.sum("n_ids").alias("n"))  # one row for each shard
    shards = shards.select("shard", F.coalesce(F.sum("n").over(Window.orderBy("shard").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("shard_first"))
    within = Window.partitionBy("shard").orderBy("block").rowsBetween(Window.unboundedPreceding, -1)
    firsts = sizes.select("shard", "block", "n_ids", F.coalesce(F.sum("n_ids").over(within), F.lit(0)).alias("block_first")).join(shards, "shard")
    return firsts.select("shard", "block", (F.col("block_first") + F.col("shard_first")).alias("first"), "n_ids")


#: Blocks that are named in a pushed filter, so that files and row groups without them are not read.
NAMED = 64


def lookup(blocks: DataFrame, positions: DataFrame, span: int = 1 << 19) -> DataFrame:
    """(position, id) for each distinct ``position`` (long) asked for: the id that stands there in the files, counted over
    all documents in their order. Null, negative and too great positions have a null id.

    Positions meet blocks by the ranges of ``span`` ids that a block touches. Within a block only the asked ids are
    decoded.
    """
    asked = positions.select(F.col("position").cast("long")).distinct()
    ranges = _firsts(blocks).where("n_ids > 0").withColumn("part", F.explode(F.expr(f"sequence(first div {span}, (first + n_ids - 1) div {span})")))
    met = asked.where("position >= 0").withColumn("part", F.expr(f"position div {span}")).join(ranges, "part").where("position >= first and position < first + n_ids")
    scratch = Scratch(blocks.sparkSession, "lookup")
    met = scratch.keep(met.groupBy("shard", "block", "first").agg(F.collect_list(F.col("position") - F.col("first")).alias("places")), "places")
    named = met.select("shard", "block").limit(NAMED + 1).collect()
    chosen = blocks.select("shard", "block", "levels", "bitmaps", "ranks")
    if named and len(named) <= NAMED:
        chosen = chosen.where(reduce(lambda x, y: x | y, [(F.col("shard") == r.shard) & (F.col("block") == r.block) for r in named]))

    def decode(batches):
        for batch in batches:
            for first, places, levels, bitmaps, ranks in zip(batch["first"], batch.places, batch.levels, batch.bitmaps, batch.ranks):
                places = np.asarray(places, np.int64)
                yield pd.DataFrame({"position": first + places, "id": Codes(levels, bitmaps, ranks).gather(places).astype(np.int64)})

    found = chosen.join(met, ["shard", "block"]).mapInPandas(task("lookup", decode), "position long, id long")
    return asked.join(found, "position", "left")


def read(blocks: DataFrame, with_ids: bool = False) -> DataFrame:
    """One row for each document: doc_id, start, n_tokens, ids_crc32 (and the ids)."""
    firsts = _firsts(blocks).drop("n_ids")

    def decode(batches):
        for batch in batches:
            out = []
            for first, doc_ids, ends, levels, bitmaps, ranks in zip(batch["first"], batch.doc_ids, batch.ends, batch.levels, batch.bitmaps, batch.ranks):
                whole, start = Codes(levels, bitmaps, ranks).slice(0, int(ends[-1])), 0
                for doc_id, end in zip(doc_ids, ends):
                    ids = whole[start : int(end)]
                    out.append((None if doc_id is None or doc_id != doc_id else int(doc_id), first + start, len(ids), zlib.crc32(ids.astype("<u4").tobytes())) + ((ids.tolist(),) if with_ids else ()))
                    start = int(end)
            yield pd.DataFrame(out, columns=["doc_id", "start", "n_tokens", "ids_crc32"] + ["ids"] * with_ids).astype({"doc_id": "Int64"})

    return blocks.join(small(firsts, blocks), ["shard", "block"]).mapInPandas(task("read", decode), "doc_id long, start long, n_tokens long, ids_crc32 long" + ", ids array<long>" * with_ids)


def write_and_read(docs: DataFrame, vocabulary: str, end_id: int = 2, path: str | None = None) -> DataFrame:
    """Write to ``path`` (by default a scratch table) and read the files back.

    A null text counts as empty and still has its end id. Null ids come first; rows of equal id are ordered by a hash
    of their text. An empty table gives no rows.
    """
    return read(write(docs, path or Scratch(docs.sparkSession, "codes").path("blocks"), vocabulary, end_id))
