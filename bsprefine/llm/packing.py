"""Packing: shortest-pack-first over the length histogram.

Documents are encoded once and written with their ids. A document's whole blocks of ``limit`` tokens are sequences of
their own. What is left of each (1 to limit - 1 tokens) enters a histogram of at most ``limit`` - 1 rows, all that the
driver ever sees. There, lengths are placed from the longest down into the packs that are shortest so far, whole counts
at a time. The resulting packing patterns are joined back to the documents by the rank of each document among those of
its length. Last, the emptiest packs are dissolved and their tokens, laid end to end, are cut to fill the space that
the other packs leave, so that the padding of all sequences together stays small.

Ranks come from counters within each encoding task and from running sums of the tasks' counts, so a length that a third
of all documents share needs no single task.
"""

from __future__ import annotations

import bisect
import zlib
from collections import defaultdict

import numpy as np
import pandas as pd
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .codes import word_codes
from .common import Scratch, pick, small, task


def spread(histogram: dict[int, int], limit: int) -> list[tuple[tuple[int, ...], int]]:
    """Patterns (lengths in one pack, longest first) with the number of packs of each.

    Longest lengths first, each into the packs that are shortest at that moment; a grown pack is open again at once. A
    new pack is opened only when none has room; it is then the shortest that has, and takes what fits of that length.
    """
    open_packs: dict[int, list[list]] = defaultdict(list)  # tokens in a pack -> [pattern, number of packs]
    fills: list[int] = []  # the keys of open_packs, ascending

    def put(fill: int, pattern: tuple, count: int) -> None:
        if fill not in open_packs:
            bisect.insort(fills, fill)
        open_packs[fill].append([pattern, count])

    for length in sorted(histogram, reverse=True):
        left = histogram[length]
        while left:
            if fills and fills[0] + length <= limit:
                fill = fills[0]
                pattern, count = open_packs[fill][-1]
                times = min(count, left)
                if times < count:
                    open_packs[fill][-1][1] -= times
                else:
                    open_packs[fill].pop()
                    if not open_packs[fill]:
                        del open_packs[fill]
                        fills.pop(0)
                put(fill + length, pattern + (length,), times)
                left -= times
            else:
                each = min(limit // length, left)
                times = left // each
                put(each * length, (length,) * each, times)
                left -= times * each
    merged: dict[tuple[int, ...], int] = defaultdict(int)
    for packs in open_packs.values():
        for pattern, count in packs:
            merged[pattern] += count
    return sorted(merged.items(), key=lambda x: (-sum(x[0]), x[0]))


class Layout:
    """Where the document of rank r among those of one length goes. Its size depends on ``limit`` alone."""

    def __init__(self, histogram: dict[int, int], limit: int, least_gap: int):
        self.limit = limit
        patterns = spread(histogram, limit)
        giving, keeping = self._dissolve(patterns, limit, least_gap)
        slots: dict[int, list[tuple]] = defaultdict(list)  # length -> (first rank, donor, first sequence or token, step, offset)
        rank: dict[int, int] = defaultdict(int)
        sequence = 0
        gap_starts, gap_info, token = [], [], 0
        for pattern, count in keeping:
            at = 0
            for length in pattern:
                slots[length].append((rank[length], False, sequence, 1, at))
                rank[length] += count
                at += length
            if limit - at >= least_gap:
                gap_starts.append(token)
                gap_info.append((sequence, at, limit - at))
                token += count * (limit - at)
            sequence += count
        token_at = 0
        for pattern, count in giving:
            at = 0
            for length in pattern:
                slots[length].append((rank[length], True, token_at, sum(pattern), at))
                rank[length] += count
                at += length
            token_at += count * at
        gap_starts.append(token)  # what is left over gets sequences of its own
        gap_info.append((sequence, 0, limit))
        self.sequences = sequence + max(0, -(-(token_at - token) // limit))
        self.gap_starts, self.gap_info = gap_starts, gap_info
        self.slots = {k: (np.array([s[0] for s in v]), v) for k, v in slots.items()}

    @staticmethod
    def _dissolve(patterns, limit, least_gap):
        """Packs to dissolve: the emptiest, until their tokens fill the gaps of the others."""
        order = sorted(patterns, key=lambda x: sum(x[0]))
        gap = lambda p: (limit - sum(p)) * (limit - sum(p) >= least_gap)
        room = sum(gap(p) * n for p, n in order)
        tokens, giving, keeping = 0, [], []
        for k, (pattern, count) in enumerate(order):
            fill, own = sum(pattern), gap(pattern)
            # after taking n packs: tokens + n * fill >= room - n * own
            need = max(0, -(-(room - tokens) // (fill + own))) if room > tokens else 0
            take = min(count, need)
            if take:
                giving.append((pattern, take))
                tokens += take * fill
                room -= take * own
            if count > take:
                keeping.append((pattern, count - take))
            if take < count:
                keeping += order[k + 1 :]
                break
        return giving, keeping

    def pieces(self, length: int, rank: int, start: int):
        """(start in the document, length, sequence, offset) of each piece."""
        firsts, slots = self.slots[length]
        first, donor, base, step, at = slots[int(np.searchsorted(firsts, rank, "right")) - 1]
        if not donor:
            yield start, length, base + (rank - first), at
            return
        token, done = base + (rank - first) * step + at, 0
        while done < length:
            k = bisect.bisect_right(self.gap_starts, token) - 1
            sequence, offset, room = self.gap_info[k]
            nth, inside = divmod(token - self.gap_starts[k], room)
            size = min(length - done, room - inside)
            yield start + done, size, sequence + nth, offset + inside
            token += size
            done += size


def pack(docs: DataFrame, vocabulary: str, limit: int = 2048, end_id: int = 1, least_gap: int = 16, with_ids: bool = False, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row for each piece: doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset (and the ids).

    A null text counts as empty and still has its end id; rows with equal or null doc_id are documents of their own; an
    empty table gives an empty result. Gaps under ``least_gap`` tokens stay padding, so that no document is cut for
    them. A sequence whose length is a power of two needs no padding.
    """
    spark = docs.sparkSession
    scratch = Scratch(spark, "pack")

    def encode(batches):
        codes = word_codes(vocabulary)
        end = np.array([end_id], "<u4").tobytes()
        narrow = codes.size <= 0x10000 and end_id < 0x10000
        part, seen, blocks = TaskContext.get().partitionId(), defaultdict(int), 0
        for batch in batches:
            rows = []
            for doc_id, ids in zip(batch.doc_id.array, codes.encode_many(batch.text)):
                ids += end
                n = len(ids) // 4
                rest = n % limit
                rows.append((doc_id, n, np.frombuffer(ids, "<u4").astype("<u2").tobytes() if narrow else ids, 2 if narrow else 4, part, rest, seen[rest], blocks))
                seen[rest] += 1
                blocks += n // limit
            yield pd.DataFrame(rows, columns=["doc_id", "n", "ids", "width", "part", "rest", "nth", "blocks"]).astype({"doc_id": "Int64"})

    encoded = scratch.keep(pick(docs, id_col, text_col).mapInPandas(task("codes", encode), "doc_id long, n long, ids binary, width int, part int, rest int, nth long, blocks long"), "encoded", batch_rows=2000)
    counts = scratch.keep(encoded.groupBy("part", "rest").agg(F.count("*").alias("docs"), F.sum(F.expr(f"n div {limit}")).alias("whole")), "counts")
    histogram = {r.rest: r.docs for r in counts.where("rest > 0").groupBy("rest").agg(F.sum("docs").alias("docs")).collect()}  # limit - 1 rows at most
    layout = Layout(histogram, limit, least_gap)
    preceding = lambda w: w.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    first = counts.select("part", "rest", F.coalesce(F.sum("docs").over(preceding(Window.partitionBy("rest"))), F.lit(0)).alias("first"))
    tasks = counts.groupBy("part").agg(F.sum("whole").alias("whole"))  # one row for each task
    tasks = tasks.select("part", F.coalesce(F.sum("whole").over(preceding(Window)), F.lit(0)).alias("blocks_before"))
    ready = encoded.join(small(first.join(tasks, "part"), counts), ["part", "rest"])
    ready = ready.select("doc_id", "n", "ids", "width", "rest", (F.col("first") + F.col("nth")).alias("rank"), (F.col("blocks_before") + F.col("blocks")).alias("block"))

    def place(batches):
        for batch in batches:
            out = []
            for doc_id, n, raw, width, rest, rank, block in zip(batch.doc_id.array, batch.n, batch.ids, batch.width, batch.rest, batch["rank"], batch.block):
                ids = np.frombuffer(raw, "<u2").astype("<u4") if width == 2 else np.frombuffer(raw, "<u4")
                pieces = [(k * limit, limit, layout.sequences + block + k, 0) for k in range(n // limit)]
                if rest:
                    pieces += layout.pieces(rest, rank, n - rest)
                for start, length, sequence, offset in pieces:
                    own_ids = ids[start : start + length]
                    out.append((doc_id, start, length, zlib.crc32(own_ids.tobytes()), n, sequence, offset) + ((own_ids.tolist(),) if with_ids else ()))
            yield pd.DataFrame(out, columns=["doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset"] + ["ids"] * with_ids).astype({"doc_id": "Int64"})

    return ready.mapInPandas(task("pieces", place), "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long" + ", ids array<long>" * with_ids)
