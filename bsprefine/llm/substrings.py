"""Substring deduplication with suffix automata of reference shards.

A window of ``window`` words is removed where its word sequence starts anywhere else too. Automata of a whole corpus
have no size bound, so the corpus is first cut into reference shards that can't miss a repeat: each window chooses, by
its content alone, the least of its five-word hashes as its anchor. Equal windows choose equal anchors, so a window
whose anchor occurs once is unique. Around every anchor that occurs more than once, the words of the windows that chose
it are a segment; the segments of an anchor form a shard. A shard's distinct segments build one suffix automaton with
occurrence counts; the segments are streamed through it for matching statistics (longest suffix that occurs twice or
more), and every stretch of at least ``window`` words is marked.

Texts are read where they lie: the anchors that occur again reach all tasks as a bitmap of bounded size, which lets a
few others pass (or, for a very large corpus, many); such segments are alone in their shards and end there. Only texts
that may lose words meet their spans in a shuffle, once.

Equal segments are one before they reach a shard, so copies of a document add to a count and not to a shard. An anchor
with more than ``hot`` different segments would still make a large shard. The windows of its segments are counted by
their own hashes instead, combined before they are shuffled: the exact way for passages that a large part of the corpus
shares.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import Bitmap, Scratch, column, fields, maybe, pick, skew_join, small, task, whole_row
from .neardup import rolling, word_hashes

GRAM = 5


class SuffixAutomaton:
    """Over sequences of hashable symbols; ``count`` of a state: how often its sequences occur."""

    def __init__(self):
        self.next: list[dict] = [{}]
        self.link = [-1]
        self.length = [0]
        self.count = [0]

    def add(self, sequence, times: int = 1) -> None:
        nexts, link, length, count = self.next, self.link, self.length, self.count
        last = 0
        for symbol in sequence:
            there = nexts[last].get(symbol)
            if there is not None and length[there] == length[last] + 1:
                last = there
                count[last] += times
                continue
            if there is not None:
                last = self._split(last, there, symbol)
                count[last] += times
                continue
            state = len(length)
            nexts.append({})
            link.append(0)
            length.append(length[last] + 1)
            count.append(times)
            at = last
            while at != -1 and symbol not in nexts[at]:
                nexts[at][symbol] = state
                at = link[at]
            if at != -1:
                there = nexts[at][symbol]
                link[state] = there if length[there] == length[at] + 1 else self._split(at, there, symbol)
            last = state

    def _split(self, at: int, there: int, symbol) -> int:
        """A copy of state ``there`` for the sequences that end in ``symbol`` after those of ``at``."""
        nexts, link, length = self.next, self.link, self.length
        copy = len(length)
        nexts.append(dict(nexts[there]))
        link.append(link[there])
        length.append(length[at] + 1)
        self.count.append(0)
        link[there] = copy
        while at != -1 and nexts[at].get(symbol) == there:
            nexts[at][symbol] = copy
            at = link[at]
        return copy

    def finish(self) -> None:
        """Each state's count also takes in those of the longer sequences that end in its own."""
        order = np.argsort(np.array(self.length), kind="stable")[::-1].tolist()
        for state in order[:-1]:
            self.count[self.link[state]] += self.count[state]

    def repeats(self, sequence, least: int):
        """(first, end) of the stretches of at least ``least`` symbols that windows occurring twice or more cover."""
        nexts, link, length, count = self.next, self.link, self.length, self.count
        state, matched, first, end = 0, 0, -1, -1
        for at, symbol in enumerate(sequence):
            while state and symbol not in nexts[state]:
                state = link[state]
                matched = length[state]
            if symbol in nexts[state]:
                state, matched = nexts[state][symbol], matched + 1
            while state and count[state] < 2:
                state = link[state]
                matched = length[state]
            if matched >= least:
                start = at + 1 - matched
                if end >= start:
                    end = at + 1
                else:
                    if end >= 0:
                        yield first, end
                    first, end = start, at + 1
        if end >= 0:
            yield first, end


def _sliding(values: np.ndarray, width: int, best) -> np.ndarray:
    """The best of each ``width`` values in a row, by twice as many at a time."""
    reach = 1
    while reach < width:
        step = min(reach, width - reach)
        values = best(values[:-step], values[step:])
        reach += step
    return values


def anchors(hashes: np.ndarray, window: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The anchors of a text's windows, one for each run of windows with the same, and the first and last start of the
    windows of the run."""
    grams, width = rolling(hashes, GRAM), window - GRAM + 1
    if len(grams) < width:
        none = np.empty(0, np.int64)
        return none.view(np.uint64), none, none
    least = _sliding(grams, width, np.minimum)
    first = np.flatnonzero(np.concatenate(([True], least[1:] != least[:-1])))
    return least[first], first, np.append(first[1:], len(least)) - 1


def occurrences(hashes: np.ndarray, window: int) -> np.ndarray:
    """The five-word hashes that are the anchor of a window, each as often as it stands in such a place: two equal
    windows count twice, in one run too."""
    grams, width = rolling(hashes, GRAM), window - GRAM + 1
    if len(grams) < width:
        return np.empty(0, np.uint64)
    edge = np.zeros(width - 1, np.uint64)
    least = np.concatenate((edge, _sliding(grams, width, np.minimum), edge))
    return grams[_sliding(least, width, np.maximum) == grams]


def _key() -> list[Column]:
    return [F.coalesce("doc_id", F.lit(-(2**63))).alias("k1"), F.xxhash64("text").alias("k2")]


#: Anchors that are counted before they leave a task.
COUNTED = 2_000_000


def repeated_spans(docs: DataFrame, scratch: Scratch, window: int, hot: int) -> DataFrame:
    """(k1, k2, spans): word ranges to remove of each text that has any; docs: doc_id, text. Key: id and text hash."""

    def count(batches):
        held, size = [], 0

        def frame():
            own, n = np.unique(np.concatenate(held), return_counts=True)
            return pd.DataFrame({"anchor": own.view(np.int64), "n": n})

        for batch in batches:
            for text in batch.text:
                own = occurrences(word_hashes(text, lower=False), window)
                held.append(own)
                size += len(own)
            if size >= COUNTED:
                yield frame()
                held, size = [], 0
        if size:
            yield frame()

    keyed = docs.select(*_key(), "text")
    often = docs.select("text").mapInPandas(task("substrings", count), "anchor long, n long").groupBy("anchor").agg(F.sum("n").alias("n")).where("n > 1").select("anchor")
    again = Bitmap(scratch.keep(often, "often", "lz4", batch_rows=1000), "anchor")
    test = again.tester()

    def cut(batches):
        """Segments of the anchors that occur again."""
        for batch in batches:
            out = []
            for a, b, text in zip(batch.k1, batch.k2, batch.text):
                own, first, last = anchors(word_hashes(text, lower=False), window)
                at = np.flatnonzero(test(own)) if len(own) else own
                if not len(at):
                    continue
                parts = text.encode("utf-8", "surrogatepass").split()
                out += [(a, b, lo, anchor, b" ".join(parts[lo:hi])) for anchor, lo, hi in zip(own[at].view(np.int64).tolist(), first[at].tolist(), (last[at] + window).tolist())]
            if out:
                yield pd.DataFrame(out, columns=["k1", "k2", "start", "anchor", "segment"])

    pieces = keyed.mapInPandas(task("substrings", cut), "k1 long, k2 long, start int, anchor long, segment binary")
    pieces = scratch.keep(pieces.withColumn("seg", F.xxhash64("segment")), "pieces", "lz4", batch_rows=1000)
    distinct = scratch.keep(pieces.groupBy("anchor", "seg", "segment").agg(F.count("*").alias("times")), "distinct", "lz4")
    large = scratch.keep(distinct.groupBy("anchor").agg(F.count("*").alias("n")).where(F.col("n") > hot).select("anchor"), "large")

    def stream(batches):
        """Rows arrive sorted by anchor; one shard after the other."""
        shard, rows = None, []
        for batch in batches:
            out: list[tuple] = []
            for anchor, seg, segment, times in zip(batch.anchor.to_numpy(), batch.seg.to_numpy(), batch.segment, batch.times.to_numpy()):
                if anchor != shard:
                    out += _shard(shard, rows, window)
                    shard, rows = anchor, []
                rows.append((seg, segment, times))
            if out:
                yield pd.DataFrame(out, columns=["anchor", "seg", "times", "first", "end"])
        if out := list(_shard(shard, rows, window)):
            yield pd.DataFrame(out, columns=["anchor", "seg", "times", "first", "end"])

    def windows(batches):
        for batch in batches:
            out = []
            for anchor, seg, segment, times in zip(batch.anchor.to_numpy(), batch.seg.to_numpy(), batch.segment, batch.times.to_numpy()):
                parts = segment.split()
                out += [(anchor, seg, s, times, hashlib.blake2b(b" ".join(parts[s : s + window]), digest_size=16).digest()) for s in range(len(parts) - window + 1)]
            yield pd.DataFrame(out, columns=["anchor", "seg", "first", "times", "digest"])

    cool = distinct.join(small(large, large), "anchor", "left_anti")
    found = cool.repartition("anchor").sortWithinPartitions("anchor").mapInPandas(task("substrings", stream), "anchor long, seg long, times long, first int, end int")
    split = scratch.keep(distinct.join(small(large, large), "anchor", "left_semi").mapInPandas(task("substrings", windows), "anchor long, seg long, first int, times long, digest binary"), "windows", "lz4")
    twice = split.groupBy("digest").agg(F.sum("times").alias("n")).where("n > 1").select("digest")
    found = found.unionByName(split.join(twice, "digest").select("anchor", "seg", "times", "first", (F.col("first") + window).alias("end")))
    found = found.groupBy("anchor", "seg").agg(F.collect_set(F.struct("first", "end")).alias("found"), F.max("times").alias("times"))
    found = scratch.keep(found, "found", "lz4")
    spans = skew_join(pieces.select("k1", "k2", "start", "anchor", "seg"), found, ["anchor", "seg"], "times")
    moved = F.transform("found", lambda x: F.struct((x["first"] + F.col("start")).alias("first"), (x["end"] + F.col("start")).alias("end")))
    spans = spans.select("k1", "k2", moved.alias("moved")).groupBy("k1", "k2").agg(F.sort_array(F.flatten(F.collect_set("moved"))).alias("spans"))
    spans = scratch.keep(spans, "spans", "lz4")
    scratch.free("often", "pieces", "distinct", "windows", "large", "found")
    return spans


def _shard(anchor, rows: list[tuple], window: int):
    """Spans within the segments of one shard. rows: hash, segment and its number of occurrences."""
    split = [segment.split() for _, segment, _ in rows]
    alone = len(rows) == 1
    # a window that stands twice in one segment repeats all its words there
    if alone and (rows[0][2] > 1 or len(set(split[0])) > len(split[0]) - window):
        if rows[0][2] > 1:
            yield anchor, rows[0][0], rows[0][2], 0, len(split[0])
        return
    if rows:
        automaton = SuffixAutomaton()
        for parts, (_, _, times) in zip(split, rows):
            automaton.add(parts, int(times))
        automaton.finish()
    for parts, (seg, _, times) in zip(split, rows):
        for first, end in [(0, len(parts))] if times > 1 else automaton.repeats(parts, window):
            yield anchor, seg, times, first, end


def touched(spans: DataFrame, scratch: Scratch) -> Column:
    """Whether a text (k1, k2) may have spans; if not, it needn't move to them."""
    keys = scratch.keep(spans.select(F.xxhash64("k1", "k2").alias("h")).distinct(), "touched")
    return maybe(Bitmap(keys, "h"), F.xxhash64("k1", "k2"))


def deduplicate(docs: DataFrame, window: int = 35, hot: int = 5000, id_col: str = "doc_id", text_col: str = "text", with_text: bool = False) -> DataFrame:
    """One row for each row of ``docs``: doc_id, n_words, n_removed, kept_sha256 (and ``kept_text``).

    A null text has no words. Every occurrence of a repeated window goes, within one document too; equal rows are
    occurrences of each other. Texts shorter than a window stay. ``kept_text`` keeps the text's own white space around
    the kept words, and is null for a null text.
    """
    scratch = Scratch(docs.sparkSession, "substrings")
    texts = pick(docs, id_col, text_col)
    spans = repeated_spans(texts, scratch, window, hot)
    marked = texts.select(*_key(), "doc_id", "text").withColumn("touched", touched(spans, scratch))

    def remove(batches):
        for batch in batches:
            out = []
            for doc_id, text, own in zip(batch.doc_id.array, batch.text, batch.spans):
                parts = text.encode("utf-8", "surrogatepass").split()
                kept = parts if own is None else [parts[k] for k in np.flatnonzero(~_mask(own, len(parts))).tolist()]
                out.append((doc_id, len(parts), len(parts) - len(kept), hashlib.sha256(b" ".join(kept)).hexdigest()) + ((text if own is None else cut_text(text, own),) if with_text else ()))
            yield pd.DataFrame(out, columns=["doc_id", "n_words", "n_removed", "kept_sha256"] + ["kept_text"] * with_text).astype({"doc_id": "Int64"})

    schema = "doc_id long, n_words long, n_removed long, kept_sha256 string" + ", kept_text string" * with_text
    stays = marked.where("not touched").select("doc_id", "text", F.lit(None).cast(spans.schema["spans"].dataType).alias("spans"))
    meets = marked.where("touched").join(spans, ["k1", "k2"], "left").select("doc_id", "text", "spans")
    return stays.mapInPandas(task("substrings", remove), schema).unionByName(meets.mapInPandas(task("substrings", remove), schema))


def _mask(spans, n: int) -> np.ndarray:
    mask = np.zeros(n, bool)
    for span in spans:
        mask[span["first"] : span["end"]] = True
    return mask


def cut_text(text: str, spans) -> str:
    """``text`` without the words of ``spans``, and without the white space after each of them."""
    import re

    places = [m.span() for m in re.finditer(r"[^\x20\x09-\x0D]+", text)]
    mask = _mask(spans, len(places))
    out, at, k = [], 0, 0
    while k < len(places):
        if not mask[k]:
            k += 1
            continue
        end = k
        while end < len(places) and mask[end]:
            end += 1
        out.append(text[at : places[k][0]])
        at = places[end][0] if end < len(places) else len(text)
        k = end
    out.append(text[at:])
    return "".join(out)


def clean(docs: DataFrame, window: int = 50, hot: int = 5000, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``docs`` with the repeated passages cut from their texts; all columns and rows stay.

    A null text stays null; rows of one id, or without one, are told apart by their texts, and equal rows are
    occurrences of each other, so each loses what they share. An empty table stays empty.
    """
    scratch = Scratch(docs.sparkSession, "substrings")
    spans = repeated_spans(pick(docs, id_col, text_col), scratch, window, hot)
    text = F.coalesce(column(text_col), F.lit(""))
    keyed = docs.select(whole_row(docs).alias("row"), F.coalesce(column(id_col).try_cast("long"), F.lit(-(2**63))).alias("k1"), F.xxhash64(text).alias("k2"))
    keyed = keyed.withColumn("touched", touched(spans, scratch))

    @F.pandas_udf("string")
    def rewrite(text: pd.Series, own: pd.Series) -> pd.Series:
        return pd.Series([t if t is None or x is None else cut_text(t, x) for t, x in zip(text, own)], dtype=object)

    meets = keyed.where("touched").join(spans, ["k1", "k2"], "left")
    cut = meets.where("spans is not null").select(*fields("row", docs.columns, **{text_col: rewrite(F.col("row").getField(text_col), F.col("spans"))}))
    return keyed.where("not touched").select(*fields("row", docs.columns)).unionByName(meets.where("spans is null").select(*fields("row", docs.columns))).unionByName(cut)
