"""Class-based n-gram scoring: classes by exchange clustering, smoothed with word frequencies.

Words are counted over all training texts, and every one of them gets a class; the number of classes grows with the cube
root of the number of different words. The most frequent words open a class each. Then every word moves to the class
that raises the likelihood of the class bigrams most: all at once in the first turn, halves by turns after it (so that
words of like contexts don't chase each other), until both halves together no longer raise the likelihood by
``tolerance`` a token. The end of a text has its own class, and so have words that no training text has.

The exchange works on the table of word bigrams, which is built once: each block of words holds its own predecessors and
successors with their counts, packed, so that a turn reads the blocks where they lie and shuffles nothing. Words of an
index - up to ``frequent`` of them, a bound on what tasks hold in memory - are the neighbours that it tells apart.
All other words, of which there may be any number, meet in groups of their own occurrences: a group gives a word's count
and, once the indexed words have settled, its class, the best one by the classes of its neighbours. No word is left out.

A token's probability mixes class transition times word emission with the add-one word frequency.
"""

from __future__ import annotations

import copy
import math
import zlib
from collections import Counter
from types import SimpleNamespace

import numpy as np
import pandas as pd
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Scratch, pick, task

#: Classes that aren't clustered: the end token's, and that of words that no training text has (while words are
#: clustered, also that of those without an index).
END, OTHER, FIRST = 0, 1, 2
#: No word is empty.
END_TOKEN = b""
#: Tokens whose bigrams are counted at once; entries of a block of bigrams at which it is merged; cells of a table of
#: context counts.
CHUNK, MERGED, CELLS = 1_000_000, 1_500_000, 2_000_000
#: Texts of a batch.
BATCH = 1_000
#: Tasks whose parts of a block are merged in one go.
PARTS = 256


def tokens(text: str) -> list[bytes]:
    """The words, lower-cased in A-Z, then the end token."""
    parts = text.encode("utf-8", "surrogatepass").lower().split()
    parts.append(END_TOKEN)
    return parts


def held_out(doc_id) -> bool:
    """By the crc32 of the id's digits; a null id is for training."""
    return doc_id is not None and not pd.isna(doc_id) and zlib.crc32(str(int(doc_id)).encode()) % 7 == 2


def word_counts(docs: DataFrame, most: int = 300_000) -> DataFrame:
    """(word, c) over the training texts. Each task adds up before rows are shuffled, ``most`` words at a time."""

    def count(batches):
        total: Counter = Counter()
        frame = lambda: pd.DataFrame({"word": list(total), "c": np.fromiter(total.values(), np.int64, len(total))})
        for batch in batches:
            for doc_id, text in zip(batch.doc_id.array, batch.text):
                if not held_out(doc_id):
                    total.update(tokens(text))
                if len(total) > most:
                    yield frame()
                    total.clear()
        if total:
            yield frame()

    return docs.mapInPandas(task("brown", count), "word binary, c long").groupBy("word").agg(F.sum("c").alias("c"))


class Index(dict):
    """Word -> its number; -1 for words without one."""

    def __missing__(self, word: bytes) -> int:
        return -1


class Model:
    """What the tasks need: words, counts and classes of the index, and tables of classes."""

    def __init__(self, words: list[bytes], counts: np.ndarray, n_classes: int, n: int, v: int, weight: float):
        self.words, self.counts, self.n, self.v, self.weight, self.n_classes = words, counts, n, v, weight, n_classes
        self.index = Index((w, k) for k, w in enumerate(words))
        self.end = self.index[END_TOKEN]
        self.of = np.full(len(words), OTHER)
        seeds = min(n_classes - FIRST, len(words))
        self.of[:seeds] = FIRST + np.arange(seeds)
        self.move(np.empty(0, np.int64), np.empty(0, np.int64))
        self.transitions = np.full((n_classes, n_classes), 1 / n_classes)
        self.mass = np.zeros(n_classes)

    def move(self, ids: np.ndarray, to: np.ndarray) -> None:
        self.of[ids] = to
        if self.end >= 0:
            self.of[self.end] = END

    def ids(self, parts: list[bytes]) -> np.ndarray:
        """Index of each token; -1 for those without."""
        return np.fromiter(map(self.index.__getitem__, parts), np.int32, len(parts))

    def without_words(self) -> Model:
        """For tasks that only see indices and classes."""
        slim = copy.copy(self)
        slim.words, slim.index = [], Index()
        return slim

    def classes(self, ids: np.ndarray) -> np.ndarray:
        """-1 for tokens without an index."""
        return np.where(ids >= 0, self.of[ids], -1) if len(self.of) else np.full(len(ids), -1)

    def settle(self, pairs: np.ndarray, rare: np.ndarray) -> None:
        """Probabilities from the counts of class pairs; ``rare``: tokens of each class that have no index."""
        self.transitions = (pairs + 0.1) / (pairs.sum(1, keepdims=True) + 0.1 * self.n_classes)
        self.mass = np.bincount(self.of, self.counts, self.n_classes) + rare
        self.unit = 1 / (self.n + self.v + 1)

    def log_chances(self, before: np.ndarray, own: np.ndarray, counts: np.ndarray) -> np.ndarray:
        """Log10 of the probabilities, times n + v + 1, of tokens of class ``own`` after tokens of class ``before``. An
        unknown word is the only one of its class."""
        emission = np.where(own == OTHER, 1.0, counts / np.maximum(self.mass[own], 1))
        return np.log10(self.weight * self.transitions[before, own] * emission / self.unit + (1 - self.weight) * (counts + 1))


def encode(texts: DataFrame, model: Model, scratch: Scratch) -> DataFrame:
    """Each text's tokens as indices (-1: none; little-endian 32-bit integers), and its words without one in their order,
    each with a space after it, which no word has."""

    def run(batches):
        nth = TaskContext.get().partitionId() << 40
        for batch in batches:
            out = []
            for doc_id, text in zip(batch.doc_id.array, batch.text):
                parts = tokens(text)
                ids = model.ids(parts)
                out.append((nth, doc_id, held_out(doc_id), ids.astype("<i4").tobytes(), b"".join([parts[k] + b" " for k in np.flatnonzero(ids < 0).tolist()])))
                nth += 1
            yield pd.DataFrame(out, columns=["nth", "doc_id", "held_out", "ids", "rare"]).astype({"doc_id": "Int64"})

    return scratch.keep(texts.mapInPandas(task("brown", run), "nth long, doc_id long, held_out boolean, ids binary, rare binary"), "encoded", batch_rows=BATCH)


def indices(raw: bytes) -> np.ndarray:
    return np.frombuffer(raw, "<i4")


def pack(values: np.ndarray, kind: str) -> bytes:
    """Unsigned numbers (u4, u8), bytes of equal weight together, compressed."""
    return zlib.compress(np.ascontiguousarray(values.astype(f"<{kind}").view(np.uint8).reshape(len(values), np.dtype(kind).itemsize).T).tobytes(), 1)


def unpack(raw: bytes, kind: str) -> np.ndarray:
    size = np.dtype(kind).itemsize
    return np.ascontiguousarray(np.frombuffer(zlib.decompress(raw), np.uint8).reshape(size, -1).T).view(f"<{kind}")[:, 0].astype(np.int64)


class Blocks:
    """Ranges of the index whose words have about as many neighbours together. An entry's key within a block is
    ((word - first word) * 2 + side) * width + neighbour; side 0: the neighbour comes before, 1: after; a neighbour
    without an index is number width - 1."""

    def __init__(self, counts: np.ndarray):
        self.width = len(counts) + 1
        # a word has at most as many neighbours as occurrences, and as there are indexed words
        weight = 2 * np.minimum(counts, self.width)
        of = np.cumsum(weight) // 1_000_000 if len(counts) else np.empty(0, np.int64)
        most = max(1, (2**32 - 1) // (2 * self.width))
        starts = [0] if len(counts) else []
        for k in (np.flatnonzero(np.diff(of)) + 1).tolist():
            starts.append(k)
        cut = [s + j for s, e in zip(starts, [*starts[1:], len(counts)]) for j in range(0, e - s, most)]
        self.starts = np.array(cut, np.int64)

    def entries(self, word: np.ndarray, side: int, neighbour: np.ndarray) -> np.ndarray:
        """One number for block and key, in the order of both."""
        return (word * 2 + side) * self.width + neighbour

    def first(self, block):
        return self.starts[block] * 2 * self.width


def bigrams(encoded: DataFrame, model: Model, scratch: Scratch) -> DataFrame:
    """(block, keys, n): all bigrams of the training texts in which an indexed word has part."""
    blocks = Blocks(model.counts)
    end, rare = model.end, blocks.width - 1

    def rows(entries, n, part):
        cuts = np.searchsorted(entries, blocks.first(np.arange(len(blocks.starts))))
        out = []
        for block, (lo, hi) in enumerate(zip(cuts, [*cuts[1:], len(entries)])):
            if hi > lo:
                own = entries[lo:hi] - blocks.first(block)
                out.append((block, part, pack(np.diff(own, prepend=0), "u4"), pack(n[lo:hi], "u8")))
        return pd.DataFrame(out, columns=["block", "part", "keys", "n"])

    def count(batches):
        part, held, size = TaskContext.get().partitionId(), [], 0

        def flush():
            ids = np.concatenate(held).astype(np.int64)
            before = np.concatenate(([end], ids[:-1]))
            own, left = ids[ids >= 0], before[ids >= 0]
            has_next = (before >= 0) & (before != end)  # nothing follows the end
            all_of = [blocks.entries(own, 0, np.where(left < 0, rare, left)), blocks.entries(before[has_next], 1, np.where(ids[has_next] < 0, rare, ids[has_next]))]
            return rows(*np.unique(np.concatenate(all_of), return_counts=True), part)

        for batch in batches:
            for ids in batch.ids:
                held.append(indices(ids))
                size += len(held[-1])
                if size >= CHUNK:
                    yield flush()
                    held, size = [], 0
        if size:
            yield flush()

    def merge(batches):
        """Rows arrive sorted by block and part; a block's different entries are a million, and those of one word."""
        now, held, size, most = None, [], 0, MERGED

        def merged():
            keys, n = np.concatenate([k for k, _ in held]), np.concatenate([c for _, c in held])
            own, at = np.unique(keys, return_inverse=True)
            return own, np.bincount(at, n, len(own)).astype(np.int64)

        def row():
            own, n = merged()
            return pd.DataFrame([(*now, pack(np.diff(own, prepend=0), "u4"), pack(n, "u8"))], columns=["block", "part", "keys", "n"])

        for batch in batches:
            for block, part, keys, n in zip(batch.block.to_numpy(), batch["part"].to_numpy(), batch["keys"], batch.n):
                if (block, part) != now:
                    if held:
                        yield row()
                    now, held, size, most = (block, part), [], 0, MERGED
                held.append((np.cumsum(unpack(keys, "u4")), unpack(n, "u8")))
                size += len(held[-1][0])
                if size > most:
                    held = [merged()]
                    size = len(held[0][0])
                    most = max(MERGED, 2 * size)
        if held:
            yield row()

    schema = "block int, part int, keys binary, n binary"
    parts = encoded.where("not held_out").select("ids").mapInPandas(task("brown", count), schema)
    tasks = ((encoded.agg(F.max("nth")).head()[0] or 0) >> 40) + 1
    if tasks > PARTS:  # a block's parts from very many tasks are merged in two steps
        parts = parts.withColumn("part", F.pmod("part", F.lit(-(-tasks // PARTS)))).repartition("block", "part").sortWithinPartitions("block", "part").mapInPandas(task("brown", merge), schema)
    whole = parts.withColumn("part", F.lit(0)).repartition("block").sortWithinPartitions("block").mapInPandas(task("brown", merge), schema)
    return scratch.keep(whole.drop("part"), "bigrams")


def _entries(block: int, keys: bytes, n: bytes, blocks: Blocks):
    """Word, side, neighbour and count of the entries of a row."""
    word, rest = np.divmod(np.cumsum(unpack(keys, "u4")) + blocks.first(block), 2 * blocks.width)
    side, neighbour = np.divmod(rest, blocks.width)
    return word, side, neighbour, unpack(n, "u8")


def class_pairs(table: DataFrame, model: Model) -> np.ndarray:
    """How often indexed words of one class follow those of another; OTHER stands for words without an index."""
    k, blocks, own = model.n_classes, Blocks(model.counts), np.append(model.of, OTHER)

    def count(batches):
        pairs = np.zeros(k * k, np.int64)
        for batch in batches:
            for block, keys, n in zip(batch.block, batch["keys"], batch.n):
                word, side, neighbour, times = _entries(block, keys, n, blocks)
                use, near = (side == 0) | (neighbour == len(own) - 1), own[neighbour]  # a bigram of two indexed words is there from both sides
                pair = np.where(side == 0, near * k + own[word], own[word] * k + near)
                pairs += np.bincount(pair[use], times[use], k * k).astype(np.int64)
        at = np.flatnonzero(pairs)
        yield pd.DataFrame({"pair": at.astype(np.int64), "n": pairs[at]})

    return _square(table.mapInPandas(task("brown", count), "pair long, n long"), k)


def _square(pairs: DataFrame, k: int) -> np.ndarray:
    out = np.zeros(k * k)
    for r in pairs.groupBy("pair").agg(F.sum("n").alias("n")).collect():  # one row for each pair of classes
        out[r.pair] = r.n
    return out.reshape(k, k)


class Choice:
    """The best class of a word by its context counts: (sum over contexts of their log probability) less the price of
    a class that is large already."""

    def __init__(self, pairs: np.ndarray):
        self.k = k = len(pairs)
        given = np.log((pairs + 0.1) / (pairs.sum(1, keepdims=True) + 0.1 * k))
        self.table, self.price = np.concatenate((given, given.T)), np.log(pairs.sum(0) + 1)

    def __call__(self, word: np.ndarray, key: np.ndarray, n: np.ndarray, words: int) -> np.ndarray:
        """``key``: class before, or k + class after. Words are 0, 1, ... in any order."""
        out = np.empty(words, np.int32)
        step = max(1, CELLS // (2 * self.k))
        for first in range(0, words, step):
            size = min(step, words - first)
            own = slice(None) if size == words else (word >= first) & (word < first + size)
            seen = np.bincount((word[own] - first) * (2 * self.k) + key[own], n[own], size * 2 * self.k).reshape(size, 2 * self.k)
            gain = seen @ self.table - seen[:, : self.k].sum(1)[:, None] * self.price
            gain[:, [END, OTHER]] = -np.inf
            out[first : first + size] = gain.argmax(1)
        return out


def moves(table: DataFrame, model: Model, pairs: np.ndarray, turn: int) -> pd.DataFrame:
    """(id, to): the best class of each indexed word whose turn it is."""
    choice, blocks, own = Choice(pairs), Blocks(model.counts), np.append(model.of, OTHER)

    def best(batches):
        for batch in batches:
            for block, keys, times in zip(batch.block.to_numpy(), batch["keys"], batch.n):
                word, side, neighbour, n = _entries(block, keys, times, blocks)
                first = int(blocks.starts[block])
                there = np.unique(word)
                to = choice(word - first, side * choice.k + own[neighbour], n, int(there[-1]) - first + 1)
                due = there[(there + turn) % 2 == 0] if turn else there
                yield pd.DataFrame({"id": due, "to": to[due - first]})

    return table.mapInPandas(task("brown", best), "id long, to int").toPandas()  # at most ``frequent`` rows


def likelihood(pairs: np.ndarray) -> float:
    """Of the class bigrams, without the part that classes don't change."""
    part = lambda x: float((x[x > 0] * np.log(x[x > 0])).sum())
    return part(pairs) - part(pairs.sum(0)) - part(pairs.sum(1))


def exchange(table: DataFrame, model: Model, tolerance: float) -> np.ndarray:
    """Puts the indexed words into classes; gives the counts of class pairs. Every word chooses at least twice; ends
    once a turn of both halves gains less than ``tolerance`` a token."""
    turn, gained, best = 0, [], None
    while True:
        pairs = class_pairs(table, model)
        gained.append(likelihood(pairs))
        if turn <= 1 or gained[-1] >= best[0]:  # at turn 0, most words have no class yet
            best = gained[-1], model.of.copy(), pairs
        if not len(model.words) or turn >= 3 and gained[-1] - gained[-3] < tolerance * model.n:
            break
        to = moves(table, model, pairs, turn)
        model.move(to["id"].to_numpy(np.int64), to["to"].to_numpy(np.int64))
        turn += 1
    _, model.of, pairs = best
    model.turns, model.likelihoods = turn, gained
    return pairs


def rare_tokens(encoded: DataFrame, model: Model, pairs: np.ndarray, scratch: Scratch) -> DataFrame:
    """(nth, at, c, class, context) of each token without an index: its word's count and class in the training texts (0
    and OTHER if none has it), and its context: class before * 2^32 + (index of the next word + 1) * 2 + whether the
    text is held out; the class is -1, the index -1, where that neighbour has no index itself. Rows of a word meet once,
    those of training texts first."""
    choice, model = Choice(pairs), model.without_words()

    def spread(batches):
        for batch in (large.iloc[k : k + BATCH] for large in batches for k in range(0, len(large), BATCH)):
            sizes = batch.ids.map(len).to_numpy() // 4
            ids, ends = indices(b"".join(batch.ids)), np.cumsum(sizes)
            text, rare = np.repeat(np.arange(len(sizes)), sizes), np.flatnonzero(ids < 0)
            own, starts = text[rare], ends - sizes
            before = np.where(rare == starts[own], END, model.classes(ids[rare - 1]))
            after = np.where(rare + 1 == ends[own], 0, ids[(rare + 1) % len(ids)] + 1)
            context = before.astype(np.int64) * 2**32 + after.astype(np.int64) * 2 + batch.held_out.to_numpy(bool)[own]
            yield pd.DataFrame({"word": b"".join(batch.rare).split(b" ")[:-1], "nth": batch.nth.to_numpy()[own], "at": (rare - starts[own]).astype(np.int32), "context": context})

    def resolve(batches):
        """Rows arrive sorted by word, a word's rows from training texts first."""
        held, known = None, (None, 0, OTHER)  # training rows of a word that may go on; the last word, its count and class

        def settled(frame):
            nonlocal known
            word, context = frame.word.to_numpy(), frame.context.to_numpy(np.int64)
            group = np.cumsum(np.concatenate(([False], word[1:] != word[:-1])))
            words, rows = int(group[-1]) + 1, np.flatnonzero((context & 1) == 0)
            c = np.bincount(group[rows], minlength=words)
            before, after = context[rows] >> 32, ((context[rows] & (2**32 - 1)) >> 1) - 1
            near = np.where(after >= 0, model.of[after], OTHER) if len(model.of) else np.full(len(rows), OTHER)
            keys = np.concatenate((np.where(before < 0, OTHER, before), choice.k + near))
            to = choice(np.concatenate((group[rows], group[rows])), keys, np.ones(2 * len(rows)), words)
            to[c == 0] = OTHER
            if known[0] == word[0]:  # goes on with held-out texts
                c[0], to[0] = known[1:]
            known = word[-1], int(c[-1]), int(to[-1])
            return pd.DataFrame({"nth": frame.nth.to_numpy(), "at": frame["at"].to_numpy(), "c": c[group], "class": to[group].astype(np.int32), "context": context})

        for batch in batches:
            frame = batch if held is None else pd.concat([held, batch], ignore_index=True)
            held = None
            if not int(frame.context.iloc[-1]) & 1:  # fewer such rows than an indexed word has
                word = frame.word.to_numpy()
                first = len(word) - int(np.argmax((word != word[-1])[::-1])) if word[0] != word[-1] else 0
                held, frame = frame.iloc[first:], frame.iloc[:first]
            if len(frame):
                yield settled(frame)
        if held is not None:
            yield settled(held)

    found = encoded.where(F.octet_length("rare") > 0).select("nth", "held_out", "ids", "rare").mapInPandas(task("brown", spread), "word binary, nth long, at int, context long")
    found = found.repartition("word").sortWithinPartitions("word", F.col("context").bitwiseAND(1))
    return scratch.keep(found.mapInPandas(task("brown", resolve), "nth long, at int, c long, class int, context long"), "resolved", "lz4")


def _in_order(at, own, context):
    """Class before each rare token of a text (its rare neighbour's, where that has none), and where a rare token
    follows directly."""
    at, own, before = np.asarray(at), np.asarray(own), np.asarray(context) >> 32
    follows = np.concatenate(([False], np.diff(at) == 1))
    return np.where(follows, np.concatenate(([END], own[:-1])), before)


def _rare_links(row, model: Model):
    """(class before, own class, count) of the tokens of a text that have no index or follow one that has none."""
    at, own, context, c = (np.asarray(x) for x in row)
    before = _in_order(at, own, context)
    after = ((context & (2**32 - 1)) >> 1) - 1
    use = after >= 0
    return np.concatenate((before, own[use])), np.concatenate((own, model.of[after[use]])), np.concatenate((c, model.counts[after[use]]))


def train(docs: DataFrame, counts: DataFrame, scratch: Scratch | None = None, frequent: int = 200_000, n_classes: int | None = None, tolerance: float = 0.01, weight: float = 0.7) -> SimpleNamespace:
    """The model of the training texts of ``docs`` (doc_id, text), whose word counts are ``counts``; with the encoded
    texts and, for each text that has any, its tokens without an index."""
    scratch = scratch or Scratch(docs.sparkSession, "brown")
    sums = counts.agg(F.sum("c").alias("n"), F.count("*").alias("v"), F.max(F.when(F.col("word") == F.lit(END_TOKEN), F.col("c"))).alias("ends")).head()
    top = most_frequent(counts, frequent)
    if sums.ends and all(w != END_TOKEN for w, _ in top):
        top.append((END_TOKEN, sums.ends))
    n_classes = n_classes or max(32, round(int(sums.v) ** (1 / 3)))
    model = Model([w for w, _ in top], np.array([c for _, c in top], np.int64), n_classes, int(sums.n or 0), int(sums.v), weight)
    encoded = encode(docs, model, scratch)
    table = bigrams(encoded, model, scratch)
    pairs = exchange(table, model, tolerance)
    scratch.free("bigrams")
    resolved = rare_tokens(encoded, model, pairs, scratch)
    rare = np.zeros(n_classes)
    for r in resolved.where("context % 2 = 0").groupBy("class").agg(F.count("*").alias("c")).collect():
        rare[r["class"]] = r.c
    listed = F.array_sort(F.collect_list(F.struct("at", "class", "context", "c")))
    runs = resolved.groupBy("nth").agg(listed.alias("x")).select("nth", *[F.col(f"x.{f}").alias(f) for f in ("at", "class", "context", "c")])
    runs = scratch.keep(runs, "runs")
    scratch.free("resolved")

    slim = model.without_words()

    def count(batches):
        out = np.zeros(n_classes * n_classes, np.int64)
        for batch in batches:
            for row in zip(batch["at"], batch["class"], batch.context, batch.c):
                before, own, _ = _rare_links(row, slim)
                out += np.bincount(before * n_classes + own, minlength=n_classes * n_classes)
        at = np.flatnonzero(out)
        yield pd.DataFrame({"pair": at.astype(np.int64), "n": out[at]})

    known = pairs.copy()
    known[OTHER], known[:, OTHER] = 0, 0  # bigrams with words that have their classes only now
    model.settle(known + _square(runs.where(F.get("context", F.lit(0)) % 2 == 0).mapInPandas(task("brown", count), "pair long, n long"), n_classes), rare)
    return SimpleNamespace(model=model, encoded=encoded, runs=runs)


def most_frequent(counts: DataFrame, most: int) -> list[tuple[bytes, int]]:
    """Words of the largest counts, ``most`` at the very most: as many whole steps of an eighth of an octave as fit."""
    step = F.floor(F.log2("c") * 8).cast("int")
    sizes = sorted(((r.step, r.words) for r in counts.groupBy(step.alias("step")).agg(F.count("*").alias("words")).collect()), reverse=True)
    total, least = 0, None
    for at, words in sizes:
        if total + words > most:
            break
        total, least = total + words, at
    if least is None:
        return []
    return sorted(((bytes(r.word), r.c) for r in counts.where(step >= least).collect()), key=lambda x: (-x[1], x[0]))


def score(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", **options) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score of each row.

    A null text counts as empty and is one end token; a null id is for training; rows count and score one by one, so
    equal rows get equal scores. Without training texts, every token has the probability of an unknown one. An empty
    table gives no rows.
    """
    scratch = Scratch(docs.sparkSession, "brown")
    texts = pick(docs, id_col, text_col)
    counts = scratch.keep(word_counts(texts), "counts")
    trained = train(texts, counts, scratch, **options)
    scratch.free("counts")
    model = trained.model.without_words()

    def indexed(batches):
        for batch in batches:
            out = []
            for ids in map(indices, batch.ids):
                there = ids >= 0
                n = np.where(there, model.counts[ids], 0) if len(model.counts) else np.zeros(len(ids), np.int64)
                own = model.classes(ids)
                before = np.concatenate(([END], own[:-1]))
                both = there & (before >= 0)
                out.append((len(ids), int(there.sum()), float(np.log10(n + 1).sum()), float(model.log_chances(before[both], own[both], n[both]).sum())))
            yield pd.concat([batch.drop(columns="ids").reset_index(drop=True), pd.DataFrame(out, columns=["n_tokens", "known", "plus", "total"])], axis=1).astype({"doc_id": "Int64"})

    def rare(batches):
        for batch in batches:
            out = []
            for row in zip(batch["at"], batch["class"], batch.context, batch.c):
                c = np.asarray(row[3])
                out.append((int((c > 0).sum()), float(np.log10(c + 1).sum()), float(model.log_chances(*_rare_links(row, model)).sum())))
            yield pd.concat([batch[["nth"]].reset_index(drop=True), pd.DataFrame(out, columns=["more_known", "more_plus", "more_total"])], axis=1)

    scored = trained.encoded.select("nth", "doc_id", "held_out", "ids").mapInPandas(task("brown", indexed), "nth long, doc_id long, held_out boolean, n_tokens long, known long, plus double, total double")
    more = trained.runs.mapInPandas(task("brown", rare), "nth long, more_known long, more_plus double, more_total double")
    both = lambda x: F.col(x) + F.coalesce(f"more_{x}", F.lit(0))
    denominator = math.log10(model.n + model.v + 1)
    return scored.join(more, "nth", "left").select(
        "doc_id",
        "held_out",
        "n_tokens",
        both("known").alias("n_known"),
        F.lit(model.n).cast("long").alias("train_tokens"),
        (both("plus") - F.col("n_tokens") * F.lit(denominator)).alias("base_score"),
        (both("total") - F.col("n_tokens") * F.lit(denominator)).alias("score"),
    )
