"""Near-duplicate documents by circulant MinHash, banding and exact Jaccard verification.

All signature coordinates come from two permutations of the numbers below 2^32: the first maps a shingle to a number,
the second, shifted circularly by k, gives coordinate k. With 32 bands of 4 coordinates a pair of Jaccard similarity
0.8 shares no band with a probability of 5e-8.

Documents with equal shingle sets form a class; one of each stands for it. In a bucket, every document is compared with
one hub, never all with all. Only documents that are then outside their hub's component meet the others of the hub's
group, in blocks of bounded size that give links across components and no other pairs. Every link is confirmed on full
sets.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import BLANKS, Scratch, column, fields, pick, skew_join, small, task, whole_row

BANDS, ROWS = 32, 4
#: Shingles that are hashed at once: one block of the signature matrix stays in the processor's cache.
_BLOCK = 2048


def mix64(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def _of_bytes() -> np.ndarray:
    """A 64-bit number for each byte; 0 for the six blanks."""
    rows = [hashlib.blake2b(bytes([k]), digest_size=8).digest() for k in range(256)]
    out = np.frombuffer(b"".join(rows), "<u8").copy()
    out[[ord(x) for x in BLANKS]] = 0
    return out


_OF_BYTE = _of_bytes()
_IN_WORD = _OF_BYTE != 0
#: An odd number, and its inverse modulo 2^64.
_BASE = 0xD6E8FEB86659FD93
_INVERSE = pow(_BASE, -1, 2**64)
#: Bytes of a text that are hashed at once.
_PART = 1 << 20
_powers: list[np.ndarray] = [np.ones(1, np.uint64), np.ones(1, np.uint64)]


def _powers_to(n: int) -> list[np.ndarray]:
    """Powers of the base and of its inverse, at least ``n`` of each."""
    while len(_powers[0]) < n:
        for k, base in enumerate((_BASE, _INVERSE)):
            _powers[k] = np.concatenate((_powers[k], _powers[k] * np.uint64(pow(base, len(_powers[k]), 2**64))))
    return _powers


def _hashes_of(raw: bytes) -> np.ndarray:
    own = np.frombuffer(raw, np.uint8)
    edges = np.flatnonzero(np.diff(_IN_WORD[own], prepend=False, append=False))
    if not len(edges):
        return np.empty(0, np.uint64)
    starts, ends = edges[::2], edges[1::2]
    up, down = _powers_to(len(own) + 1)
    sums = np.zeros(len(own) + 1, np.uint64)
    np.cumsum(_OF_BYTE[own] * up[: len(own)], out=sums[1:])
    # the sum of byte numbers times powers of their places in the word, then its length
    return mix64((sums[ends] - sums[starts]) * down[starts] + (ends - starts).astype(np.uint64))


def word_hashes(text: str, lower: bool) -> np.ndarray:
    """64-bit hashes of the words. Bytes are split at the six ASCII blanks and lower-cased in A-Z only."""
    raw = text.encode("utf-8", "surrogatepass")
    if lower:
        raw = raw.lower()
    if len(raw) <= _PART:
        return _hashes_of(raw)
    parts, at = [], 0
    while at < len(raw):
        end = at + _PART
        while end < len(raw) and _IN_WORD[raw[end]]:
            end += 1
        parts.append(_hashes_of(raw[at:end]))
        at = end
    return np.concatenate(parts)


def rolling(hashes: np.ndarray, size: int) -> np.ndarray:
    """Hash of each run of ``size`` words."""
    n = len(hashes) - size + 1
    if n <= 0:
        return np.empty(0, np.uint64)
    total = np.zeros(n, np.uint64)
    for k in range(size):
        total = total * np.uint64(0x9E3779B97F4A7C15) + hashes[k : k + n]
    return mix64(total)


def shingle_set(text: str, size: int) -> np.ndarray:
    """The distinct shingles, sorted; of fewer words than ``size`` the whole sequence is one."""
    hashes = word_hashes(text, lower=True)
    if not len(hashes):
        return np.empty(0, np.uint64)
    if len(hashes) < size:
        return rolling(hashes, len(hashes)) ^ np.uint64(len(hashes))
    return np.unique(rolling(hashes, size))


def signature(shingles: np.ndarray, coordinates: int = BANDS * ROWS) -> np.ndarray:
    """Coordinate k: the least of the second permutation, shifted by k, over the numbers of the first."""
    first = (shingles >> np.uint64(32)).astype(np.uint32)
    shifts = np.arange(coordinates, dtype=np.uint32)[:, None]
    least = np.full(coordinates, 0xFFFFFFFF, np.uint32)
    for at in range(0, len(first), _BLOCK):
        x = first[None, at : at + _BLOCK] - shifts
        x ^= x >> np.uint32(16)
        x *= np.uint32(0x85EBCA6B)
        x ^= x >> np.uint32(13)
        x *= np.uint32(0xC2B2AE35)
        x ^= x >> np.uint32(16)
        np.minimum(least, x.min(axis=1), out=least)
    return least


def band_keys(sig: np.ndarray) -> np.ndarray:
    parts = sig.reshape(BANDS, ROWS).astype(np.uint64)
    key = np.arange(BANDS, dtype=np.uint64)
    for k in range(ROWS):
        key = mix64(key * np.uint64(0x9E3779B97F4A7C15) + parts[:, k])
    return key.view(np.int64)


def components(edges: DataFrame, scratch: Scratch, name: str) -> DataFrame:
    """(v, component): the least vertex that each vertex of the edges (a, b) reaches; least labels with shortcuts."""
    both = edges.select(F.col("a").alias("u"), F.col("b").alias("v")).unionByName(edges.select(F.col("b").alias("u"), F.col("a").alias("v")))
    both = scratch.keep(both.distinct(), f"{name}-both")
    labels = scratch.keep(both.groupBy("v").agg(F.min("u").alias("m")).select("v", F.least("v", "m").alias("component")), f"{name}-0")
    step = 0
    while True:
        near = both.join(labels.select(F.col("v").alias("u"), F.col("component").alias("c")), "u").groupBy("v").agg(F.min("c").alias("c"))
        lower = labels.join(near, "v").select("v", "component", F.least("component", "c").alias("next"))
        jump = labels.select(F.col("v").alias("next"), F.col("component").alias("j"))
        moved = lower.join(jump, "next", "left").select("v", F.least("next", F.coalesce("j", "next")).alias("component"), (F.least("next", F.coalesce("j", "next")) != F.col("component")).alias("moved"))
        step += 1
        moved = scratch.keep(moved, f"{name}-{step}")
        changed = moved.where("moved").limit(1).count()
        labels = moved.select("v", "component")
        scratch.free(f"{name}-{step - 1}")
        if not changed:
            return labels


#: Documents of one side of a block of comparisons.
BLOCK = 1024


def block_links(rows: list[tuple], percent: int):
    """Links across components between the first side (role 0) and the second side (role 1) of a block, one for each
    pair of components.

    rows: (role, vertex, component, shingles); a vertex is (id, tag). Intersections are one product of two incidence matrices over the shingles
    that at least two documents of the block have.
    """
    docs: dict[int, tuple] = {}
    for _, doc, component, own in rows:
        docs[doc] = component, own
    ids = list(docs)
    if len(ids) < 2:
        return
    place = {d: k for k, d in enumerate(docs)}
    sets = [own for _, own in docs.values()]
    sizes = np.array([len(x) for x in sets])
    owner = np.repeat(np.arange(len(sets)), sizes)
    values, column, df = np.unique(np.concatenate(sets), return_inverse=True, return_counts=True)
    shared = df > 1
    number = np.cumsum(shared) - 1
    keep = shared[column]
    owner, column = owner[keep], number[column[keep]]
    first = np.unique([place[r[1]] for r in rows if r[0] == 0])
    second = np.unique([place[r[1]] for r in rows if r[0] == 1])
    if not len(first) or not len(second):
        return
    both = np.zeros((len(first), len(second)), np.float32)
    order = np.argsort(column, kind="stable")
    owner, column = owner[order], column[order]
    columns = int(shared.sum())
    width = min(columns, max(256, 8_000_000 // len(sets)))
    for at in range(0, columns, max(1, width)):
        lo, hi = np.searchsorted(column, [at, at + width])
        part = np.zeros((len(sets), width), np.float32)
        part[owner[lo:hi], column[lo:hi] - at] = 1
        both += part[first] @ part[second].T
    total = sizes[first][:, None] + sizes[second][None, :]
    components = np.unique(np.array([c for c, _ in docs.values()]), return_inverse=True)[1]
    i, j = np.nonzero((100 * both >= percent * (total - both)) & (components[first][:, None] != components[second][None, :]))
    a, b = components[first[i]], components[second[j]]
    for k in np.unique(np.minimum(a, b) * len(ids) + np.maximum(a, b), return_index=True)[1]:
        yield int(ids[first[i[k]]][0]), int(ids[second[j[k]]][0])


def classes(docs: DataFrame, shingle: int = 2, percent: int = 80, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_shingles, component_id, kept for each row.

    A null text is empty; a document without words is linked with nothing. Rows of one doc_id are one vertex of the
    components, with the links of each of its texts. A null doc_id is linked with nothing and its own component (null).
    Equal texts are linked. An empty table gives no rows.
    """
    spark = docs.sparkSession
    scratch = Scratch(spark, "neardup")
    texts = pick(docs, id_col, text_col)

    def digest_of(own: np.ndarray) -> bytes:
        return hashlib.blake2b(own.tobytes(), digest_size=16).digest()

    def sign(batches):
        for batch in batches:
            out = []
            for doc_id, text in zip(batch.doc_id.array, batch.text):
                own = shingle_set(text, shingle)
                full = len(own) and not pd.isna(doc_id)
                digest = digest_of(own) if full else None
                out.append((doc_id, len(own), digest, int.from_bytes(digest[:8], "little", signed=True) if full else 0, band_keys(signature(own)) if full else None))
            yield pd.DataFrame(out, columns=["doc_id", "n", "digest", "tag", "bands"]).astype({"doc_id": "Int64"})

    signed = scratch.keep(texts.mapInPandas(task("neardup", sign), "doc_id long, n long, digest binary, tag long, bands array<long>"), "signed", batch_rows=1000)
    full = signed.where("digest is not null")
    # a set's first document stands for it; the tag tells apart the sets of an id that has several texts
    reps = scratch.keep(full.groupBy("digest").agg(F.min("doc_id").alias("rep"), F.count("*").alias("copies")), "reps", "lz4")
    members = scratch.keep(skew_join(full.select("doc_id", "digest"), reps, ["digest"], "copies").select("doc_id", "rep").where("doc_id != rep").distinct(), "members")
    own = full.join(reps.select(F.col("rep").alias("doc_id"), "digest"), ["doc_id", "digest"], "left_semi")
    rows = own.select(F.explode("bands").alias("key"), F.col("doc_id").alias("rep"), "tag").distinct()
    sizes = scratch.keep(rows.groupBy("key").agg(F.count("*").alias("size"), F.count("*").alias("weight")).where("size > 1"), "sizes", "lz4")
    rows = scratch.keep(skew_join(rows, sizes, ["key"], "weight"), "buckets", "lz4")

    # the hub of a bucket is its document that meets most others in all of its buckets: near the middle of its group
    fame = rows.groupBy("rep", "tag").agg(F.sum("size").alias("fame"))
    rows = rows.join(fame, ["rep", "tag"])
    hubs = rows.groupBy("key").agg(F.max(F.struct("fame", (-F.col("rep")).alias("minus"), "tag")).alias("x"), F.count("*").alias("weight"))
    hubs = scratch.keep(hubs.select("key", (-F.col("x.minus")).alias("hub"), F.col("x.tag").alias("hub_tag"), "weight"), "hubs", "lz4")
    stars = skew_join(rows.select("key", "rep", "tag"), hubs, ["key"], "weight").where("rep != hub or tag != hub_tag")
    stars = scratch.keep(stars.select("hub", "hub_tag", "rep", "tag").distinct(), "stars", "lz4")
    scratch.free("buckets", "sizes", "hubs", "reps")

    def sets(batches):
        for batch in batches:
            own = [shingle_set(t, shingle) for t in batch.text]
            yield pd.DataFrame({"rep": batch.doc_id, "tag": [int.from_bytes(digest_of(x)[:8], "little", signed=True) for x in own], "own": [x.tobytes() for x in own]})

    ids = scratch.keep(stars.select(F.explode(F.array("hub", "rep")).alias("doc_id")).distinct(), "ids")
    wanted = texts.join(small(ids, ids), "doc_id", "left_semi").mapInPandas(task("neardup", sets), "rep long, tag long, own binary")
    wanted = scratch.keep(wanted.dropDuplicates(["rep", "tag"]), "sets", "lz4", batch_rows=500)

    def compare(batches):
        for batch in batches:
            ok = []
            for x, y in zip(batch.x, batch.y):
                p, q = np.frombuffer(x, np.uint64), np.frombuffer(y, np.uint64)
                both = len(np.intersect1d(p, q, assume_unique=True))
                ok.append(100 * both >= percent * (len(p) + len(q) - both))
            yield batch.loc[ok, ["a", "b"]]

    hub_of = lambda frame, *more: frame.select(F.col("rep").alias("hub"), F.col("tag").alias("hub_tag"), *more)
    hub, rep = ["hub", "hub_tag"], ["rep", "tag"]
    n = F.length("own")
    near = stars.join(hub_of(wanted, n.alias("nh")), hub).join(wanted.select(*rep, n.alias("n")), rep)
    near = near.where(100 * F.least("n", "nh") >= percent * F.greatest("n", "nh")).select(*hub, *rep)
    pairs = near.join(hub_of(wanted, F.col("own").alias("x")), hub).join(wanted.select(*rep, F.col("own").alias("y")), rep)
    links = scratch.keep(pairs.select(F.col("hub").alias("a"), F.col("rep").alias("b"), "x", "y").mapInPandas(task("neardup", compare), "a long, b long"), "links", batch_rows=200)
    links = links.where("a != b").unionByName(members.select(F.col("rep").alias("a"), F.col("doc_id").alias("b")))
    labels = components(links, scratch, "cc")

    # Groups of a hub that are in several components: documents outside the hub's component meet all of the group
    place = lambda v: labels.select(F.col("v").alias(v), F.col("component").alias(f"c_{v}"))
    placed = stars.join(place("rep"), "rep", "left").join(place("hub"), "hub", "left")
    placed = scratch.keep(placed.select(*hub, *rep, F.coalesce("c_rep", "rep").alias("c"), (F.coalesce("c_rep", "rep") != F.coalesce("c_hub", "hub")).alias("apart")), "placed", "lz4")
    torn = placed.groupBy(*hub).agg(F.count_if("apart").alias("outside"), F.count("*").alias("all")).where("outside > 0 and all > 1")
    torn = torn.select(*hub, F.ceil(F.col("outside") / BLOCK).cast("int").alias("firsts"), F.ceil(F.col("all") / BLOCK).cast("int").alias("seconds"))
    left = placed.join(torn, hub)
    mine = lambda n: F.pmod(F.xxhash64("rep", "tag"), F.col(n)).cast("int")
    each = lambda n: F.sequence(F.lit(0), F.col(n) - 1)
    first = left.where("apart").select(*hub, mine("firsts").alias("i"), F.explode(each("seconds")).alias("j"), F.lit(0).alias("role"), *rep, "c")
    second = left.select(*hub, F.explode(each("firsts")).alias("i"), mine("seconds").alias("j"), F.lit(1).alias("role"), *rep, "c")
    blocks = first.unionByName(second).join(wanted, rep)

    def across(batches):
        """Rows arrive sorted by block."""
        block, held = None, []
        for batch in batches:
            out: list[tuple] = []
            names = ("hub", "hub_tag", "i", "j", "role", "rep", "tag", "c")
            for *key, role, rep, tag, c, raw in zip(*[batch[x].to_numpy() for x in names], batch.own):
                if key != block:
                    out += block_links(held, percent)
                    block, held = key, []
                held.append((role, (rep, tag), c, np.frombuffer(raw, np.uint64)))
            if out:
                yield pd.DataFrame(out, columns=["a", "b"])
        if out := list(block_links(held, percent)):
            yield pd.DataFrame(out, columns=["a", "b"])

    more = scratch.keep(blocks.repartition(*hub, "i", "j").sortWithinPartitions(*hub, "i", "j").mapInPandas(task("neardup", across), "a long, b long"), "across", batch_rows=500)
    scratch.free("sets", "placed", "stars")
    if not more.isEmpty():
        labels = components(links.unionByName(more), scratch, "cc-all")
    out = signed.select("doc_id", F.col("n").alias("n_shingles")).join(labels.select(F.col("v").alias("doc_id"), "component"), "doc_id", "left")
    component = F.coalesce("component", "doc_id")
    return out.select("doc_id", "n_shingles", component.alias("component_id"), F.coalesce(F.col("doc_id") == component, F.lit(True)).alias("kept"))


def keep_one(docs: DataFrame, shingle: int = 5, percent: int = 80, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``docs`` with one document of each group of near copies, that of the least id; all columns stay.

    Where an id is null or stands for several rows, rows are numbered in the table's order instead and the first of
    each group stays: a row goes only for a near copy of its text, never for its id. Rows without words all stay.
    """
    scratch = Scratch(docs.sparkSession, "keepone")
    own_id = column(id_col).try_cast("long")
    rows = docs.select(own_id.alias("id"), whole_row(docs).alias("row"))
    text = F.col("row").getField(text_col)
    odd = docs.groupBy(own_id.alias("id")).agg(F.count("*").alias("n")).where("n > 1 or id is null")
    if not odd.isEmpty():
        rows = scratch.keep(rows.withColumn("id", F.monotonically_increasing_id()), "numbered")
    found = classes(rows.select("id", text.alias("text")), shingle, percent, id_col="id")
    gone = scratch.keep(found.where("not kept").select(F.col("doc_id").alias("id")), "gone")
    return rows.join(small(gone, gone), "id", "left_anti").select(*fields("row", docs.columns))
