"""Document fingerprints from closed syncmers.

A run of ``k`` units is an anchor if the least of its inner runs of ``s`` units is its first or last. Whether a run is
chosen depends on its own units only, so the anchors of a passage are the same wherever it stands. Units are words, or
characters where one of the two texts that are compared has under ``SHORT`` characters or ``K`` words. The fingerprint is
all anchors with their positions; a text of under twice ``SHORT`` characters has both kinds. Likeness is the share of the
anchors of both that match in one order: repeats of an anchor in one text count once, at the first.

Built-in functions only.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import BLANKS, Scratch, pick, small, words

K, S, SHORT = 5, 2, 150
#: Ids of one group when each document's successor is looked for.
GROUP_BITS = 9


def has_words(text: str) -> Column:
    """Long enough to be compared by words."""
    spaced = F.btrim(F.translate(text, BLANKS[1:], " " * 5))
    return (F.length(text) >= SHORT) & (F.size(F.split(spaced, " +", K)) >= K)


def anchors(df: DataFrame, text: str, name: str, units: str | None = None) -> DataFrame:
    """``df`` with column ``name``: array of (at, hash) of the closed syncmers of column ``text``, in order.

    A text of 1 to K - 1 units has its whole self as one anchor; an empty text has none. ``units``: words or chars; by
    default words where the text is long enough.
    """
    own = list(df.columns)
    step = df.withColumn("_words", words(F.col(text)))
    chars = F.filter(F.split(text, ""), lambda x: x != F.lit(""))
    own_units = {"words": F.col("_words"), "chars": chars, None: F.when((F.length(text) >= SHORT) & (F.size("_words") >= K), F.col("_words")).otherwise(chars)}
    step = step.withColumn("_units", own_units[units])
    step = step.drop("_words").withColumn("_inner", F.transform("_units", lambda u, i: F.xxhash64(u, *[F.get("_units", i + j) for j in range(1, S)])))
    inner = lambda i, j: F.get("_inner", i + j)
    last = K - S
    closed = lambda i: F.least(inner(i, 0), inner(i, last)) <= F.least(*[inner(i, j) for j in range(1, last)])
    starts = F.filter(F.sequence(F.lit(0), F.size("_units") - K), closed)
    step = step.withColumn("_starts", F.when(F.size("_units") >= K, starts).otherwise(F.array().cast("array<int>")))
    value = lambda i: F.struct(i.alias("at"), F.xxhash64(*[inner(i, j) for j in range(last + 1)]).alias("hash"))
    whole = F.when(F.size("_units") > 0, F.array(F.struct(F.lit(0).alias("at"), F.xxhash64(F.col(text)).alias("hash")))).otherwise(F.array().cast("array<struct<at:int,hash:bigint>>"))
    return step.select(*own, F.when(F.size("_units") >= K, F.transform("_starts", value)).otherwise(whole).alias(name))


def _by_hash(common: Column) -> Column:
    return F.array_sort(F.transform(common, lambda h, i: F.struct(h.alias("h"), i.alias("i"))))


def likeness(df: DataFrame, a: str, b: str, name: str) -> DataFrame:
    """``df`` with column ``name``: of the different anchors of ``a`` and ``b``, the share that match in one order.

    The heaviest chain of matched stretches that stand in the same order in both texts; a stretch is a run of matched
    anchors without others between, so near copies have few of them, however long they are.
    """
    own = list(df.columns)
    hashes = lambda c: F.array_distinct(F.transform(c, lambda x: x["hash"]))
    step = df.withColumn("_x", hashes(F.col(a))).withColumn("_y", hashes(F.col(b)))
    step = step.withColumn("_p", _by_hash(F.array_intersect("_x", "_y"))).withColumn("_q", _by_hash(F.array_intersect("_y", "_x")))
    pairs = F.array_sort(F.zip_with("_p", "_q", lambda p, q: F.struct(p["i"].alias("i"), q["i"].alias("j"))))
    step = step.withColumn("_j", F.transform(pairs, lambda x: x["j"]))
    starts = F.filter(F.transform("_j", lambda j, i: F.when((i == 0) | (j != F.get("_j", i - 1) + 1), i).otherwise(-1)), lambda i: i >= 0)
    step = step.withColumn("_starts", starts)
    runs = F.transform("_starts", lambda i, n: F.struct(F.get("_j", i).alias("first"), (F.coalesce(F.get("_starts", n + 1), F.size("_j")) - i).alias("w")))
    step = step.withColumn("_runs", runs)
    before = lambda done, run: F.coalesce(F.array_max(F.transform(F.filter(done, lambda d: d["last"] < run["first"]), lambda d: d["total"])), F.lit(0))
    chain = F.aggregate("_runs", F.array().cast("array<struct<last:int,total:int>>"), lambda done, run: F.concat(done, F.array(F.struct((run["first"] + run["w"] - 1).alias("last"), (run["w"] + before(done, run)).alias("total")))), lambda done: F.coalesce(F.array_max(F.transform(done, lambda d: d["total"])), F.lit(0)))
    step = step.withColumn("_chain", chain)
    all_of_both = F.size("_x") + F.size("_y") - F.col("_chain")
    return step.select(*own, F.when(all_of_both == 0, F.lit(1.0)).otherwise(F.col("_chain") / all_of_both).alias(name))


def as_text(by_words: Column, by_chars: Column) -> Column:
    """Position:hash of each anchor; those of words, a bar, those of characters."""
    listed = lambda found: F.array_join(F.transform(found, lambda x: F.concat_ws(":", x["at"].cast("string"), F.lower(F.lpad(F.hex(x["hash"]), 16, "0")))), " ")
    return F.when((F.size(by_words) == 0) & (F.size(by_chars) == 0), "").otherwise(F.concat_ws("|", listed(by_words), listed(by_chars)))


def successors(ids: DataFrame, scratch: Scratch, name: str) -> DataFrame:
    """(id, next) of distinct ids in ascending order, the first after the last; in groups of close ids, and groups of
    groups, so that only one row of 2^18 ids or fewer meets the others in one task."""
    group = F.shiftright("id", GROUP_BITS)
    grouped = ids.select("id", group.alias("g"))
    within = grouped.select("id", "g", F.lead("id").over(Window.partitionBy("g").orderBy("id")).alias("next"))
    heads = scratch.keep(grouped.groupBy("g").agg(F.min("id").alias("head")), f"{name}-heads")
    tops = heads.groupBy(F.shiftright("g", GROUP_BITS).alias("t")).agg(F.min(F.struct("g", "head")).alias("x")).select("t", "x.head")
    order = Window.orderBy("t")  # one row for each group of groups
    tops = tops.select("t", F.coalesce(F.lead("head").over(order), F.first("head").over(order.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing))).alias("after"))
    after = heads.select("g", F.shiftright("g", GROUP_BITS).alias("t"), F.lead("head").over(Window.partitionBy(F.shiftright("g", GROUP_BITS)).orderBy("g")).alias("h"))
    after = after.join(tops, "t").select("g", F.coalesce("h", "after").alias("after"))
    return within.join(small(after, heads), "g").select("id", F.coalesce("next", "after").alias("next"))


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_chars, edited_sha256, fingerprint, edited_fingerprint, near_edited, near_next of each row.

    The edited text is the text whose last quarter is replaced by the beginning of the next document's. A null text
    counts as empty: its fingerprint is empty and like another empty one only. Rows of one id follow each other by a
    hash of their texts; a null id comes first. A table of one row is its own successor.
    """
    scratch = Scratch(docs.sparkSession, "syncmers")
    rows = pick(docs, id_col, text_col).select("doc_id", "text", F.coalesce("doc_id", F.lit(-(2**63))).alias("k"), F.xxhash64("text").alias("tie"))
    rows = rows.withColumn("g", F.shiftright("k", GROUP_BITS))
    # the first row of each group also stands, as a guest, after the last row of the group before
    first = scratch.keep(rows.groupBy("g").agg(F.min(F.struct("k", "tie")).alias("x")).select("g", "x.k", "x.tie"), "first")
    nexts = successors(first.select(F.col("g").alias("id")), scratch, "groups").select(F.col("id").alias("host"), F.col("next").alias("g"))
    guests = rows.join(small(first.join(nexts, "g"), first), ["g", "k", "tie"]).dropDuplicates(["host"])
    guests = guests.select("text", "k", "tie", F.col("host").alias("g"), F.lit(None).cast("long").alias("doc_id"), F.lit(1).alias("guest"))
    marked = rows.withColumn("guest", F.lit(0)).unionByName(guests)
    order = Window.partitionBy("g").orderBy("guest", "k", "tie")
    step = marked.select("doc_id", "guest", "text", F.lead("text").over(order).alias("next")).where("guest = 0").drop("guest")
    n = F.length("text")
    quarter = F.floor(n / 4).cast("int")
    step = step.withColumn("edited", F.concat(F.substring("text", F.lit(1), n - quarter), F.substring("next", F.lit(1), quarter)))
    for t in ("text", "next", "edited"):
        step = step.withColumn(f"{t}_long", has_words(t))
    by_words = {t: F.col("text_long") & F.col(f"{t}_long") for t in ("next", "edited")}
    short = lambda t: F.length(t) < 2 * SHORT
    chars = {"text": ~by_words["next"] | ~by_words["edited"] | short("text"), "next": ~by_words["next"], "edited": ~by_words["edited"] | short("edited")}
    for t in ("text", "next", "edited"):
        step = step.withColumn("_t", F.when(F.col(f"{t}_long"), F.col(t)).otherwise("")).withColumn("_c", F.when(chars[t], F.col(t)).otherwise(""))
        step = anchors(anchors(step, "_t", f"{t}_w", "words"), "_c", f"{t}_c", "chars").drop("_t", "_c")
    for t in ("next", "edited"):
        for side in ("text", t):
            step = step.withColumn(f"_{side}", F.when(by_words[t], F.col(f"{side}_w")).otherwise(F.col(f"{side}_c")))
        step = likeness(step, "_text", f"_{t}", f"near_{t}").drop("_text", f"_{t}")
    none = F.array().cast("array<struct<at:int,hash:bigint>>")
    print_of = lambda t: as_text(F.col(f"{t}_w"), F.when(short(t) | ~F.col(f"{t}_long"), F.col(f"{t}_c")).otherwise(none))
    return step.select(
        "doc_id",
        n.cast("long").alias("n_chars"),
        F.sha2("edited", 256).alias("edited_sha256"),
        print_of("text").alias("fingerprint"),
        print_of("edited").alias("edited_fingerprint"),
        "near_edited",
        "near_next",
    )
