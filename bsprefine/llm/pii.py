"""Personal data: fixed shapes, and bootstrapped contextual extraction for identifiers of other shapes.

Base spans come from regular expressions of Java's engine, written so that they never scan a run of characters twice
and never recurse: possessive quantifiers, and a start only where a run starts or the last match ended. Positions follow
from the lengths of the pieces between the matches.

Bootstrapping: the words before a base span are a lexical pattern. Patterns and the digit- or at-bearing tokens that
they precede form a bipartite graph. Starting from the base spans' tokens as seeds, a pattern's confidence for a kind is
the share of its tokens' scores for that kind, and a token's score is the probability that one of its patterns is
right. After a few rounds, tokens of high score that no base span covers are added as spans of that kind.

Built-in functions only; the rounds run on the graph, which holds tokens and contexts, not texts.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import BLANKS, Scratch, column, fields, pick, small, whole_row, words

#: The base shapes, in the order in which spans are listed. Each matches what the contract's expression
#: matches, leftmost and non-overlapping; a card needs 13 digits at least, so shorter runs aren't matched at all.
KINDS = {
    "email": r"(?:(?<![A-Za-z0-9._%+-])|\G)[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?:(?<![0-9])|\G)[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++",
    "card": r"(?:(?<![0-9])|\G)[0-9](?:[\x20-]?+[0-9]){12,}+",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}
#: A token that may be an identifier of another shape.
TOKEN = r"(?<![^\x20\x09-\x0D])[^\x20\x09-\x0D]*[0-9@][^\x20\x09-\x0D]*+"

SPAN = "array<struct<kind:string,start:int,end:int,value:string>>"


def _luhn(digits: Column) -> Column:
    n = F.length(digits)

    def add(total, i):
        d = F.substring(digits, n - i + 1, F.lit(1)).cast("int")
        twice = F.when(d > 4, 2 * d - 9).otherwise(2 * d)
        return total + F.when(i % 2 == 0, twice).otherwise(d)

    return F.aggregate(F.sequence(F.lit(1), n), F.lit(0), add) % 10 == 0


def _valid(kind: str, value: Column) -> Column:
    digits = F.translate(value, " -().+", "")
    if kind == "ip":
        return F.forall(F.split(value, r"\."), lambda p: (F.length(F.ltrim(p, F.lit("0"))) <= 3) & (F.coalesce(F.ltrim(p, F.lit("0")).try_cast("int"), F.lit(0)) <= 255))
    if kind == "card":
        return F.length(digits).between(13, 19) & F.when(F.length(digits).between(13, 19), _luhn(digits)).otherwise(False)
    if kind == "phone":
        return F.length(digits).between(9, 15)
    return F.lit(True)


def _checker(kind: str):
    return lambda s: _valid(kind, s["value"])


def _span(found: str, sums: str, gaps: str, kind: str):
    """Span i (from 0) of the matches in column ``found``, between the pieces in column ``gaps``. ``sums``: blocks of
    lengths of gaps with their matches, and the sum before each, so that no span adds up all those before it."""
    blocks, before, size = (F.col(f"{sums}.{x}") for x in ("blocks", "before", "size"))

    def span(i):
        block = F.floor(i / size).cast("int")
        start = F.get(before, block) + F.aggregate(F.slice(F.get(blocks, block), F.lit(1), i - block * size), F.lit(0), lambda a, x: a + x) + F.length(F.get(gaps, i))
        return F.struct(F.lit(kind).alias("kind"), start.alias("start"), (start + F.length(F.get(found, i))).alias("end"), F.get(found, i).alias("value"))

    return span


def _with_sums(step: DataFrame) -> DataFrame:
    """Columns ``_b_kind`` for ``_span``: lengths in blocks of about the square root of their number, and sums. Each
    stage is a column of its own, which the next one names twice, so that it isn't evaluated inside a loop."""
    m, g = (lambda k: F.col(f"_m_{k}")), (lambda k: F.col(f"_g_{k}"))
    length = lambda k: F.transform(m(k), lambda x, i: F.length(x) + F.length(F.get(g(k), i)))
    step = step.withColumns({f"_l_{k}": length(k) for k in KINDS})
    size = lambda k: F.greatest(F.lit(1), F.ceil(F.sqrt(F.size(f"_l_{k}"))).cast("int"))
    each = lambda k: F.sequence(F.lit(0), F.greatest(F.lit(1), F.ceil(F.size(f"_l_{k}") / size(k)).cast("int")) - 1)
    blocks = lambda k: F.transform(each(k), lambda b: F.slice(f"_l_{k}", b * size(k) + 1, size(k)))
    step = step.withColumns({f"_k_{k}": F.struct(blocks(k).alias("blocks"), size(k).alias("size")) for k in KINDS})
    total = lambda part: F.aggregate(part, F.lit(0), lambda a, x: a + x)
    sums = lambda k: F.transform(F.col(f"_k_{k}.blocks"), total)
    before = lambda k: F.transform(F.col(f"_k_{k}.blocks"), lambda _, b: total(F.slice(sums(k), F.lit(1), b)))
    return step.withColumns({f"_b_{k}": F.struct(F.col(f"_k_{k}.blocks"), before(k).alias("before"), F.col(f"_k_{k}.size")) for k in KINDS})


def base_spans(docs: DataFrame, name: str = "_base") -> DataFrame:
    """``docs`` (with a column text, not null) and its base spans, by kind as listed, then start."""
    none = F.array().cast("array<string>")
    # what any match holds, looked for before the expression
    hint = {"email": F.contains("text", F.lit("@")), "phone": F.contains("text", F.lit("+")), "ip": F.contains("text", F.lit(".")), "card": F.lit(True)}
    own = list(docs.columns)
    step = docs.withColumns({f"_m_{k}": F.when(hint[k], F.regexp_extract_all("text", F.lit(p), F.lit(0))).otherwise(none) for k, p in KINDS.items()})
    step = step.withColumns({f"_g_{k}": F.when(F.size(f"_m_{k}") > 0, F.split("text", p, -1)).otherwise(none) for k, p in KINDS.items()})
    step = _with_sums(step)
    places = lambda k: F.when(F.size(f"_m_{k}") > 0, F.transform(F.sequence(F.lit(0), F.size(f"_m_{k}") - 1), _span(f"_m_{k}", f"_b_{k}", f"_g_{k}", k))).otherwise(F.array().cast(SPAN))
    step = step.withColumns({f"_s_{k}": F.filter(places(k), _checker(k)) for k in KINDS})
    return step.select(*own, F.concat(*[F.col(f"_s_{k}") for k in KINDS]).alias(name))


def occurrences(docs: DataFrame) -> DataFrame:
    """Tokens that may be identifiers: k1, k2, start, end, value, context (the two words before), kind (of a base span
    that it overlaps, or null). docs: k1, k2, text, _base."""
    step = docs.select("k1", "k2", "text", "_base").withColumn("_found", F.regexp_extract_all("text", F.lit(TOKEN), F.lit(0))).where(F.size("_found") > 0)
    step = step.withColumn("_gaps", F.split("text", TOKEN, -1)).withColumn("_row", F.monotonically_increasing_id())
    before = lambda gap: F.array_join(F.slice(words(F.lower(F.concat(F.lit("^ ^ "), gap))), -2, 2), " ")
    token = lambda i: F.struct(F.length(F.get("_gaps", i)).alias("gap"), before(F.get("_gaps", i)).alias("context"), F.get("_found", i).alias("value"))
    step = step.select("k1", "k2", "_base", "_row", F.posexplode(F.transform(F.sequence(F.lit(0), F.size("_found") - 1), token)).alias("_i", "_t"))
    # running sums of lengths: a text may hold any number of tokens
    so_far = Window.partitionBy("_row").orderBy("_i")
    end = F.sum(F.col("_t.gap") + F.length("_t.value")).over(so_far.rowsBetween(Window.unboundedPreceding, 0)).cast("int")
    step = step.select("k1", "k2", "_base", F.col("_t.context").alias("context"), F.col("_t.value").alias("raw"), end.alias("raw_end"))
    # signs around the token aren't part of it
    head = F.length("raw") - F.length(F.regexp_replace("raw", r"^[^\p{L}\p{N}+]+", ""))
    tail = F.length("raw") - F.length(F.regexp_replace("raw", r"[^\p{L}\p{N}]+$", ""))
    step = step.select("k1", "k2", "_base", "context", (F.col("raw_end") - F.length("raw") + head).alias("start"), (F.col("raw_end") - tail).alias("end"), "raw", head.alias("head"))
    step = step.where("end > start").withColumn("value", F.expr("substring(raw, head + 1, end - start)"))
    over = F.filter("_base", lambda b: (b["start"] < F.col("end")) & (b["end"] > F.col("start")))
    return step.select("k1", "k2", "start", "end", "value", "context", F.get(over, F.lit(0))["kind"].alias("kind"))


def bootstrap(seen: DataFrame, scratch: Scratch, rounds: int = 3, support: int = 3, confidence: float = 0.8) -> DataFrame:
    """(value, kind, score) of tokens with a score of at least ``confidence``. A pattern counts with ``support``
    different tokens of its kind at least. A round reads the graph twice; nothing is collected."""
    edges = scratch.keep(seen.select("context", "value").distinct(), "edges")
    of_context = edges.groupBy("context").agg(F.count("*").alias("n"))
    seeds = scratch.keep(seen.where("kind is not null").select("value", "kind").distinct().withColumn("score", F.lit(1.0)), "seeds")
    scores = seeds
    for turn in range(rounds):
        mass = edges.join(scores, "value").groupBy("context", "kind").agg(F.sum("score").alias("mass"), F.count_if(F.col("score") >= confidence).alias("sure"))
        patterns = mass.where(F.col("sure") >= support).join(of_context, "context").select("context", "kind", F.least(F.col("mass") / (F.col("n") + 1), F.lit(0.999999)).alias("conf"))
        found = edges.join(patterns.where("conf > 0.2"), "context").groupBy("value", "kind").agg((1 - F.exp(F.sum(F.log(1 - F.col("conf"))))).alias("score"))
        scores = scratch.keep(seeds.unionByName(found).groupBy("value", "kind").agg(F.max("score").alias("score")), f"scores-{turn}")
    return scores.where(F.col("score") >= confidence)


def _search(keyed: DataFrame, carried: str, scratch: Scratch, rounds: int, support: int, confidence: float) -> DataFrame:
    """k1, k2, the carried column, base, spans of each row of ``keyed`` (k1, k2, text, the carried column)."""
    with_base = base_spans(keyed)
    seen_of = occurrences(with_base)
    base = scratch.keep(with_base.select("k1", "k2", carried, "_base"), "base")
    seen = scratch.keep(seen_of, "seen")
    scores = bootstrap(seen, scratch, rounds, support, confidence)
    best = scores.groupBy("value").agg(F.max(F.struct("score", "kind")).alias("best")).select("value", F.col("best.kind").alias("_kind"))
    fresh = seen.where("kind is null").drop("kind").join(best, "value")
    added = fresh.groupBy("k1", "k2").agg(F.collect_set(F.struct(F.col("_kind").alias("kind"), "start", "end", "value")).alias("_added"))
    added = scratch.keep(added, "added")
    order = F.array(*map(F.lit, KINDS))
    ranked = lambda s: F.struct(F.array_position(order, s["kind"]).alias("k"), s["start"].alias("start"), s["end"].alias("end"), s["kind"].alias("kind"), s["value"].alias("value"))
    merged = F.when(F.col("_added").isNull(), F.col("_base")).otherwise(F.transform(F.array_sort(F.transform(F.concat("_base", "_added"), ranked)), lambda s: F.struct(s["kind"].alias("kind"), s["start"].alias("start"), s["end"].alias("end"), s["value"].alias("value"))))
    return base.join(small(added, added), ["k1", "k2"], "left").select("k1", "k2", carried, F.col("_base").alias("base"), merged.alias("spans"))


def find(docs: DataFrame, rounds: int = 3, support: int = 3, confidence: float = 0.8, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """k1, k2, doc_id, base (spans), spans (base and added ones, by kind as listed, then start) of each row.

    A null or empty text has no spans. k1 (the id) and k2 (a hash of the text) name the row; equal rows get equal
    spans. Added spans never overlap a base span. An empty table gives no rows.
    """
    keyed = pick(docs, id_col, text_col).select(F.coalesce("doc_id", F.lit(-(2**63))).alias("k1"), F.xxhash64("text").alias("k2"), "doc_id", "text")
    return _search(keyed, "doc_id", Scratch(docs.sparkSession, "pii"), rounds, support, confidence)


def listed(spans: Column) -> Column:
    """kind:start:end of each span, comma-joined."""
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")


def redact(docs: DataFrame, rounds: int = 3, support: int = 3, confidence: float = 0.8, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``docs`` with each span replaced by its kind in brackets; of overlapping spans the first from the left goes.

    All rows and columns stay; a null text stays null. Rows of one id, or without one, are told apart by their texts;
    equal rows change alike. An empty table stays empty.
    """
    text = F.coalesce(column(text_col), F.lit(""))
    keyed = docs.select(whole_row(docs).alias("row"), F.coalesce(column(id_col).try_cast("long"), F.lit(-(2**63))).alias("k1"), F.xxhash64(text).alias("k2"), text.alias("text"))
    found = _search(keyed, "row", Scratch(docs.sparkSession, "pii"), rounds, support, confidence)
    by_start = F.array_sort(F.transform("spans", lambda s: F.struct(s["start"].alias("start"), s["end"].alias("end"), s["kind"].alias("kind"))))
    found = found.select("row", by_start.alias("spans"))
    whole = F.col("row").getField(text_col)
    begin = F.struct(F.lit(0).alias("at"), F.lit("").alias("out"))
    step = lambda a, s: F.when(s["start"] < a["at"], a).otherwise(F.struct(s["end"].alias("at"), F.concat(a["out"], F.substring(whole, a["at"] + 1, s["start"] - a["at"]), F.lit("["), F.upper(s["kind"]), F.lit("]")).alias("out")))
    rebuilt = F.aggregate("spans", begin, step, lambda a: F.concat(a["out"], F.substring(whole, a["at"] + 1, F.length(whole))))
    return found.select(*fields("row", docs.columns, **{text_col: F.when(F.size("spans") == 0, whole).otherwise(rebuilt)}))
