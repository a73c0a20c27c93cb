"""Quality rules: a table of thresholds compiled into one projection of built-in functions.

Every measure is an expression over the row's own text, so the plan is a scan and projections: no exchange, no user
function. Repeated three-word windows are found by sorting their hashes with their positions inside the row.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import BLANKS, column, free_prefix, words

#: Common words of the four languages of the documents.
STOP_WORDS = (
    "the of and to in a is that it for on was be with as by at are an from or not this have "
    "der die und in den von zu das mit sich des auf ist im dem nicht ein eine als auch es "
    "de la que el en y los del se las por un para con no una su al lo "
    "le et les des est dans qui pour pas sur au par du ce il sont plus ne une"
).split()

#: Fixed value of the contract.
SYMBOLS = "[#*$%&|<>]"


@dataclass(frozen=True)
class Rule:
    """Rejects a document whose measure is under ``least`` or over ``most``."""

    measure: str
    least: float | None = None
    most: float | None = None

    def fails(self) -> Column:
        value = F.col(self.measure)
        checks = ([value < F.lit(self.least)] if self.least is not None else []) + ([value > F.lit(self.most)] if self.most is not None else [])
        failed = checks[0]
        for check in checks[1:]:
            failed = failed | check
        return F.coalesce(failed, F.lit(False))


#: The default table. Measures of a text without words or lines are 0 or null; a null measure rejects nothing.
RULES = (
    Rule("mean_word_length", least=2, most=15),
    Rule("symbol_ratio", most=0.3),
    Rule("stop_word_ratio", least=0.02),
    Rule("dup_line_ratio", most=0.5),
    Rule("bullet_line_ratio", most=0.9),
    Rule("ellipsis_line_ratio", most=0.5),
)


def measures(docs: DataFrame, text_col: str = "text", name: str = "_q") -> DataFrame:
    """``docs`` with the struct column ``name`` of all measures. A null text has no words and no lines; a ratio of
    nothing is null. The share of stop words is null for texts mostly outside the Latin alphabet, for which the list
    has no words."""
    p = free_prefix([*docs.columns, name])
    text = F.coalesce(column(text_col), F.lit(""))
    own, c = list(docs.columns), lambda x: F.col(p + x)
    step = docs.withColumns({f"{p}words": words(text), f"{p}lines": F.filter(F.split(text, "\n"), lambda x: F.btrim(x, F.lit(BLANKS)) != F.lit("")), f"{p}symbols": F.regexp_count(text, F.lit(SYMBOLS)), f"{p}latin": F.octet_length(text) <= 1.5 * F.length(text)})
    gram = lambda i: F.struct(F.xxhash64(*[F.get(c("words"), i + k) for k in range(3)]).alias("h"), i.alias("i"))
    none = F.array().cast("array<struct<h:bigint,i:int>>")
    step = step.withColumn(f"{p}grams", F.when(F.size(c("words")) >= 3, F.sort_array(F.transform(F.sequence(F.lit(0), F.size(c("words")) - 3), gram))).otherwise(none))
    same = lambda x, k: (x["h"] == F.get(c("grams"), k + 1)["h"]) | (x["h"] == F.get(c("grams"), k - 1)["h"])
    step = step.withColumn(f"{p}again", F.array_sort(F.transform(F.filter(c("grams"), same), lambda x: x["i"])))
    covered = F.aggregate(F.transform(c("again"), lambda q, k: F.least(F.lit(3), F.coalesce(F.get(c("again"), k + 1) - q, F.lit(3)))), F.lit(0), lambda a, b: a + b)
    n_lines = F.size(c("lines"))
    share = lambda n, of: F.when(of > 0, n / of)
    n_words, word_chars = F.size(c("words")), F.length(F.array_join(c("words"), ""))
    stop = F.size(F.filter(c("words"), lambda w: F.lower(w).isin(*dict.fromkeys(STOP_WORDS))))
    measured = F.struct(
        n_words.cast("long").alias("n_words"),
        word_chars.cast("long").alias("word_chars"),
        c("symbols").cast("long").alias("n_symbols"),
        (n_lines - F.size(F.array_distinct(c("lines")))).cast("long").alias("n_dup_lines"),
        covered.cast("long").alias("n_repeat_words"),
        share(word_chars, n_words).alias("mean_word_length"),
        share(c("symbols"), n_words).alias("symbol_ratio"),
        F.when(c("latin"), share(stop, n_words)).alias("stop_word_ratio"),
        share(n_lines - F.size(F.array_distinct(c("lines"))), n_lines).alias("dup_line_ratio"),
        share(F.size(F.filter(c("lines"), lambda x: F.ltrim(x).rlike("^[-*•]"))), n_lines).alias("bullet_line_ratio"),
        share(F.size(F.filter(c("lines"), lambda x: F.rtrim(x).endswith("...") | F.rtrim(x).endswith("…"))), n_lines).alias("ellipsis_line_ratio"),
    )
    return step.select(*[column(x) for x in own], measured.alias(name))


def judge(docs: DataFrame, rules=RULES, least_words: int = 50, most_repeated: int = 50, text_col: str = "text", name: str = "_q") -> DataFrame:
    """``docs`` with the measures, base_failed, kept and failed_rules as the fields of struct column ``name``.

    Fails the base check: fewer than ``least_words`` words, or more than ``most_repeated`` per cent of the words in
    repeated three-word windows. A null or empty text fails. Rows are judged one by one: equal rows get equal verdicts,
    an empty table stays empty, other columns pass through, whatever their names but ``name``.
    """
    p = free_prefix([*docs.columns, name])
    step = measures(docs, text_col, f"{p}m")
    q = lambda x: F.col(f"{p}m.{x}")
    base = (q("n_words") < least_words) | (100 * q("n_repeat_words") > most_repeated * q("n_words"))
    failed = F.filter(F.array(*[F.when(_under(rule, f"{p}m").fails(), F.lit(rule.measure)) for rule in rules]) if rules else F.array().cast("array<string>"), lambda x: x.isNotNull())
    step = step.withColumns({f"{p}base": base, f"{p}failed": failed})
    base, failed = F.col(f"{p}base"), F.col(f"{p}failed")
    verdict = [base.alias("base_failed"), (~base & (F.size(failed) == 0)).alias("kept"), failed.alias("failed_rules")]
    return step.select(*[column(x) for x in docs.columns], F.struct(F.col(f"{p}m.*"), *verdict).alias(name))


def keep(docs: DataFrame, rules=RULES, text_col: str = "text", **options) -> DataFrame:
    """The rows of ``docs`` that no rule rejects, with their own columns. A null or empty text is rejected; rows of
    equal text stay or go together, whatever their ids; an empty table stays empty.

    The row number that the filter also names keeps it above the projection: moved below, it would evaluate every
    measure once for each mention, inside loops too.
    """
    p = free_prefix(docs.columns)
    judged = judge(docs, rules, text_col=text_col, name=f"{p}q", **options).withColumn(f"{p}nth", F.monotonically_increasing_id())
    return judged.where(F.col(f"{p}q.kept") & (F.col(f"{p}nth") >= 0)).select(*[column(x) for x in docs.columns])


def _under(rule: Rule, struct: str) -> Rule:
    return Rule(f"{struct}.{rule.measure}", rule.least, rule.most)
