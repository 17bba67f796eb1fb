"""Quality rules with risk-controlled thresholds, in DataFrame functions only.

Each rule rejects documents whose measure exceeds a cutoff. On labelled good documents, for
each stratum, rule and cutoff of a fixed grid, an exact binomial test asks whether the rule
rejects a share of good documents below the limit. All tests together keep the error level
by Bonferroni's correction, so with that confidence no rule of any stratum rejects more
good documents than allowed. The sharpest cutoff that passes is used; where none passes, the
rule rejects nothing.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .shared import BROADCAST_ROWS, staged

BLANKS = " \t\n\x0b\x0c\r"
SYMBOLS = "#*$%&|<>"
#: name: (measure as SQL, grid of cutoffs)
RULES = {
    "symbols": ("n_symbols / n_words", [0.01, 0.02, 0.03, 0.05, 0.08, 0.12, 0.2, 0.3, 0.5]),
    "repeated_lines": ("n_dup_lines / n_lines", [0.02, 0.05, 0.1, 0.15, 0.2, 0.3, 0.4, 0.5]),
    "repeated_words": ("n_repeat_words / n_words", [0.02, 0.05, 0.1, 0.15, 0.2, 0.25]),
    "long_words": ("word_chars / n_words", [7.0, 8.0, 9.0, 10.0, 12.0, 15.0, 20.0]),
    "short_words": ("- word_chars / n_words", [-5.0, -4.5, -4.0, -3.5, -3.0, -2.5, -2.0]),
    "upper_letters": ("n_upper / greatest(word_chars, 1)", [0.05, 0.1, 0.15, 0.2, 0.3, 0.5]),
    "digits": ("n_digits / greatest(word_chars, 1)", [0.02, 0.05, 0.1, 0.15, 0.2, 0.3]),
    "few_kinds": ("- n_kinds / n_words", [-0.5, -0.4, -0.3, -0.2, -0.15, -0.1, -0.05]),
}


def bound_once(value: Column, use) -> Column:
    """use(value), with `value` worked out once."""
    return F.transform(F.array(value), use)[0]


def _without(text: Column, signs: str) -> Column:
    return F.translate(text, signs, "")


def _repeat_words(h: Column) -> Column:
    """Positions covered by runs of 8 word hashes that occur twice or more."""

    def pairs(a: Column, gap: int, n: Column) -> Column:
        m = F.greatest(n, F.lit(0))
        return F.zip_with(F.slice(a, F.lit(1), m), F.slice(a, F.lit(1 + gap), m), lambda x, y: F.xxhash64(x, y))

    def covered(at: Column) -> Column:
        step = F.transform(at, lambda p, i: F.least(F.lit(8), F.coalesce(F.get(at, i + 1), p + 8) - p))
        return F.aggregate(step, F.lit(0).cast("long"), lambda a, x: a + x)

    def doubled(s: Column) -> Column:
        same = F.filter(s, lambda x, i: (F.get(s, i - 1)["h"] == x["h"]) | (F.get(s, i + 1)["h"] == x["h"]))
        return bound_once(F.array_sort(F.transform(F.filter(same, lambda x: x.isNotNull()), lambda x: x["i"])), covered)

    def of_runs(runs: Column) -> Column:
        many = F.size(F.array_distinct(runs)) < F.size(runs)
        return F.when(many, bound_once(F.array_sort(F.transform(runs, lambda x, i: F.struct(x.alias("h"), i.cast("long").alias("i")))), doubled)).otherwise(F.lit(0).cast("long"))

    n = F.size(h)
    two = lambda a: pairs(a, 1, n - 1)
    return F.when(n < 9, F.lit(0).cast("long")).otherwise(bound_once(two(h), lambda b: bound_once(pairs(b, 2, n - 3), lambda c: bound_once(pairs(c, 4, n - 7), of_runs))))


def measured(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", keep: tuple[str, ...] = ()) -> DataFrame:
    """Counts of every whole text, on which the rules are built; a null text has no words."""
    named = docs.select(F.col(id_col), *keep, F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("text"))
    worded = named.withColumn("words", F.filter(F.split("text", "[\\x20\\x09-\\x0D]+"), lambda w: w != ""))
    lines = F.filter(F.split("text", "\n"), lambda x: F.trim(F.translate(x, BLANKS, " ")) != "")
    hashed = worded.withColumn("hashes", F.transform("words", lambda w: F.xxhash64(w))).withColumn("lines", F.transform(lines, lambda x: F.xxhash64(x)))
    chars = F.length(_without(F.col("text"), BLANKS))
    return hashed.select(
        id_col,
        *keep,
        F.size("words").cast("long").alias("n_words"),
        chars.cast("long").alias("word_chars"),
        (F.length("text") - F.length(_without(F.col("text"), SYMBOLS))).cast("long").alias("n_symbols"),
        (F.size("lines") - F.size(F.array_distinct("lines"))).cast("long").alias("n_dup_lines"),
        _repeat_words(F.col("hashes")).alias("n_repeat_words"),
        F.size("lines").cast("long").alias("n_lines"),
        F.size(F.array_distinct("hashes")).cast("long").alias("n_kinds"),
        (F.length("text") - F.length(_without(F.col("text"), "ABCDEFGHIJKLMNOPQRSTUVWXYZ"))).cast("long").alias("n_upper"),
        (F.length("text") - F.length(_without(F.col("text"), "0123456789"))).cast("long").alias("n_digits"),
    )


def base_failed() -> Column:
    return (F.col("n_words") < 20) | (100 * F.col("n_repeat_words") > 30 * F.col("n_words"))


#: Lanczos coefficients for g = 7.
LANCZOS = (0.99999999999980993, 676.5203681218851, -1259.1392167224028, 771.32342877765313, -176.61502916214059, 12.507343278686905, -0.13857109526572012, 9.9843695780195716e-6, 1.5056327351493116e-7)


def log_factorial(n: Column) -> Column:
    total = F.lit(LANCZOS[0])
    for i, c in enumerate(LANCZOS[1:], 1):
        total = total + F.lit(c) / (n + i)
    t = n + 7.5
    return 0.5 * math.log(2 * math.pi) + (n + 0.5) * F.log(t) - t + F.log(total)


def binomial_tail(k: Column, n: Column, p: float) -> Column:
    """P(X <= k) for X ~ Bin(n, p): the point probability at k times the sum of the falling ratios below it.

    Meant for k below n * p, where the ratios fall: the sum stops after far more terms than count.
    """
    at_k = log_factorial(n) - log_factorial(k) - log_factorial(n - k) + k * math.log(p) + (n - k) * math.log(1 - p)
    terms = F.least(k, 200 + 20 * F.ceil(F.sqrt(n * p)))
    first = F.struct(F.lit(1.0).alias("term"), F.lit(1.0).alias("sum"))

    def add(state: Column, j: Column) -> Column:
        term = state["term"] * (k - j + 1) * (1 - p) / ((n - k + j) * p)
        return F.struct(term.alias("term"), (state["sum"] + term).alias("sum"))

    series = F.when(terms > 0, F.aggregate(F.sequence(F.lit(1).cast("long"), F.greatest(terms, F.lit(1)).cast("long")), first, add, lambda s: s["sum"])).otherwise(F.lit(1.0))
    return F.least(F.lit(1.0), F.exp(at_k) * series)


def cutoffs(good: DataFrame, stratum: str, limit: float, error: float) -> DataFrame:
    """(stratum, rule, cutoff): the sharpest safe cutoff of each stratum and rule, from measured good documents."""
    m = F.array(*[F.struct(F.lit(rule).alias("rule"), F.expr(measure).cast("double").alias("value"), F.array(*map(F.lit, grid)).alias("grid")) for rule, (measure, grid) in RULES.items()])
    flat = good.where("n_words > 0").select(F.col(stratum).alias("stratum"), F.explode(m).alias("m")).select("stratum", "m.rule", "m.value", F.explode("m.grid").alias("cutoff"))
    tests = flat.groupBy("stratum", "rule", "cutoff").agg(F.count("*").alias("n"), F.sum((F.col("value") > F.col("cutoff")).cast("long")).alias("k"))
    strata = max(1, good.select(stratum).distinct().count())
    each = error / (strata * sum(len(grid) for _, grid in RULES.values()))
    tried = tests.withColumn("tail", F.when(F.col("k") < F.col("n") * limit, binomial_tail(F.col("k"), F.col("n"), limit)).otherwise(F.lit(1.0)))
    return tried.where(F.col("tail") <= each).groupBy("stratum", "rule").agg(F.min("cutoff").alias("cutoff"))


def judged(docs: DataFrame, labels: DataFrame, stratum: str = "lang", limit: float = 0.005, error: float = 0.05, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per document: id, the counts of `measured`, base_failed, failed_rules, kept.

    kept: the base rules pass and no rule of the document's stratum rejects it. `limit` holds
    for each rule by itself: the rules of a stratum together may falsely reject up to as many
    times `limit` as there are rules. `labels` has
    the id and quality (1: good); good documents that pass the base rules are the holdout. A
    stratum without enough of them has no cutoffs and loses nothing to the rules. Null texts
    have no words (they fail the base); a null stratum is a stratum; repeated rows are kept
    and count as often in the holdout; empty tables give no rows, or no cutoffs. Other columns
    are ignored.
    """
    counts = staged(measured(docs.withColumn("stratum", F.col(stratum)), id_col, text_col, ("stratum",)).withColumn("base_failed", base_failed()), "quality-counts")
    good = labels.where("quality = 1").select(F.col(id_col)).distinct()
    chosen = cutoffs(counts.where("not base_failed").join(good, id_col, "left_semi"), "stratum", limit, error)
    limits = staged(chosen.groupBy("stratum").agg(F.map_from_entries(F.collect_list(F.struct("rule", "cutoff"))).alias("cuts")), "quality-cutoffs").withColumnRenamed("stratum", "of")
    side = F.broadcast(limits) if limits.count() <= BROADCAST_ROWS // 100 else limits
    failing = [F.when((F.col("n_words") > 0) & (F.expr(f"{measure.replace('/ n_words', '/ greatest(n_words, 1)').replace('/ n_lines', '/ greatest(n_lines, 1)')}") > F.col("cuts")[rule]), F.lit(rule)) for rule, (measure, _) in RULES.items()]
    joined = counts.join(side, F.col("stratum").eqNullSafe(F.col("of")), "left").withColumn("failed_rules", F.array_compact(F.array(*failing)))
    return joined.withColumn("kept", ~F.col("base_failed") & (F.size("failed_rules") == 0)).drop("cuts", "of")
