"""Quality rules with risk-controlled cutoffs, as DataFrame operations only."""

from __future__ import annotations

from dataclasses import dataclass
from math import lgamma, log, pi

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from flatspark.llm.common import materialise, rowkey

BLANK = "\x20\x09\x0a\x0b\x0c\x0d"
#: Fixed characters.
SYMBOLS = "#*$%&|<>"
WINDOW = 5


@dataclass(frozen=True)
class Rule:
    """Rejects a document whose measure (SQL over the columns of measures()) exceeds a cutoff."""

    name: str
    measure: str
    cutoffs: tuple[float, ...]


SHARES = (0.01, 0.02, 0.03, 0.05, 0.08, 0.12, 0.18, 0.25, 0.35, 0.5)
RULES = (
    Rule("symbols", "n_symbols / greatest(word_chars, 1)", SHARES),
    Rule("dup_lines", "n_dup_lines / greatest(n_lines, 1)", SHARES),
    Rule("repeats", "n_repeat_words / greatest(n_words, 1)", SHARES),
    Rule("word_length", "word_chars / greatest(n_words, 1)", (6.0, 7.0, 8.0, 9.0, 10.0, 12.0, 15.0, 20.0, 30.0, 50.0)),
)


def measures(docs: DataFrame, keep: list[Column], text_col: str = "text", window: int = WINDOW) -> DataFrame:
    """Each row's columns `keep` and the counts of its whole text, without shuffle.

    n_repeat_words: a text's windows are hashed (64 bits); where they aren't all different, they
    are sorted with their places, and equal neighbours give the places that are covered. A text of
    n words takes n log n steps at most.
    """
    t = F.col("__t")
    df = docs.select(*keep, F.coalesce(F.col(text_col), F.lit("")).alias("__t"))
    lines = F.filter(F.split(t, "\n"), lambda x: F.length(F.translate(x, BLANK, "")) > 0)
    df = df.select(
        "*",
        F.array_remove(F.split(t, f"[{BLANK}]+"), "").alias("__w"),
        lines.alias("__l"),
        F.length(F.translate(t, BLANK, "")).cast("long").alias("word_chars"),
        (F.length(t) - F.length(F.translate(t, SYMBOLS, ""))).cast("long").alias("n_symbols"),
    ).drop("__t")
    w = F.col("__w")
    hashes = F.when(F.size(w) >= window, F.transform(F.sequence(F.lit(0), F.size(w) - window), lambda i: F.xxhash64(*[F.get(w, i + k) for k in range(window)]))).otherwise(F.array().cast("array<bigint>"))
    df = df.select("*", F.size(w).cast("long").alias("n_words"), F.size("__l").cast("long").alias("n_lines"), (F.size("__l") - F.size(F.array_distinct("__l"))).cast("long").alias("n_dup_lines"), hashes.alias("__h")).drop("__w", "__l")
    placed = F.when(F.size(F.array_distinct("__h")) < F.size("__h"), F.array_sort(F.transform("__h", lambda h, i: F.struct(h.alias("h"), i.alias("i")))))
    df = df.select("*", placed.alias("__s")).drop("__h")
    s = F.col("__s")
    again = F.transform(s, lambda x, j: F.when((F.get(s, j - 1)["h"] == x["h"]) | (F.get(s, j + 1)["h"] == x["h"]), x["i"]))
    df = df.select("*", F.sort_array(F.filter(again, lambda i: i.isNotNull())).alias("__p")).drop("__s")
    start = F.struct(F.lit(-window).alias("at"), F.lit(0).cast("long").alias("n"))
    covered = F.aggregate("__p", start, lambda a, p: F.struct(p.alias("at"), (a["n"] + F.least(F.lit(window), p - a["at"])).alias("n")), lambda a: a["n"])
    return df.select("*", F.coalesce(covered, F.lit(0).cast("long")).alias("n_repeat_words")).drop("__p")


def log_factorial(n: Column) -> Column:
    """ln n!: a table below 20, else Stirling's series."""
    x = n.cast("double")
    series = x * F.log(x) - x + 0.5 * F.log(2 * pi * x) + 1 / (12 * x) - 1 / (360 * x * x * x)
    small = F.array(*[F.lit(lgamma(i + 1)) for i in range(20)])
    return F.when(n < 20, F.get(small, n.cast("int"))).otherwise(series)


def binomial_tail(n: Column, k: Column, p: float) -> Column:
    """P(Bin(n, p) <= k) for k < n*p (else 1): the terms are summed from k downwards, where each is
    smaller than the one before. Twelve standard deviations below the mean nothing is left that a
    double could hold, so that about sqrt(n) steps are exact for any n; the rest is added as a geometric
    series that bounds it from above."""
    spread = F.ceil(12 * F.sqrt(n * (p * (1 - p)))) + 50
    first = F.exp(log_factorial(n) - log_factorial(k) - log_factorial(n - k) + k * log(p) + (n - k) * log(1 - p))
    zero = F.struct(first.alias("term"), first.alias("sum"), k.cast("double").alias("i"))
    ratio = lambda a: a["i"] * ((1 - p) / p) / (n - a["i"] + 1)
    done = F.aggregate(
        F.sequence(F.lit(1), F.greatest(F.lit(1), F.least(k, spread)).cast("int")),
        zero,
        lambda a, _: F.struct((a["term"] * ratio(a)).alias("term"), (a["sum"] + a["term"] * ratio(a)).alias("sum"), F.greatest(F.lit(0.0), a["i"] - 1).alias("i")),
        lambda a: a["sum"] + F.when(a["i"] > 0, a["term"] * ratio(a) / (1 - ratio(a))).otherwise(0.0),
    )
    return F.when((n > 0) & (k < n * p), F.least(F.lit(1.0), done)).otherwise(1.0)


def controlled_cutoffs(measured: DataFrame, labels: DataFrame, rules: tuple[Rule, ...] = RULES, risk: float = 0.05, delta: float = 0.05, stratum: str = "stratum") -> DataFrame:
    """(stratum, rule, cutoff, n_good, n_rejected): for each stratum and rule the lowest cutoff that
    is certified to reject few good documents; rules without one are missing.

    With n labelled good documents of a stratum (quality = 1), k of them over a cutoff, "more than
    risk / rules of the good ones are rejected" is refuted if P(Bin(n, risk / rules) <= k) is at
    most delta / (strata * rules * cutoffs). By the union bound, all chosen cutoffs together reject
    over `risk` of a stratum's good documents with probability delta at most.
    """
    # a document with several labels counts once, and as good only if all say so
    good = labels.where(F.col("doc_id").isNotNull()).groupBy("doc_id").agg(F.min("quality").alias("quality")).where("quality = 1").select("doc_id")
    held = measured.join(good, "doc_id", "left_semi")
    over = [F.sum(F.when(F.expr(r.measure) > c, 1).otherwise(0)).alias(f"{r.name}_{i}") for r in rules for i, c in enumerate(r.cutoffs)]
    sums = held.groupBy(stratum).agg(F.count(F.lit(1)).alias("n_good"), *over)
    cells = F.array(*[F.struct(F.lit(r.name).alias("rule"), F.lit(c).alias("cutoff"), F.col(f"{r.name}_{i}").alias("n_rejected")) for r in rules for i, c in enumerate(r.cutoffs)])
    rows = sums.select(stratum, "n_good", F.explode(cells).alias("c")).select(stratum, "n_good", "c.*")
    tests = sums.agg((F.greatest(F.count(F.lit(1)), F.lit(1)) * sum(len(r.cutoffs) for r in rules)).alias("tests"))
    p = binomial_tail(F.col("n_good"), F.col("n_rejected"), risk / len(rules))
    sure = rows.crossJoin(F.broadcast(tests)).where(p <= delta / F.col("tests"))  # tests: one row
    best = F.min_by(F.struct("cutoff", "n_good", "n_rejected"), "cutoff").alias("b")
    return sure.groupBy(stratum, "rule").agg(best).select(stratum, "rule", "b.*")


def judge(docs: DataFrame, labels: DataFrame, stratum: Column | None = None, rules: tuple[Rule, ...] = RULES, risk: float = 0.05, delta: float = 0.05, text_col: str = "text", id_col: str = "doc_id") -> DataFrame:
    """One row per row of docs: doc_id, row (a hash of the text), the counts, base_failed, the
    violated rules and kept.

    The strata are the languages by default; a null stratum is one of its own. A stratum with too
    few labels has no cutoffs, and only the base rules apply there. Null text has no words and fails
    the base rules; rows with equal or null ids keep a row each, and null ids have no labels.
    """
    keep = [F.col(id_col).alias("doc_id"), rowkey(text_col=text_col).alias("row"), _stratum(stratum).alias("stratum")]
    measured = materialise(measures(docs, keep, text_col), "measures")
    return _verdict(measured, controlled_cutoffs(measured, labels, rules, risk, delta), rules)


def _stratum(given: Column | None) -> Column:
    return F.coalesce((given if given is not None else F.col("lang")).cast("string"), F.lit(""))


def _verdict(measured: DataFrame, cutoffs: DataFrame, rules: tuple[Rule, ...]) -> DataFrame:
    """Adds base_failed, violated and kept."""
    limits = cutoffs.groupBy("stratum").agg(*[F.max(F.when(F.col("rule") == r.name, F.col("cutoff"))).alias(f"limit_{r.name}") for r in rules])
    # a row per stratum, written so that its size is known: Spark broadcasts it where it is small
    out = measured.join(materialise(limits, "limits"), "stratum", "left")
    broken = F.filter(F.array(*[F.when(F.expr(r.measure) > F.col(f"limit_{r.name}"), F.lit(r.name)) for r in rules]), lambda x: x.isNotNull())
    failed = (F.col("n_words") < 10) | (100 * F.col("n_repeat_words") > 20 * F.col("n_words"))
    out = out.withColumns({"base_failed": failed, "violated": broken})
    return out.withColumn("kept", ~F.col("base_failed") & (F.size("violated") == 0))


def keep_good(docs: DataFrame, labels: DataFrame, stratum: Column | None = None, rules: tuple[Rule, ...] = RULES, risk: float = 0.05, delta: float = 0.05, text_col: str = "text", id_col: str = "doc_id") -> DataFrame:
    """The rows of docs that judge() keeps, with their columns. Texts are measured twice, once for
    the cutoffs and once beside the text, so that no text is shuffled. The row numbers keep Spark from
    moving the filter below the measures, where each condition would compute them anew."""
    keep = [F.col(id_col).alias("doc_id"), _stratum(stratum).alias("stratum")]
    measured = materialise(measures(docs, keep, text_col), "measures")
    cutoffs = controlled_cutoffs(measured, labels, rules, risk, delta)
    whole = F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("__doc")
    again = measures(docs, [whole, _stratum(stratum).alias("stratum")], text_col).withColumn("__at", F.monotonically_increasing_id())
    return _verdict(again, cutoffs, rules).where("kept AND __at >= 0").select("__doc.*")
