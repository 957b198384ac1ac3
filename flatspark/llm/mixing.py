"""Mixing sources to target weights: exponential keys, whole epochs first, then a weighted sample."""

from __future__ import annotations

from math import ceil, sqrt

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from flatspark.llm.common import materialise

BLANK = "\x20\x09\x0a\x0b\x0c\x0d"
SYMBOLS = "#*$%&|<>"
#: A source's target is this many times its size at most.
MOST_EPOCHS = 3
#: Sources up to which their table (under 100 bytes each) is broadcast.
MOST_SOURCES = 50_000


def n_words(text: Column) -> Column:
    return F.size(F.array_remove(F.split(F.coalesce(text, F.lit("")), f"[{BLANK}]+"), "")).cast("long")


def quality_weight(text: Column, size: Column) -> Column:
    """Of a document, in (0, 1]: less for text full of symbols."""
    t = F.coalesce(text, F.lit(""))
    symbols = F.length(t) - F.length(F.translate(t, SYMBOLS, ""))
    return (10 + size) / (10 + size + 5 * symbols)


def exponential_key(doc_id: Column, weight: Column, seed: int) -> Column:
    """-ln(u) / weight with u in (0, 1) from an MD5 of the seed and id: the k smallest keys are a
    weighted sample without replacement. Nothing depends on partitions, so that reruns agree."""
    h = F.conv(F.substring(F.md5(F.concat(F.lit(f"{seed}:"), F.coalesce(doc_id.cast("string"), F.lit("")))), 1, 13), 16, 10).cast("double")
    return -F.log((h + 0.5) / float(1 << 52)) / weight


def source_targets(sizes: DataFrame) -> DataFrame:
    """From (source, source_size) to those and target: sources by code point, null last, weigh 1,
    2, 3, repeating, and share all words; targets stop at MOST_EPOCHS times the size, and the excess
    is shared by weight until none is above.

    Closed form: with the sources sorted by cap / weight, those that stop are a prefix; it ends
    where the next ratio is no smaller than what is left per weight. There is a row per source here.
    """
    everything = W.rowsBetween(W.unboundedPreceding, W.unboundedFollowing)
    order = W.orderBy(F.col("source").isNull(), F.col("source"))
    df = sizes.withColumns({"weight": (F.pmod(F.row_number().over(order) - 1, F.lit(3)) + 1).cast("double"), "cap": (MOST_EPOCHS * F.col("source_size")).cast("double")})
    ratio = W.orderBy(F.col("cap") / F.col("weight"), F.col("source").isNull(), F.col("source"))
    before = ratio.rowsBetween(W.unboundedPreceding, -1)
    zero = F.lit(0.0)
    df = df.withColumns({"all_words": F.sum(F.col("source_size").cast("double")).over(everything), "all_weight": F.sum("weight").over(everything), "caps": F.coalesce(F.sum("cap").over(before), zero), "capped": F.coalesce(F.sum("weight").over(before), zero)})
    df = df.withColumn("level", (F.col("all_words") - F.col("caps")) / (F.col("all_weight") - F.col("capped")))
    ends = F.col("cap") / F.col("weight") >= F.col("level")
    df = df.withColumn("share", F.first(F.when(ends, F.col("level")), ignorenulls=True).over(ratio.rowsBetween(W.unboundedPreceding, W.unboundedFollowing)))
    target = F.when(F.col("cap") / F.col("weight") < F.col("share"), F.col("cap")).otherwise(F.col("weight") * F.col("share"))
    return df.select("source", "source_size", target.alias("target"))


def _keyed(docs: DataFrame, seed: int, text_col: str, id_col: str, source_col: str, extra: list[Column]) -> DataFrame:
    size = n_words(F.col(text_col))
    df = docs.select(*extra, F.col(id_col).alias("__id"), F.col(source_col).cast("string").alias("__source"), size.alias("__size"), F.xxhash64(F.coalesce(F.col(text_col), F.lit(""))).alias("__h"), F.col(text_col).alias("__t"))
    return df.withColumn("__key", exponential_key(F.col("__id"), quality_weight(F.col("__t"), F.col("__size")), seed)).drop("__t")


def _plan(keyed: DataFrame) -> DataFrame:
    """One row per source: source_size, target, epochs, and where the fractional selection ends: the
    bucket of keys `__b`, and the last key taken in it (`__cut`).

    No source is sorted as a whole. Keys fall into buckets (about the root of the rows each), whose
    sizes are prefix-summed; only the bucket in which the budget ends is sorted, so that a source
    that holds a third of all rows is no larger task than others.
    """
    sized = keyed.groupBy("__source", "__bucket").agg(F.sum("__size").alias("n"))
    totals = sized.groupBy(F.col("__source").alias("source")).agg(F.sum("n").alias("source_size"))
    goal = source_targets(totals)
    goal = goal.withColumn("epochs", F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(0).cast("int"))
    goal = materialise(goal.withColumn("budget", F.col("target") - F.col("epochs") * F.col("source_size")), "targets")
    run = W.partitionBy("__source").orderBy("__bucket").rowsBetween(W.unboundedPreceding, 0)
    spent = sized.withColumn("upto", F.sum("n").over(run))
    last = spent.join(goal, F.col("__source").eqNullSafe(F.col("source"))).where("upto - n <= budget and budget < upto")
    last = last.groupBy("source").agg(F.min(F.struct("__bucket", (F.col("upto") - F.col("n")).alias("before"), "budget")).alias("e")).select(F.col("source").alias("s"), F.col("e.__bucket").alias("__b"), "e.before", "e.budget")
    edge = keyed.join(_small(last), F.col("__source").eqNullSafe(F.col("s")) & (F.col("__bucket") == F.col("__b")))
    order = W.partitionBy("__source").orderBy("__key", "__id", "__h").rowsBetween(W.unboundedPreceding, 0)
    edge = edge.withColumn("upto", F.col("before") + F.sum("__size").over(order)).where(2 * F.col("upto") - F.col("__size") <= 2 * F.col("budget"))
    cut = edge.groupBy(F.col("__source").alias("c")).agg(F.max(F.struct("__key", F.coalesce("__id", F.lit(-(1 << 63)).cast("long")).alias("__id"), "__h")).alias("__cut"))
    plan = goal.join(last.select("s", "__b"), F.col("source").eqNullSafe(F.col("s")), "left").join(cut, F.col("source").eqNullSafe(F.col("c")), "left")
    return materialise(plan.select("source", "source_size", "target", "epochs", "__b", "__cut"), "mix")


def _small(per_source: DataFrame) -> DataFrame:
    """Marks a table with a row per source for broadcast, after counting them; more are joined by key."""
    per_source = materialise(per_source, "sources")
    return F.broadcast(per_source) if per_source.count() <= MOST_SOURCES else per_source


def mix(docs: DataFrame, seed: int = 20, text_col: str = "text", id_col: str = "doc_id", source_col: str = "source", columns: list[str] | None = None) -> DataFrame:
    """Each row of docs with size (words), source_size, target, copies (times it is taken) and taken
    (copies * size); with `columns`, those of docs come first, else doc_id and source.

    Every document is taken for each whole epoch; then documents are taken in key order while that
    brings the source nearer to its target, so that it ends within half a document of it. Null text
    has size 0; a null source is one of its own, last; ties of keys go by id (null first), then by
    the text's hash, and rows equal in all of these are taken alike; an empty table gives none. An
    added column whose name docs has already is prefixed with mix_.
    """
    keep = [F.col(c) for c in columns] if columns is not None else [F.col(id_col).alias("doc_id"), F.col(source_col).alias("source")]
    numbers = materialise(_keyed(docs, seed, text_col, id_col, source_col, []), "keys")
    buckets = max(1, ceil(sqrt(numbers.count())))
    bucket = F.floor((1 - F.exp(-F.col("__key"))) * buckets).cast("long")
    plan = _plan(numbers.withColumn("__bucket", bucket))
    if columns is None:  # the text isn't needed again
        rows = numbers.select(F.col("__id").alias("doc_id"), F.col("__source").alias("source"), "*")
        keep = [F.col("doc_id"), F.col("r.source")]
    else:
        rows = _keyed(docs, seed, text_col, id_col, source_col, keep)
        keep = [F.col(f"r.`{c}`") for c in columns]
    plan = F.broadcast(plan) if plan.count() <= MOST_SOURCES else plan
    both = rows.withColumn("__bucket", bucket).alias("r").join(plan.alias("p"), F.col("r.__source").eqNullSafe(F.col("p.source")))
    here = F.struct("__key", F.coalesce("__id", F.lit(-(1 << 63)).cast("long")).alias("__id"), "__h")
    more = (F.col("__bucket") < F.col("__b")) | ((F.col("__bucket") == F.col("__b")) & F.coalesce(here <= F.col("__cut"), F.lit(False)))
    copies = F.col("p.epochs") + F.when(F.coalesce(more, F.lit(False)), 1).otherwise(0)
    added = {"size": F.col("__size"), "source_size": F.col("p.source_size"), "target": F.col("p.target"), "copies": copies, "taken": (copies * F.col("__size")).cast("long")}
    return both.select(*keep, *[c.alias(f"mix_{n}" if n in (columns or ()) else n) for n, c in added.items()])

