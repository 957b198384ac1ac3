"""Accuracy measures: how output clusters (oc) match input clusters (ic). Lower is better."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def confusion(assigned: DataFrame, truth: str = "truth", cluster: str = "cluster") -> DataFrame:
    """(oc, ic, cnt)."""
    return assigned.groupBy(F.col(cluster).cast("int").alias("oc"), F.col(truth).cast("int").alias("ic")).agg(F.count(F.lit(1)).alias("cnt"))


def confusion_wide(conf: DataFrame, classes: list[int]) -> DataFrame:
    """A row per output cluster and one of totals (oc null)."""
    cells = [F.coalesce(F.sum(F.when(F.col("ic") == c, F.col("cnt"))), F.lit(0)).cast("long").alias(f"ic_{c}") for c in classes]
    return conf.rollup("oc").agg(*cells, F.sum("cnt").cast("long").alias("total"))


def dominant(conf: DataFrame, by: list[str] = ()) -> DataFrame:
    """(oc, chi): the input cluster with most points of each output cluster, ties to the smallest. `by`:
    columns that tell apart several results, here and below."""
    best = W.partitionBy(*by, "oc").orderBy(F.desc("cnt"), "ic")
    return conf.where("cnt > 0").withColumn("r", F.row_number().over(best)).where("r = 1").select(*by, "oc", F.col("ic").alias("chi"))


def mismatch(conf: DataFrame, by: list[str] = ()) -> DataFrame:
    """The share of points that aren't in the dominant input cluster of their output cluster."""
    joined = conf.join(dominant(conf, by), [*by, "oc"])
    return joined.groupBy(*by).agg((F.sum(F.when(F.col("ic") != F.col("chi"), F.col("cnt")).otherwise(0)) / F.sum("cnt")).alias("mismatch"))


def mismatch_norm(conf: DataFrame, sizes: DataFrame | None = None, by: list[str] = ()) -> DataFrame:
    """The mean over input clusters of the share of each that lies in output clusters dominated by
    another. It doesn't punish an input cluster that is spread over several output clusters of its own."""
    sizes = sizes if sizes is not None else conf.groupBy(*by, "ic").agg(F.sum("cnt").alias("size"))
    wrong = conf.join(dominant(conf, by), [*by, "oc"]).where("ic <> chi").groupBy(*by, "ic").agg(F.sum("cnt").alias("wrong"))
    both = sizes.join(wrong, [*by, "ic"], "left")
    return both.groupBy(*by).agg(F.avg(F.coalesce("wrong", F.lit(0)) / F.col("size")).alias("mismatch_norm"))


def missed(conf: DataFrame) -> DataFrame:
    """Input clusters that dominate no output cluster."""
    return conf.select("ic").distinct().join(dominant(conf), F.col("ic") == F.col("chi"), "left_anti")


def dim_match(conf: DataFrame, found: DataFrame, true: DataFrame, by: list[str] = ()) -> DataFrame:
    """(oc, chi, q, true_q, ok) from found (oc, q) and true (ic, true_q)."""
    both = dominant(conf, by).join(found, [*by, "oc"]).join(true, F.col("chi") == F.col("ic"))
    return both.select(*by, "oc", "chi", "q", "true_q", (F.col("q") == F.col("true_q")).alias("ok"))


def scores(labels, truth) -> tuple[float, float]:
    """(mismatch, normalized mismatch) of two label arrays on the driver."""
    import numpy as np

    labels, truth = np.asarray(labels), np.asarray(truth)
    wrong = np.zeros(len(truth), bool)
    for c in np.unique(labels):
        mine = labels == c
        ic, n = np.unique(truth[mine], return_counts=True)
        wrong |= mine & (truth != ic[n.argmax()])
    return float(wrong.mean()), float(np.mean([wrong[truth == i].mean() for i in np.unique(truth)]))
