"""Error curves and dimension rules on tables (cluster, q, sse): for many clusters at once, in SQL
operators; flatspark.dimension has the same rules for one curve on the driver."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def by_q():
    return W.partitionBy("cluster").orderBy("q")


def curve_of_spectrum(spectrum: DataFrame) -> DataFrame:
    """(cluster, q, sse) for q = 0..d from (cluster, q, lam) for q = 1..d, largest first."""
    rest = F.coalesce(F.sum("lam").over(by_q().rowsBetween(1, W.unboundedFollowing)), F.lit(0.0))
    inner = spectrum.select("cluster", "q", rest.alias("sse"))
    whole = spectrum.groupBy("cluster").agg(F.sum("lam").alias("sse")).select("cluster", F.lit(0).alias("q"), "sse")
    return whole.unionAll(inner)


def axis_spectrum(points: DataFrame, cluster: str) -> DataFrame:
    """(cluster, q, lam): n times the variances of the axes, largest first; the spectrum of a set whose
    axes are uncorrelated, without a decomposition."""
    long = points.select(F.col(cluster).alias("cluster"), F.posexplode("x").alias("axis", "v"))
    var = long.groupBy("cluster", "axis").agg((F.var_pop("v") * F.count("v")).alias("lam"))
    q = F.row_number().over(W.partitionBy("cluster").orderBy(F.desc("lam"), "axis"))
    return var.select("cluster", q.alias("q"), "lam")


def curve_slope(curve: DataFrame) -> DataFrame:
    """(cluster, q, slope): first differences, q >= 1."""
    return curve.select("cluster", "q", (F.col("sse") - F.lag("sse").over(by_q())).alias("slope")).where("slope IS NOT NULL")


def check_convex(curve: DataFrame) -> DataFrame:
    """(cluster, min_second_diff, ok): no second difference is negative beyond rounding."""
    second = F.lag("sse").over(by_q()) + F.lead("sse").over(by_q()) - 2 * F.col("sse")
    out = curve.withColumn("s", second).groupBy("cluster").agg(F.min("s").alias("min_second_diff"), F.max("sse").alias("most"))
    return out.select("cluster", "min_second_diff", (F.col("min_second_diff") >= -1e-9 * F.col("most")).alias("ok"))


def _framed(curve: DataFrame, alpha: float) -> DataFrame:
    """Adds one (error of the best line), d, s (s_alpha), at (error there), before and after."""
    all_q = W.partitionBy("cluster")
    one = F.max(F.when(F.col("q") == 1, F.col("sse"))).over(all_q)
    df = curve.withColumns({"one": one, "d": F.max("q").over(all_q), "before": F.lag("sse").over(by_q()), "after": F.lead("sse").over(by_q())})
    df = df.withColumn("s", F.min(F.when((F.col("q") >= 1) & (F.col("sse") <= alpha * F.col("one")), F.col("q"))).over(all_q))
    return df.withColumn("at", F.max(F.when(F.col("q") == F.col("s"), F.col("sse"))).over(all_q))


def s_alpha(curve: DataFrame, alpha: float = 0.2) -> DataFrame:
    return _framed(curve, alpha).groupBy("cluster").agg(F.max("s").alias("s_alpha"))


def _best(df: DataFrame, score, name: str) -> DataFrame:
    """(cluster, name): the q with the largest score, rounded to 9 digits, ties to the smallest q."""
    return df.groupBy("cluster").agg(F.max_by("q", F.struct(F.round(score, 9), -F.col("q"))).cast("int").alias(name))


def dim_density(curve: DataFrame, alpha: float = 0.2) -> DataFrame:
    df = _framed(curve, alpha).where("q >= s")
    chord = F.when(F.col("d") > F.col("s"), F.col("at") * (F.col("d") - F.col("q")) / (F.col("d") - F.col("s"))).otherwise(F.col("sse"))
    return _best(df, (chord - F.col("sse")) / F.col("one"), "dim_density")


def dim_second_diff(curve: DataFrame, alpha: float = 0.2, pick: str = "max") -> DataFrame:
    df = _framed(curve, alpha).where("q >= s AND q < d")
    second = (F.col("before") + F.col("after") - 2 * F.col("sse")) / F.col("one")
    return _best(df, second if pick == "max" else -second, "dim_second_diff")


def dim_rate_local(curve: DataFrame, alpha: float = 0.2) -> DataFrame:
    """Drop into q over drop out of q between neighbouring q."""
    df = _framed(curve, alpha).where("q >= s AND q < d")
    return _best(df, (F.col("before") - F.col("sse")) / F.nullif(F.col("sse") - F.col("after"), F.lit(0.0)), "dim_rate_local")


def dim_hybrid_local(curve: DataFrame, alpha: float = 0.2, beta: float = 0.3) -> DataFrame:
    both = dim_density(curve, alpha).join(dim_rate_local(curve, alpha), "cluster")
    far = F.abs(F.col("dim_rate_local") - F.col("dim_density")) >= beta * F.col("dim_density")
    return both.select("cluster", F.when(far, F.col("dim_density")).otherwise(F.col("dim_rate_local")).alias("dim_hybrid"))
