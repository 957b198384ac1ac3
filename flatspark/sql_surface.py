"""The SQL faces: functions that SQL can call, and their queries."""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from flatspark import oracle
from flatspark.dimension import DimRule, feature_dims
from flatspark.flats import FlatModel, error_curve
from flatspark.operators import scan


def register(spark: SparkSession, model: FlatModel) -> None:
    """flat_dist2(x, i), nearest_flat(x), curve_features(curve, eps), dim_of_curve(curve, n, rule) and
    the table function error_curve_of(n, s, ss)."""

    @F.arrow_udf("double")  # pandas would make null of NaN
    def flat_dist2(x: pa.Array, i: pa.Array) -> pa.Array:
        d2 = model.dist2(scan.matrix(x))
        return pa.array(d2[np.arange(len(d2)), i.to_numpy(zero_copy_only=False)])

    @F.pandas_udf("cluster int, dist2 double")
    def nearest_flat(x: pd.Series) -> pd.DataFrame:
        c, d2 = model.assign(np.stack(x.to_numpy()))
        return pd.DataFrame({"cluster": c.astype(np.int32), "dist2": d2})

    @F.pandas_udf("array<int>")
    def curve_features(curve: pd.Series, eps: pd.Series) -> pd.Series:
        return pd.Series([[int(q) for q in feature_dims(np.array(c), e)] for c, e in zip(curve, eps, strict=True)])

    @F.pandas_udf("int")
    def dim_of_curve(curve: pd.Series, n: pd.Series, rule: pd.Series) -> pd.Series:
        return pd.Series([DimRule.of(r)(np.array(c), int(k)) for c, k, r in zip(curve, n, rule, strict=True)])

    @F.udtf(returnType="q int, sse double")
    class ErrorCurveOf:
        def eval(self, n: int, s: list, ss: list):
            d = len(s)
            m = np.zeros((d, d))
            m[np.triu_indices(d)] = ss
            m = m + np.triu(m, 1).T - np.outer(s, s) / n
            for q, v in enumerate(error_curve(np.maximum(np.linalg.eigvalsh(m)[::-1], 0))):
                yield q, float(v)

    for f in (flat_dist2, nearest_flat, curve_features, dim_of_curve):
        spark.udf.register(f.__name__, f)
    spark.udtf.register("error_curve_of", ErrorCurveOf)


def _model() -> FlatModel:
    from flatspark.method_queries import given_flats

    return given_flats()


def udf_flat_dist(spark, sf_dir) -> DataFrame:
    from flatspark.sources import event_points

    register(spark, _model())
    event_points(spark, sf_dir).createOrReplaceTempView("event_points")
    return spark.sql("SELECT point_id, round(flat_dist2(x, 0), 6) AS to_point, round(flat_dist2(x, 1), 6) AS to_line FROM event_points")


def udf_nearest_flat(spark, sf_dir) -> DataFrame:
    from flatspark.sources import event_points

    register(spark, _model())
    event_points(spark, sf_dir).createOrReplaceTempView("event_points")
    return spark.sql("SELECT point_id, m.cluster AS cluster, round(m.dist2, 6) AS dist2 FROM (SELECT point_id, nearest_flat(x) AS m FROM event_points) t")


def udtf_error_curve(spark, sf_dir) -> DataFrame:
    from flatspark.method_queries import _lines

    register(spark, _model())
    scan.wide_moments(_lines(spark, sf_dir), 4, "flag").createOrReplaceTempView("line_moments")
    return spark.sql("SELECT cluster, q, round(sse, 2) AS sse FROM line_moments, LATERAL error_curve_of(n, s, ss)")


def agg_moments(spark, sf_dir) -> DataFrame:
    """The two-stage Arrow aggregate of moments, as the iterations use it."""
    from flatspark.method_queries import _lines

    flags = ["A", "N", "R"]
    p = _lines(spark, sf_dir).withColumn("c", (F.array_position(F.array(*map(F.lit, flags)), F.col("flag")) - 1).cast("int"))
    found = scan.by_column(p, 3, 4, "c")
    rows = [(flags[i], m.n, *[round(float(v), 4) for v in m.mean], round(float(np.trace(m.scatter)), 2)) for i, m in enumerate(found.moments)]
    return spark.createDataFrame(rows, "cluster string, n long, m0 double, m1 double, m2 double, m3 double, spread double")


def _queries() -> dict:
    return {f.__name__: f for f in (udf_flat_dist, udf_nearest_flat, udtf_error_curve, agg_moments)}


QUERIES = _queries()


def sql() -> dict[str, str]:
    from flatspark.method_queries import oracle_sql

    m = oracle_sql()
    return {
        "udf_flat_dist": m["point_flat_dist"],
        "udf_nearest_flat": m["assign"],
        "udtf_error_curve": m["error_curve"],
        "agg_moments": f"SELECT cluster, CAST(count(*) AS BIGINT) AS n, {', '.join(f'round(avg(x{i}), 4) AS m{i}' for i in range(4))}, round((var_pop(x0) + var_pop(x1) + var_pop(x2) + var_pop(x3)) * count(*), 2) AS spread FROM ({oracle.LINES}) GROUP BY cluster",
    }
