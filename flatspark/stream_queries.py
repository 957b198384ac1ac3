"""Stream queries; each runs over the events that are there and is held against the batch result over
closed windows."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from flatspark import oracle
from flatspark import streaming as st
from flatspark.method_queries import given_flats
from flatspark.sources import shared_folder as folder

_LAST = "(SELECT max(ts) - INTERVAL 10 MINUTE FROM events)"


def _run(spark, stream: DataFrame) -> DataFrame:
    return spark.read.parquet(st.run_now(stream, folder(spark)))


def _events(spark, sf_dir) -> DataFrame:
    return st.event_stream(spark, sf_dir, "events.parquet")


def stream_tumbling(spark, sf_dir):
    return _run(spark, st.tumbling(_events(spark, sf_dir))).withColumn("start", F.date_format("start", "yyyy-MM-dd HH:mm:ss"))


def stream_sliding(spark, sf_dir):
    return _run(spark, st.sliding(_events(spark, sf_dir))).withColumn("start", F.date_format("start", "yyyy-MM-dd HH:mm:ss"))


def stream_session(spark, sf_dir):
    return _run(spark, st.sessions(_events(spark, sf_dir))).groupBy("user_id").agg(F.count(F.lit(1)).alias("sessions"), F.sum("n").alias("n"))


def stream_dedup(spark, sf_dir):
    e = _events(spark, sf_dir)
    return _run(spark, st.first_seen(e.unionAll(e)).select("event_id", "event_type"))


def stream_late(spark, sf_dir):
    """Rows by event type after a watermark has been set, none of them late: all of them."""
    kept = _run(spark, _events(spark, sf_dir).withWatermark("ts", "10 minutes").select("event_id", "event_type"))
    return kept.groupBy("event_type").agg(F.count(F.lit(1)).alias("n"))


def score_stream(spark, sf_dir):
    return _run(spark, st.score_stream(st.as_points(_events(spark, sf_dir)), given_flats()).select("point_id", "cluster", F.round("dist2", 6).alias("dist2")))


def flat_drift(spark, sf_dir):
    scored = st.score_stream(st.as_points(_events(spark, sf_dir)), given_flats())
    out = _run(spark, st.flat_drift(scored))
    return out.select(F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), "cluster", "n", F.round("sse", 3).alias("sse"))


def moments_stream(spark, sf_dir):
    """Counts and errors of flats refitted from the streamed moments."""
    name = uuid.uuid4().hex
    table = st.MomentTable(spark, f"{folder(spark)}/moments-{name}", given_flats())
    st.run_now(st.as_points(_events(spark, sf_dir)), folder(spark), batch=table, name=name)
    model = table.refit([0, 1, 1])
    return spark.createDataFrame([(i, int(model.sizes[i]), round(float(model.curve(i)[model.dims[i]]), 3)) for i in range(model.k)], "cluster int, n long, sse double")


def last_flat(spark, sf_dir):
    """The last flat of each user, as kept by the stream's state."""
    scored = st.score_stream(st.as_points(_events(spark, sf_dir)).select("point_id", "ts", "user_id", "x"), given_flats())
    out = f"{folder(spark)}/last"
    out += uuid.uuid4().hex
    st.run_now(st.last_flat(scored), folder(spark), "update", lambda df, i: df.write.mode("append").parquet(out))
    return spark.read.parquet(out).groupBy("user_id").agg(F.max_by("cluster", "seen").alias("cluster"), F.max("seen").alias("seen"))


QUERIES = {f.__name__: f for f in (stream_tumbling, stream_sliding, stream_session, stream_dedup, stream_late, score_stream, flat_drift, moments_stream, last_flat)}


def _sql() -> dict[str, str]:
    from flatspark.method_queries import oracle_sql

    d2 = oracle_sql()["assign"]
    return {
        "stream_tumbling": f"SELECT strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M:%S') AS start, event_type, CAST(count(*) AS BIGINT) AS n, round(sum(value), 4) AS total FROM events WHERE date_trunc('day', ts) + INTERVAL 1 DAY <= {_LAST} GROUP BY 1, 2",
        "stream_sliding": f"SELECT strftime(s, '%Y-%m-%d %H:%M:%S') AS start, CAST(count(*) AS BIGINT) AS n FROM (SELECT time_bucket(INTERVAL 6 HOUR, ts) - INTERVAL 6 HOUR * k AS s FROM events, (SELECT unnest([0, 1]) AS k)) WHERE s + INTERVAL 12 HOUR <= {_LAST} GROUP BY 1",
        "stream_session": f"WITH g AS (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER w + INTERVAL 6 HOUR THEN 0 ELSE 1 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), s AS (SELECT user_id, ts, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS s FROM g), e AS (SELECT user_id, s, count(*) AS n, max(ts) + INTERVAL 6 HOUR AS done FROM s GROUP BY user_id, s) SELECT user_id, CAST(count(*) AS BIGINT) AS sessions, CAST(sum(n) AS BIGINT) AS n FROM e WHERE done <= {_LAST} GROUP BY user_id",
        "stream_dedup": "SELECT event_id, event_type FROM events",
        "stream_late": "SELECT event_type, CAST(count(*) AS BIGINT) AS n FROM events GROUP BY event_type",
        "score_stream": d2,
        "flat_drift": f"SELECT strftime(date_trunc('day', e.ts), '%Y-%m-%d %H:%M:%S') AS start, a.cluster, CAST(count(*) AS BIGINT) AS n, round(sum(a.d2), 3) AS sse FROM ({d2.replace('round(min(v), 6) AS dist2', 'min(v) AS d2')}) a JOIN events e ON e.event_id = a.point_id WHERE date_trunc('day', e.ts) + INTERVAL 1 DAY <= {_LAST} GROUP BY 1, 2",
        "moments_stream": f"WITH a AS ({d2}), m AS ({oracle.moments2('SELECT p.x, p.y, a.cluster AS g FROM a JOIN (' + oracle.EVENTS + ') p ON a.point_id = p.point_id', 'g')}), f AS (SELECT *, {oracle.EIGEN2} FROM m) SELECT CAST(cluster AS INTEGER) AS cluster, CAST(n AS BIGINT) AS n, round(CASE cluster WHEN 0 THEN l1 + l2 ELSE l2 END, 3) AS sse FROM f",
        "last_flat": f"SELECT e.user_id, arg_max(a.cluster, struct_pack(t := e.ts, i := e.event_id)) AS cluster, CAST(count(*) AS BIGINT) AS seen FROM ({d2}) a JOIN events e ON e.event_id = a.point_id GROUP BY e.user_id",
    }


SQL = _sql()

