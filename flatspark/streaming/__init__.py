"""Streams: scoring with a frozen model, drift by window, moments that add up batch by batch."""

from __future__ import annotations

import uuid

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from flatspark.flats import FlatModel, Moments
from flatspark.operators import scan
from flatspark.sources import ln

EVENT_SCHEMA = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def event_stream(spark: SparkSession, path: str, files: str = "*.parquet", per_trigger: int | None = None) -> DataFrame:
    """Events of those Parquet files of a folder that match `files`, with ts as a timestamp
    (watermarks need one)."""
    reader = spark.readStream.schema(EVENT_SCHEMA).option("pathGlobFilter", files)
    if per_trigger:
        reader = reader.option("maxFilesPerTrigger", per_trigger)
    return reader.parquet(path).withColumn("ts", F.col("ts").cast("timestamp"))


def as_points(events: DataFrame) -> DataFrame:
    x = F.array(ln(F.col("value")), F.hour("ts") + F.minute("ts") / 60.0)
    return events.select(F.col("event_id").alias("point_id"), "ts", "user_id", "event_type", x.alias("x"))


def score_stream(points: DataFrame, model: FlatModel) -> DataFrame:
    """Stateless: points with cluster and dist2."""
    return scan.transform(points, model)


def flat_drift(scored: DataFrame, window: str = "1 day", slide: str | None = None, delay: str = "10 minutes") -> DataFrame:
    """n and sum of squares by window and cluster."""
    w = F.window("ts", window, slide) if slide else F.window("ts", window)
    out = scored.withWatermark("ts", delay).groupBy(w.alias("w"), "cluster").agg(F.count(F.lit(1)).alias("n"), F.sum("dist2").alias("sse"))
    return out.select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "cluster", "n", "sse")


def tumbling(events: DataFrame, delay: str = "10 minutes") -> DataFrame:
    out = events.withWatermark("ts", delay).groupBy(F.window("ts", "1 day").alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("value"), 4).alias("total"))
    return out.select(F.col("w.start").alias("start"), "event_type", "n", "total")


def sliding(events: DataFrame, delay: str = "10 minutes") -> DataFrame:
    out = events.withWatermark("ts", delay).groupBy(F.window("ts", "12 hours", "6 hours").alias("w")).agg(F.count(F.lit(1)).alias("n"))
    return out.select(F.col("w.start").alias("start"), "n")


def sessions(events: DataFrame, gap: str = "6 hours", delay: str = "10 minutes") -> DataFrame:
    out = events.withWatermark("ts", delay).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n"))
    return out.select("user_id", F.col("w.start").alias("start"), "n")


def first_seen(events: DataFrame, delay: str = "10 minutes") -> DataFrame:
    return events.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["event_id"])


def last_flat(scored: DataFrame) -> DataFrame:
    """(user_id, cluster, seen): the flat of each user's latest event, kept as state across batches."""

    def update(key, batches, state):
        import pandas as pd

        best, seen = state.get if state.exists else (None, 0)
        last = None if best is None else (best[0], best[1])
        for pdf in batches:
            seen += len(pdf)
            top = pdf.sort_values(["ts", "point_id"]).iloc[-1]
            now = (int(top.ts.value), int(top.cluster))
            last = now if last is None or now[0] >= last[0] else last
        state.update((last, seen))
        yield pd.DataFrame({"user_id": [key[0]], "cluster": [last[1]], "seen": [seen]})

    return scored.groupBy("user_id").applyInPandasWithState(update, "user_id long, cluster int, seen long", "last struct<at:long,cluster:int>, seen long", "update", "NoTimeout")


def run_now(stream: DataFrame, folder: str, mode: str = "append", batch=None, name: str | None = None) -> str:
    """Runs a stream over all that is there now into a Parquet table of the folder. Under a name it goes on
    where its last run ended."""
    out = f"{folder}/stream-{name or uuid.uuid4().hex}"
    writer = stream.writeStream.outputMode(mode).option("checkpointLocation", f"{out}/state").trigger(availableNow=True)
    if batch is not None:
        writer.foreachBatch(batch).start().awaitTermination()
    else:
        writer.format("parquet").start(f"{out}/rows").awaitTermination()
    return f"{out}/rows"


class MomentTable:
    """Moments of the clusters of a frozen model, kept as a table with a folder for each batch: exact, because
    moments add. A batch that is run again writes its folder again, and a stream that is started anew
    with the same checkpoint goes on where it was."""

    SCHEMA = "cluster int, n long, mean array<double>, scatter array<double>"

    def __init__(self, spark: SparkSession, path: str, model: FlatModel):
        self.spark, self.path, self.model = spark, path, model
        self.d = len(model.centres[0])

    def __call__(self, batch: DataFrame, batch_id: int) -> None:
        found = scan.by_model(batch.select("point_id", "x"), self.model, None)
        rows = [(i, m.n, m.mean.tolist(), m.scatter.ravel().tolist()) for i, m in enumerate(found.moments)]
        self.spark.createDataFrame(rows, self.SCHEMA).coalesce(1).write.mode("overwrite").parquet(f"{self.path}/batch={batch_id}")

    def moments(self) -> list[Moments]:
        """Sums over all batches, by Spark: (1, mean, scatter) as sums of 1, x and the outer products."""
        d = self.d
        t = self.spark.read.schema(self.SCHEMA + ", batch int").parquet(self.path)
        s = F.transform("mean", lambda v: v * F.col("n"))
        at = F.sequence(F.lit(0), F.lit(d * d - 1))
        ss = F.transform(at, lambda i: F.get("scatter", i) + F.col("n") * F.get("mean", F.floor(i / d).cast("int")) * F.get("mean", i % d))
        long = t.select("cluster", "n", F.posexplode(F.concat(s, ss)).alias("at", "v"))
        sums = long.groupBy("cluster", "at").agg(F.sum("n").alias("n"), F.sum("v").alias("v"))
        rows = sums.groupBy("cluster").agg(F.max("n").alias("n"), F.array_sort(F.collect_list(F.struct("at", "v"))).alias("v")).collect()
        out = [Moments(0, np.zeros(d), np.zeros((d, d))) for _ in range(self.model.k)]
        for r in rows:
            v = np.array([x.v for x in r.v])
            out[r.cluster] = Moments.from_sums(r.n, v[:d], v[d:].reshape(d, d), np.zeros(d))
        return out

    def refit(self, dims) -> FlatModel:
        return FlatModel.fit(self.moments(), dims)
