"""Streams: windowed features with watermarks, scores, running sums, incremental EM."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..kernels.passes import Meter
from ..matrix.layouts import Mat
from ..models.core import NOISE_FLOOR, Model, solve_right
from ..models.em import energy_pass, moment_pass

EVENTS = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def window_features(events: DataFrame, length: str, slide: str | None = None, watermark: str = "1 hour") -> DataFrame:
    """Per user and window: events and their value. On a stream, rows later than the watermark are dropped."""
    own = events.withWatermark("ts", watermark) if events.isStreaming else events
    w = F.window("ts", length, slide) if slide else F.window("ts", length)
    out = own.groupBy(w.alias("w"), "user_id").agg(F.count("*").alias("n"), F.sum("value").alias("total"))
    return out.select(F.col("w.start").alias("w_start"), "user_id", "n", "total")


def session_features(events: DataFrame, gap: str, watermark: str = "1 hour") -> DataFrame:
    own = events.withWatermark("ts", watermark) if events.isStreaming else events
    out = own.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n"), F.sum("value").alias("total"))
    return out.select(F.col("w.start").alias("w_start"), "user_id", "n", "total")


def once_each(events: DataFrame, watermark: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", watermark).dropDuplicatesWithinWatermark(["event_id"]) if events.isStreaming else events.dropDuplicates(["event_id"])


def drained(stream: DataFrame, mode: str) -> DataFrame:
    """Runs a stream over all there is and returns what its sink got: every batch's rows, or with "complete" the last
    batch's. Sink and checkpoint are folders of the shared one."""
    from ..session import scratch

    spark = stream.sparkSession
    path, schema = scratch(spark), stream.schema

    def keep(batch: DataFrame, at: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/rows" if mode == "complete" else f"{path}/rows/batch={at}")

    run = stream.writeStream.outputMode(mode).option("checkpointLocation", f"{path}/state").trigger(availableNow=True).foreachBatch(keep).start()
    run.awaitTermination()
    try:
        found = spark.read.parquet(f"{path}/rows").schema
    except Exception:  # no batch had rows
        return spark.createDataFrame([], schema)
    return spark.read.schema(found).parquet(f"{path}/rows").select(*schema.names)


def column_sums(events: DataFrame) -> DataFrame:
    """Running sums, counts and energy by event type (update mode on a stream)."""
    return events.groupBy("event_type").agg(F.count("*").alias("n"), F.sum("value").alias("s"), F.sum(F.col("value") * F.col("value")).alias("e"))


def score(rows: DataFrame, model: Model, col: str = "vec") -> DataFrame:
    """Coordinates of arriving dense rows: stateless, the same on a stream and on a table."""
    from ..functions.udf import pca_project

    return rows.withColumn("z", pca_project(model)(F.col(col).cast("array<double>")))


class IncrementalEM:
    """EM over micro-batches: moments decay by ``forget``, each batch id counts once.

    Use ``run.on_batch`` with ``foreachBatch``; the state is O(D d) numbers on the driver.
    """

    def __init__(self, D: int, d: int, layout: str = "dense", forget: float = 0.9, seed: int = 0):
        rng = np.random.default_rng(seed)
        self.D, self.d, self.layout, self.forget = D, d, layout, forget
        self.W, self.nu, self.mu = rng.standard_normal((D, d)), 1.0, np.zeros(D)
        self.gzz, self.gyz, self.E, self.n, self.seen = np.zeros((d, d)), np.zeros((D, d)), 0.0, 0.0, set()
        self.meter = Meter()

    def on_batch(self, df: DataFrame, batch_id: int) -> None:
        if batch_id in self.seen:
            return
        n = df.count()
        if n:
            from ..models.em import mean_pass

            mat = Mat(df.persist(), n, self.D, self.layout)
            mean = mean_pass(mat)
            old = self.forget * self.n
            self.mu = (old * self.mu + n * mean) / (old + n)
            model = Model(self.W, self.nu, self.mu, n)
            B, zbar = model.projector()
            m = moment_pass(mat, B, zbar, meter=self.meter)
            f = self.forget
            self.gzz = f * self.gzz + m["gzz"]
            self.gyz = f * self.gyz + m["gyz"] - np.outer(self.mu, m["zsum"])
            self.E = f * self.E + energy_pass(mat, self.mu)
            self.n = old + n
            inv = np.linalg.inv(self.W.T @ self.W + self.nu * np.eye(self.d))
            self.W = solve_right(self.gyz, self.gzz + self.nu * inv * self.n)
            self.nu = max((self.E - float((self.W * self.gyz).sum())) / (self.n * self.D), NOISE_FLOOR)
            mat.df.unpersist()
        self.seen.add(batch_id)

    def model(self) -> Model:
        return Model(self.W, self.nu, self.mu, int(self.n))


def latest_latent(rows: DataFrame, weight: float = 0.2) -> DataFrame:
    """Per user a running mean of z (array) in state: user_id, n, z after every batch with rows of the user."""
    import pandas as pd

    def step(key, frames, state):
        n, z = state.get if state.exists else (0, None)
        z = None if z is None else np.array(z)
        for f in frames:
            for v in f["z"]:
                v = np.asarray(v, float)
                z = v if z is None else (1 - weight) * z + weight * v
                n += 1
        state.update((n, z.tolist()))
        yield pd.DataFrame({"user_id": [key[0]], "n": [n], "z": [z.tolist()]})

    return rows.groupBy("user_id").applyInPandasWithState(step, "user_id long, n long, z array<double>", "n long, z array<double>", "update", "NoTimeout")
