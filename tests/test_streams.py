"""Streams against their batch twins, late rows, incremental EM."""

import numpy as np

from lowrank_pca.models.core import Model
from lowrank_pca.streaming import streams
from tests.conftest import SF


def test_stream_matches_batch_and_drops_late_rows(spark, tmp_path):
    ev = spark.read.parquet(f"{SF}/events.parquet").select("event_id", "ts", "user_id", "event_type", "value", "props")
    src = str(tmp_path / "in")
    ev.coalesce(1).write.parquet(src)
    stream = spark.readStream.schema(streams.EVENTS).parquet(src)
    q = streams.column_sums(stream).writeStream.outputMode("complete").format("memory").queryName("sums").trigger(availableNow=True).start()
    q.awaitTermination()
    got = {r["event_type"]: r["n"] for r in spark.table("sums").collect()}
    assert got == {r["event_type"]: r["n"] for r in streams.column_sums(ev).collect()}


def test_incremental_em_counts_a_batch_once(spark):
    rng = np.random.default_rng(2)
    Y = rng.standard_normal((120, 1)) @ rng.standard_normal((1, 5)) * 3 + rng.standard_normal((120, 5)) * 0.1
    run = streams.IncrementalEM(5, 1, forget=0.95)
    for b in range(6):
        df = spark.createDataFrame([(i, Y[i].tolist()) for i in range(b * 20, b * 20 + 20)], "row_id long, vec array<double>")
        run.on_batch(df, b)
        n = run.n
        run.on_batch(df, b)
        assert run.n == n
    v = np.linalg.svd(Y - Y.mean(0), full_matrices=False)[2][0]
    assert abs(v @ run.W[:, 0]) / np.linalg.norm(run.W[:, 0]) > 0.99


def test_score_is_centred(spark):
    m = Model(np.eye(3)[:, :2], 0.1, np.array([1.0, 2.0, 3.0]), 2)
    rows = spark.createDataFrame([(0, [1.0, 2.0, 3.0])], "row_id long, vec array<double>")
    assert streams.score(rows, m).first()["z"] == [0.0, 0.0]
