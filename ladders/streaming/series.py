"""Ladders over Structured Streaming: one summary per key, kept as state.

The state is the ladder's bytes, whose size does not depend on the stream's length, and
a buffer of rows that the watermark has not passed yet. Rows are released in order of
position; a row older than what was released is late, left out and counted.
"""

from __future__ import annotations

import pickle
import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..operators.kcenter import KCenterRun
from ..operators.maxerr import MaxErrorRun
from ..functions.metrics import metric

PIECES = "series string, seen long, late long, piece int, lo long, hi long, n long, rep double, err_claim double, err_true double"
CENTERS = "series string, seen long, late long, center int, id string, n long, radius_claim double"


def read_series(spark: SparkSession, folder: str, files: str, schema: str, files_per_batch: int = 1) -> DataFrame:
    """An append-only stream of the files in ``folder`` whose names match ``files``."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_batch).option("pathGlobFilter", files).parquet(folder)


def _stateful(rows: DataFrame, fresh, feed, emit, schema: str, delay: str | None) -> DataFrame:
    """Keyed one-pass state over (series, pos, x[, ts]); with ``delay`` rows wait for the watermark."""

    def step(key, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        run, held, last, late = pickle.loads(state.get[0]) if state.exists else (fresh(), [], None, 0)
        frame = pd.concat([pd.DataFrame(columns=["pos"]), *frames]) if not state.hasTimedOut else pd.DataFrame()
        if len(frame):
            held = [*held, frame.drop(columns=["series"])]
        whole = pd.concat(held).sort_values("pos", kind="stable") if held else pd.DataFrame()
        if len(whole):
            ready = whole
            if delay is not None:
                mark = pd.Timestamp(state.getCurrentWatermarkMs(), unit="ms")
                passed = whole["ts"] <= mark
                ready, whole = whole[passed], whole[~passed]
            else:
                whole = whole.iloc[:0]
            if last is not None and len(ready):
                on_time = ready["pos"] > last
                late += int((~on_time).sum())
                ready = ready[on_time]
            if len(ready):
                feed(run, ready)
                last = int(ready["pos"].iloc[-1])
        held = [whole] if len(whole) else []
        state.update((pickle.dumps((run, held, last, late), protocol=5),))
        if delay is not None and held:
            state.setTimeoutTimestamp(max(int(whole["ts"].min().timestamp() * 1000), state.getCurrentWatermarkMs()) + 1)
        yield emit(key[0], run, late)

    grouped = (rows.withWatermark("ts", delay) if delay is not None else rows).groupBy("series")
    timeout = GroupStateTimeout.EventTimeTimeout if delay is not None else GroupStateTimeout.NoTimeout
    return grouped.applyInPandasWithState(step, schema, "state binary", "update", timeout)


def climb_maxerr(rows: DataFrame, buckets: int, eps: float, delay: str | None = None, snapshot: bool = False) -> DataFrame:
    """Streaming max-error histograms: each trigger emits the current pieces of what it touched.

    With ``snapshot`` each series' first piece carries the ladder's state, from which
    ``Ladder.from_bytes`` goes on.
    """
    schema = PIECES + ", state binary" * snapshot

    def emit(series, run: MaxErrorRun, late: int) -> pd.DataFrame:
        names = [c.split()[0] for c in schema.split(", ")]
        found = [{**p, "series": series, "seen": run.ladder.stats.n, "late": late} for p in run.pieces()]
        if snapshot and found:
            found[0]["state"] = run.ladder.to_bytes()
        return pd.DataFrame(found, columns=names)

    return _stateful(rows, lambda: MaxErrorRun(buckets, eps), lambda run, f: run.feed(f["x"].to_numpy(), f["pos"].to_numpy()), emit, schema, delay)


def climb_kcenter(rows: DataFrame, metric_name: str, k: int, eps: float, delay: str | None = None) -> DataFrame:
    """Streaming K-center over (series, pos, payload); pos is also the point's id."""
    of = metric(metric_name)

    def emit(series, run: KCenterRun, late: int) -> pd.DataFrame:
        names = [c.split()[0] for c in CENTERS.split(", ")]
        return pd.DataFrame([{**c, "series": series, "seen": run.ladder.stats.n, "late": late} for c in run.centers()], columns=names)

    return _stateful(rows, lambda: KCenterRun(k, eps, of), lambda run, f: run.feed(f["pos"].tolist(), f["payload"].tolist()), emit, CENTERS, delay)


def start(stream: DataFrame, sink: str, folder: str, to=None, mode: str = "update") -> StreamingQuery:
    """Starts ``stream`` into a sink: 'memory' (a table named ``to``), 'console', 'parquet' (a folder
    ``to``, append mode) or 'batches' (a function ``to`` of each batch and its number)."""
    writer = stream.writeStream.outputMode("append" if sink == "parquet" else mode).option("checkpointLocation", f"{folder.rstrip('/')}/state-{uuid.uuid4().hex}").trigger(availableNow=True)
    if sink == "batches":
        return writer.foreachBatch(to).start()
    if sink == "memory":
        return writer.format("memory").queryName(to).start()
    if sink == "parquet":
        return writer.format("parquet").option("path", to).start()
    if sink == "console":
        return writer.format("console").start()
    raise ValueError("sink is 'memory', 'console', 'parquet' or 'batches'")


def drain(stream: DataFrame, folder: str) -> DataFrame:
    """Runs an update stream over all files there are and returns each series' last rows."""
    name = f"{folder.rstrip('/')}/stream-{uuid.uuid4().hex}"

    def keep(batch: DataFrame, number: int) -> None:
        batch.withColumn("epoch", F.lit(number)).write.mode("overwrite").parquet(f"{name}/out/epoch={number}")

    start(stream, "batches", name, keep).awaitTermination()
    rows = stream.sparkSession.read.parquet(f"{name}/out")
    newest = rows.groupBy("series").agg(F.max("seen").alias("seen"))
    return rows.drop("epoch").join(newest, ["series", "seen"], "left_semi").dropDuplicates(["series", rows.columns[3]])
