"""Standing queries: windows with watermarks, cubes kept by foreachBatch, and a default subscriber with timeouts and deltas."""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator
from contextlib import contextmanager

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQueryListener
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from edgecube.operators.cube import Cube, CubeSpec
from edgecube.sources.scratch import scratch_dir, scratch_path


def event_stream(spark: SparkSession, sf_dir: str, name: str = "events") -> DataFrame:
    """A table as a stream, its zone-less time as a timestamp."""
    schema = spark.read.parquet(f"{sf_dir}/{name}.parquet").schema
    return spark.readStream.schema(schema).parquet(f"{sf_dir}/{name[:-1]}[{name[-1]}].parquet")


@contextmanager
def state_on_disk(spark: SparkSession) -> Iterator[None]:
    """Queries that start inside keep their state in RocksDB, for keys that grow with the rows."""
    key = "spark.sql.streaming.stateStore.providerClass"
    before = spark.conf.get(key)
    spark.conf.set(key, "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        yield
    finally:
        spark.conf.set(key, before)


def run_once(df: DataFrame, mode: str = "append", per_batch: Callable | None = None) -> DataFrame:
    """Run a streaming plan over all that is there, and return what it wrote.

    Appended rows, of any number, go to files in the shared folder; only the windows of the other modes are held by the driver.
    """
    spark = df.sparkSession
    name = f"edgecube_{uuid.uuid4().hex}"
    base = scratch_dir(spark)
    writer = df.writeStream.outputMode(mode).trigger(availableNow=True).option("checkpointLocation", f"{base}/{name}")
    if per_batch is not None:
        writer.foreachBatch(per_batch).start().awaitTermination()
        return None
    if mode == "append":
        path = scratch_path(spark, "stream")
        writer.format("parquet").start(path).awaitTermination()
        return spark.read.schema(df.schema).parquet(path)
    writer.format("memory").queryName(name).start().awaitTermination()
    return spark.table(name)


def stream_cube(df: DataFrame, spec: CubeSpec, path: str) -> None:
    """Keep a cube's partial cells from micro-batches: each batch writes its own folder, so a repeated batch changes nothing."""

    def fold(batch: DataFrame, batch_id: int) -> None:
        Cube.insert(spec, batch).cells.write.mode("overwrite").parquet(f"{path}/batch={batch_id}")

    run_once(df, "append", fold)


def read_stream_cube(spark: SparkSession, spec: CubeSpec, path: str) -> Cube:
    """The cube: the batches' cells merged."""
    return Cube(spec, spark.read.parquet(path).drop("batch")).rollup()


def default_subscriber(df: DataFrame, key: str, sources: int, delay_ms: int) -> DataFrame:
    """(key, kind, old, new): a window's sum once all sources came or the watermark passed its end; later rows give deltas.

    ``df``: key (window start, ms), node, value, and an event-time column with a watermark.
    """

    def step(k: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        total, seen, sent = state.get if state.exists else (0, "", None)
        out = []
        if state.hasTimedOut:
            if sent is None:
                out.append((k[0], "insert", None, total))
                sent = total
        else:
            nodes = set(filter(None, seen.split(",")))
            for b in batches:
                total += int(b["value"].sum())
                nodes |= set(map(str, b["node"]))
            seen = ",".join(sorted(nodes))
            if sent is not None and sent != total:
                out.append((k[0], "update", sent, total))
                sent = total
            elif sent is None and len(nodes) == sources:
                out.append((k[0], "insert", None, total))
                sent = total
        state.update((total, seen, sent))
        if sent is None:
            state.setTimeoutTimestamp(max(k[0] + delay_ms, state.getCurrentWatermarkMs() + 1))
        yield pd.DataFrame(out, columns=["key", "kind", "old", "new"]).astype({"old": "Int64", "new": "Int64"})

    return df.groupBy(key).applyInPandasWithState(step, "key bigint, kind string, old bigint, new bigint", "total bigint, seen string, sent bigint", "update", GroupStateTimeout.EventTimeTimeout)


class LiveMonitor(StreamingQueryListener):
    """Capacity ratio of a live query: event time covered by a batch over the time it took."""

    def __init__(self, k_seconds: float):
        self.k, self.ratios = k_seconds, []

    def onQueryStarted(self, event):  # noqa: N802
        pass

    def onQueryProgress(self, event):  # noqa: N802
        took = (event.progress.durationMs or {}).get("triggerExecution", 0) / 1000
        if took and event.progress.numInputRows:
            self.ratios.append(self.k / took)

    def onQueryIdle(self, event):  # noqa: N802
        pass

    def onQueryTerminated(self, event):  # noqa: N802
        pass


def windowed(df: DataFrame, ts: str, length: str, watermark: str, keys: list[str], slide: str | None = None) -> DataFrame:
    """Counts by event-time window and keys, closed by the watermark."""
    w = F.window(ts, length, slide) if slide else F.window(ts, length)
    return df.withWatermark(ts, watermark).groupBy(w, *keys).agg(F.count(F.lit(1)).alias("n"))
