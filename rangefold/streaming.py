"""Structured Streaming: step one as state, step two for each micro-batch, and the usual windows and joins on events."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from contextlib import contextmanager

from pyspark.sql import Column, DataFrame, SparkSession, functions as F
from pyspark.sql.streaming import StreamingQuery

from rangefold import combine
from rangefold.algebra import partials
from rangefold.analysis import step_one_keys
from rangefold.model import AggregateSpec
from rangefold.point import key_names, merge_partials
from rangefold.strategies import Options, folded

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def event_stream(spark: SparkSession, folder: str, pattern: str = "events.parquet", schema: str = EVENTS) -> DataFrame:
    """A stream of Parquet files. Watermarks need an instant, so timestamps without zone are read as UTC ones."""
    df = spark.readStream.schema(schema).option("pathGlobFilter", pattern).parquet(folder)
    return df.withColumn("ts", F.col("ts").cast("timestamp"))


def with_lateness(df: DataFrame, col: str = "ts", delay: str = "1 hour") -> DataFrame:
    """Rows later than the delay are dropped by the stateful operators that follow."""
    return df.withWatermark(col, delay)


def tumbling(df: DataFrame, width: str = "1 day", by: tuple[str, ...] = ("event_type",), aggs: dict[str, Column] | None = None) -> DataFrame:
    return _windowed(df, F.window("ts", width), by, aggs)


def sliding(df: DataFrame, width: str = "1 day", step: str = "6 hours", by: tuple[str, ...] = ("event_type",), aggs: dict[str, Column] | None = None) -> DataFrame:
    return _windowed(df, F.window("ts", width, step), by, aggs)


def sessions(df: DataFrame, gap: str = "30 minutes", by: tuple[str, ...] = ("user_id",), aggs: dict[str, Column] | None = None) -> DataFrame:
    return _windowed(df, F.session_window("ts", gap), by, aggs)


def _windowed(df: DataFrame, window: Column, by: tuple[str, ...], aggs: dict[str, Column] | None) -> DataFrame:
    out = df.groupBy(window.alias("w"), *by).agg(*((a.alias(n) for n, a in aggs.items()) if aggs else [F.count("*").alias("n")]))
    return out.select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), *by, *(c for c in out.columns if c not in ("w", *by)))


def stream_point_aggregates(stream: DataFrame, specs: list[AggregateSpec]) -> DataFrame:
    """Step one over a stream, for specs with one key set: the state is the intermediate table."""
    keys = step_one_keys(specs[0])
    if any(step_one_keys(s) != keys for s in specs):
        raise ValueError("one stream of point aggregates has one key set")
    named = key_names(specs)
    return stream.groupBy(*(F.expr(k).alias(named[k]) for k in keys)).agg(*(c for s in specs for c in partials(s)))


def fold_in_batches(stream: DataFrame, base: DataFrame, specs: list[AggregateSpec], state_path: str, sink: Callable[[DataFrame, int], None], checkpoint: str) -> StreamingQuery:
    """Step two for each micro-batch: the batch's point aggregates are merged into a snapshot and folded into the base.

    Snapshots are named by batch, and batch i reads that of the batch before it, so a batch that runs again writes the same one; older ones
    are deleted."""
    spark, named = base.sparkSession, key_names(specs)
    keys = step_one_keys(specs[0])

    def one(batch: DataFrame, i: int) -> None:
        mid = batch.groupBy(*(F.expr(k).alias(named[k]) for k in keys)).agg(*(c for s in specs for c in partials(s)))
        if i:
            mid = merge_partials(spark.read.parquet(f"{state_path}/{i - 1}"), mid, specs, named)
        mid.write.mode("overwrite").parquet(f"{state_path}/{i}")
        mid = spark.read.parquet(f"{state_path}/{i}")
        groups = {}
        for s in specs:
            groups.setdefault(repr(s.cond), []).append(s)
        sink(combine.attach(base, [(g[0].cond, folded(base, mid, g, named, Options()), g) for g in groups.values()]), i)
        if i > 1:  # no batch reads it any more
            old = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(f"{state_path}/{i - 2}")
            old.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(old, True)

    return stream.writeStream.foreachBatch(one).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def deduplicated(df: DataFrame, keys: tuple[str, ...] = ("event_id",)) -> DataFrame:
    """Replayed rows count once within the watermark's delay."""
    return df.dropDuplicatesWithinWatermark(list(keys))


def direct_on_stream(stream: DataFrame, base: DataFrame, cond: Column, by: tuple[str, ...]) -> DataFrame:
    """The baseline on a stream: every row updates all matching groups of a broadcast static base."""
    return stream.join(F.broadcast(base), cond).groupBy(*by).agg(F.count("*").alias("n"))


def interval_join(left: DataFrame, right: DataFrame, key: str, within: str = "1 hour") -> DataFrame:
    """Rows of right at most `within` after a row of left with the same key; both carry watermarks, which bound the state."""
    a = left.select(F.col(key).alias("a_key"), F.col("ts").alias("a_ts"), F.col("event_id").alias("a_id"))
    b = right.select(F.col(key).alias("b_key"), F.col("ts").alias("b_ts"), F.col("event_id").alias("b_id"))
    return a.join(b, F.expr(f"a_key = b_key AND b_ts >= a_ts AND b_ts <= a_ts + interval {within}"))


def running_state(stream: DataFrame, by: str = "user_id") -> DataFrame:
    """A custom state for each key, kept by a vectorised Python function: count and largest value so far."""
    from pyspark.sql.streaming.state import GroupStateTimeout

    def step(key, frames, state):
        import pandas as pd

        n, top = state.get if state.exists else (0, float("-inf"))
        for f in frames:
            n, top = n + len(f), max(top, float(f["value"].max()))
        state.update((n, top))
        yield pd.DataFrame({by: [key[0]], "n": [n], "top": [top]})

    return stream.groupBy(by).applyInPandasWithState(step, f"{by} long, n long, top double", "n long, top double", "update", GroupStateTimeout.NoTimeout)


#: Settings under which streams start here. State on executors' disks, with a bound on what each holds in memory.
STATE = {
    "spark.sql.streaming.stateStore.providerClass": "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider",
    "spark.sql.streaming.stateStore.rocksdb.boundedMemoryUsage": "true",
    "spark.sql.streaming.stateStore.rocksdb.maxMemoryUsageMB": "256",
}


@contextmanager
def state_on_disk(spark: SparkSession) -> Iterator[None]:
    """Queries that start inside keep their state under STATE; the session's own settings come back afterwards."""
    before = {k: spark.conf.get(k, None) for k in STATE}
    for k, v in STATE.items():
        spark.conf.set(k, v)
    try:
        yield
    finally:
        for k, v in before.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)


def collected(stream: DataFrame, name: str, mode: str, folder: str) -> DataFrame:
    """Run what is available into Parquet files of the shared folder and read them: nothing passes through the driver.

    A batch that runs again overwrites its own files. In complete mode the last batch is the result, else all batches are. The folder
    is removed when the session ends."""
    spark, out = stream.sparkSession, f"{folder.rstrip('/')}/out"
    where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(folder)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(where)
    spark.createDataFrame([], stream.schema).write.parquet(f"{out}/result")  # also if no batch comes

    def one(batch: DataFrame, i: int) -> None:
        batch.write.mode("overwrite").parquet(f"{out}/result" if mode == "complete" else f"{out}/{i}")

    with state_on_disk(spark):
        q = stream.writeStream.foreachBatch(one).queryName(name).outputMode(mode).option("checkpointLocation", f"{folder.rstrip('/')}/log").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(stream.schema).option("recursiveFileLookup", "true").parquet(out)
