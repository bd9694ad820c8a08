"""More than one micro-batch, and rows that come too late."""

import os

import pytest
from pyspark.sql import functions as F

from rangefold import streaming
from rangefold.workloads import spec


def test_fold_over_three_batches(spark, tmp_path):
    rows = [(i % 5, i) for i in range(60)]
    for k in range(3):
        spark.createDataFrame(rows[k * 20 : k * 20 + 20], "c int, v long").coalesce(1).write.parquet(f"{tmp_path}/in/{k}")
    stream = spark.readStream.schema("c int, v long").option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(f"{tmp_path}/in")
    base = spark.range(5).selectExpr("cast(id AS int) AS x")
    specs = [spec("sum", "s", "v", "r.c <= b.x"), spec("max", "m", "v", "r.c <= b.x"), spec("count_star", "n", None, "r.c <> b.x")]
    seen = {}
    streaming.fold_in_batches(stream, base, specs, f"{tmp_path}/state", lambda out, i: seen.update({i: {r.x: (r.s, r.m, r.n) for r in out.collect()}}), f"{tmp_path}/log").awaitTermination()
    assert sorted(seen) == [0, 1, 2]
    assert seen[2] == {x: (sum(v for c, v in rows if c <= x), max(v for c, v in rows if c <= x), sum(c != x for c, _ in rows)) for x in range(5)}
    assert sorted(p.name for p in (tmp_path / "state").iterdir()) == ["1", "2"]


def test_late_rows_are_dropped(spark, tmp_path):
    """The second batch moves the watermark past the first hour, which counts for rows two batches later; one of that hour in the
    fourth batch is too late."""
    for k, times in enumerate((["00:10:00", "00:20:00"], ["05:00:00"], ["05:05:00"], ["00:30:00", "05:10:00"])):
        spark.createDataFrame([(f"2024-01-01 {t}",) for t in times], "t string").select(F.to_timestamp("t").alias("ts")).coalesce(1).write.parquet(f"{tmp_path}/in/{k}")
        for f in (tmp_path / "in" / str(k)).glob("*.parquet"):
            os.utime(f, (1_700_000_000 + 60 * k,) * 2)  # files are read by age
    stream = spark.readStream.schema("ts timestamp").option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(f"{tmp_path}/in")
    counts = streaming.with_lateness(stream, delay="1 hour").groupBy(F.window("ts", "1 hour")).agg(F.count("*").alias("n"))
    found = []
    counts.writeStream.outputMode("update").option("checkpointLocation", f"{tmp_path}/log").trigger(availableNow=True).foreachBatch(lambda b, i: found.extend((r.window.start.hour, r.n) for r in b.collect())).start().awaitTermination()
    last = {}
    for hour, n in found:
        last[hour] = n
    assert last == {0: 2, 5: 3}


@pytest.mark.parametrize("mode", ["append", "update", "complete"])
def test_collected_keeps_rows_off_the_driver(spark, tmp_path, mode):
    """Results are Parquet files of all batches (the last one's in complete mode), state lies on disk, and settings come back."""
    for k in range(3):
        spark.createDataFrame([(i % 4, i) for i in range(k * 10, k * 10 + 10)], "c int, v long").coalesce(1).write.parquet(f"{tmp_path}/in/{k}")
    stream = spark.readStream.schema("c int, v long").option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(f"{tmp_path}/in")
    before = {k: spark.conf.get(k, None) for k in streaming.STATE}
    got = streaming.collected(stream if mode == "append" else stream.groupBy("c").agg(F.sum("v").alias("v")), f"rangefold_{mode}", mode, f"{tmp_path}/work")
    assert {k: spark.conf.get(k, None) for k in streaming.STATE} == before
    assert not spark.catalog.tableExists(f"rangefold_{mode}") and got.inputFiles()
    sums = {c: sum(range(c, 30, 4)) for c in range(4)}
    if mode == "append":
        assert sorted(map(tuple, got.collect())) == sorted((i % 4, i) for i in range(30))
    elif mode == "complete":
        assert sorted(map(tuple, got.collect())) == sorted(sums.items())
    else:
        assert got.count() == 12 and {r.c: r.v for r in got.groupBy("c").agg(F.max("v").alias("v")).collect()} == sums
    assert mode == "append" or list((tmp_path / "work" / "log" / "state").rglob("*.zip"))


def test_collected_without_a_batch(spark, tmp_path):
    (tmp_path / "in").mkdir()
    stream = spark.readStream.schema("c int, v long").parquet(f"{tmp_path}/in")
    assert streaming.collected(stream, "rangefold_none", "append", f"{tmp_path}/work").collect() == []
