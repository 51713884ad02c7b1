import os
import time

import duckdb
import pytest
from pyspark.sql import functions as F

from sharebatch.operators import tagging as T
from sharebatch.plans import catalog
from sharebatch.plans import workloads as W
from sharebatch.plans.catalog_stream import JOBS
from sharebatch.plans.costmodel import CostParams
from sharebatch.plans.runtime import plan_batch, run_groups
from sharebatch.sources.sinks import output_of, scratch_path, write_batch
from sharebatch.sources.tables import read, schema_of, table
from sharebatch.streaming import collect as C


def test_byte_tags():
    assert T.tag_single(1) == 0b10000001 and T.tag_single(3) == 0b10000100
    assert T.tag_many([1, 2, 3]) == 0b00000111 and T.tag_many([5]) == T.tag_single(5)
    assert T.decode_tag(0b00101000) == (True, [4, 6]) and T.decode_tag(T.encode_tag(16)) == (False, [5])
    T.check_width(7)
    with pytest.raises(ValueError):
        T.check_width(8)
    for mask in range(1, 128):
        is_shared, jobs = T.decode_tag(T.encode_tag(mask))
        assert is_shared == (len(jobs) > 1) and sum(1 << (j - 1) for j in jobs) == mask


def test_reduce_order(spark):
    df = spark.createDataFrame([("k", m) for m in (7, 9, 16, 32, 1)], "k string, mask bigint").coalesce(1)
    assert [r["mask"] for r in T.order_for_reduce(df).collect()] == [32, 16, 1, 9, 7]


def test_stateful_batches(spark):
    folder = scratch_path(spark, "arrivals")
    spark.range(25).select(F.lit("a").alias("template"), "id").repartition(3).write.parquet(folder)
    stream = spark.readStream.schema("template string, id long").parquet(folder)
    done = C.run_to_end(C.stateful_batcher(stream, "template", 10, 60_000), "batches", "append", 25, checkpointLocation=scratch_path(spark, "s"))
    assert sorted((r["batch"], r["jobs"]) for r in done.collect()) == [(0, 10), (1, 10)]


def _wait(done, seconds=60):
    until = time.monotonic() + seconds
    while not done() and time.monotonic() < until:
        time.sleep(0.5)


def test_batches_close_on_time(spark):
    folder = scratch_path(spark, "arrivals")
    spark.range(25).select(F.lit("a").alias("template"), "id").write.parquet(folder)
    stream = spark.readStream.schema("template string, id long").parquet(folder)
    batches = C.stateful_batcher(stream, "template", 10, 1_000)
    running = batches.writeStream.format("memory").queryName("timed_batches").outputMode("append").option("checkpointLocation", scratch_path(spark, "s")).trigger(processingTime="1 second").start()
    try:
        _wait(lambda: spark.table("timed_batches").count() == 3)
    finally:
        running.stop()
    assert sorted((r["batch"], r["jobs"]) for r in spark.table("timed_batches").collect()) == [(0, 10), (1, 10), (2, 5)]


def test_arrivals_are_planned_and_run(spark, sf):
    """Requests of an interval become jobs, are planned as a batch and run; a rerun of the batch replaces its output."""
    folder, out = scratch_path(spark, "requests"), scratch_path(spark, "results")
    spark.createDataFrame([("a", 10), ("b", 30), ("a", 10)], "template string, floor int").coalesce(1).write.parquet(folder)
    df = table(spark, sf, "lineitem")

    def plan_and_run(requests, number):
        asked = sorted({(r["template"], r["floor"]) for r in requests.collect()})
        jobs = [W._job(k, W._A, (f"l_quantity > {floor}",), "sum", name) for k, (name, floor) in enumerate(asked, 1)]
        if jobs:
            write_batch(run_groups(df, jobs, plan_batch(df, jobs, CostParams()).grouping), out, f"b{number}")

    stream = spark.readStream.schema("template string, floor int").parquet(folder)
    running = C.plan_each_batch(stream, "1 second", plan_and_run, scratch_path(spark, "s"))
    try:
        _wait(lambda: running.lastProgress is not None and running.recentProgress[0].numInputRows == 3)
    finally:
        running.stop()
    got = {(r["job_id"], r["key"]): r["agg"] for r in spark.read.parquet(out).collect()}
    want = duckdb.sql(f"SELECT k AS job, l_linenumber, sum(CAST(round(l_extendedprice * 100) AS BIGINT))::DOUBLE AS agg FROM '{sf}/lineitem.parquet', (VALUES (1, 10), (2, 30)) j(k, f) WHERE l_quantity > f GROUP BY ALL").fetchall()
    assert got == {(k, str(line)): agg for k, line, agg in want}


def test_rate_source_is_an_arrival_log(spark):
    rate = spark.readStream.format("rate").option("rowsPerSecond", 20).load()
    assert rate.isStreaming and rate.columns == ["timestamp", "value"]
    counted = C.tumbling(rate.withColumnRenamed("timestamp", "ts"), "1 second")
    running = counted.writeStream.format("memory").queryName("rate_windows").outputMode("complete").option("checkpointLocation", scratch_path(spark, "s")).start()
    try:
        _wait(lambda: spark.table("rate_windows").count() > 1)
    finally:
        running.stop()
    assert spark.table("rate_windows").agg(F.max("n")).first()[0] >= 1


def test_streamed_batches_count_templates_exactly(spark, sf):
    folder = scratch_path(spark, "events")
    table(spark, sf, "events").write.parquet(folder)
    stream = C.event_stream(spark, folder, schema_of("events"))
    got = C.run_to_end(C.collect_batches(stream, "6 hours", "user_id"), "exact_batches", checkpointLocation=scratch_path(spark, "s"))
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, C.collect_batches(table(spark, sf, "events"), "6 hours", "user_id").collect()))


def test_stream_equals_batch(spark, sf):
    want = {tuple(r) for r in C.shared_continuous(table(spark, sf, "events"), JOBS, "6 hours").collect()}
    got = {tuple(r) for r in catalog.queries()["stream_shared_agg"](spark, sf).collect()}
    assert {(str(a), *x) for a, *x in want} == {(str(a), *x) for a, *x in got}


def test_dedup_on_a_stream(spark):
    folder = scratch_path(spark, "again")
    spark.createDataFrame([("a", 1), ("a", 1), ("b", 1)], "e string, u int").withColumn("ts", F.lit("2024-01-01").cast("timestamp")).write.parquet(folder)
    stream = spark.readStream.schema("e string, u int, ts timestamp").parquet(folder).withWatermark("ts", "1 hour")
    assert C.run_to_end(C.distinct_jobs(stream, ["e", "u"]), "again", "append", checkpointLocation=scratch_path(spark, "s")).count() == 2


def test_batches_overwrite_themselves_only(spark):
    path = scratch_path(spark, "out")
    one = spark.createDataFrame([(1, "x", 1.0), (2, "y", 2.0)], "job_id int, key string, agg double")
    write_batch(one, path, "b1")
    write_batch(one, path, "b2")
    write_batch(one.where("job_id = 1"), path, "b1")
    back = spark.read.parquet(path)
    assert back.where("batch_id = 'b2'").count() == 2 and back.where("batch_id = 'b1' AND job_id = 1").count() == 1
    assert output_of(back.where("batch_id = 'b2'"), 2).count() == 1


def test_schemas_are_the_stored_ones(spark, sf):
    for name in os.listdir(sf):
        name = name.removesuffix(".parquet")
        assert [(f.name, f.dataType) for f in schema_of(name)] == [(f.name, f.dataType) for f in table(spark, sf, name).schema], name
    with pytest.raises(ValueError):
        read(spark, "x", "csv")


def test_entry_and_registry(spark):
    import __spark_entry__ as entry

    assert entry.entry(spark).columns == ["job_id", "key", "agg"]
    assert set(entry.oracle_sql()) <= set(entry.queries())
    assert set(catalog.queries()) <= set(entry.queries())


_FAST = [n for n in catalog.oracles() if n.startswith(("share_", "tag_", "cost_", "passes", "gain", "range_s", "noncon", "partition", "gamma_s", "late", "window", "op_win", "op_bit", "op_json", "op_or"))]


@pytest.mark.parametrize("name", _FAST)
def test_query_equals_oracle(spark, sf, name):
    con = duckdb.connect()
    con.execute("SET TimeZone = 'UTC'")
    for f in os.listdir(sf):
        con.execute(f"CREATE VIEW {f.removesuffix('.parquet')} AS SELECT * FROM read_parquet('{sf}/{f}')")
    df = catalog.queries()[name](spark, sf)
    got = df.collect()
    result = con.execute(catalog.oracles()[name])
    columns = [d[0] for d in result.description]
    assert sorted(columns) == sorted(df.columns)
    want = sorted(([dict(zip(columns, r, strict=True))[c] for c in sorted(columns)] for r in result.fetchall()), key=str)
    assert sorted(([r[c] for c in sorted(columns)] for r in got), key=str) == want
