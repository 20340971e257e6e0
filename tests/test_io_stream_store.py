import datetime as dt
import os
import random
import shutil

import pytest
from pyspark.sql import functions as F

from jobdag import functions as jf
from jobdag import store
from jobdag.classify.recurrence import recurring_templates, templated_name
from jobdag.io import sinks, sources
from jobdag.schema import validate
from jobdag.streaming import counts, distinct_rows, events_stream, interval_edges, online_edges, refit_each, run_once

SF = "/root/testdata/sf0.001"
T0 = dt.datetime(2024, 1, 1)


@pytest.mark.parametrize("fmt", ["parquet", "orc", "csv", "json"])
def test_log_round_trip(spark, tmp_path, fmt):
    rows = [(1, 2, "R", "a/b", T0), (2, 3, "W", "c", T0 + dt.timedelta(seconds=1))]
    df = spark.createDataFrame(rows, "op_id long, job_id long, kind string, file_id string, op_ts timestamp_ntz")
    path = str(tmp_path / fmt)
    writer = df.write.format(fmt)
    (writer.option("header", "true") if fmt == "csv" else writer).save(path)
    assert sorted(tuple(r) for r in sources.read_log(spark, path, "op_log", fmt).collect()) == rows


def test_schema_errors(spark):
    with pytest.raises(ValueError):
        validate(spark.range(3), "edges")


def test_synthetic_source_and_sinks(spark, tmp_path):
    sources.register(spark)
    df = spark.read.format("jobdag_synth").option("jobs", "200").option("depth", "5").load()
    assert df.filter("job <= dep_on").count() == 0 and df.count() > 100
    edges = df.withColumn("write_ts", F.lit(T0).cast("timestamp_ntz"))
    sinks.write_edges(edges, str(tmp_path / "edges"))
    plan = spark.read.parquet(str(tmp_path / "edges")).filter("write_day = date'2024-01-01'")._jdf.queryExecution().executedPlan().toString()
    assert "PartitionFilters: [isnotnull(write_day" in plan


def test_publish_and_lookup(spark, tmp_path):
    path = str(tmp_path)
    for day, n in (("2024-01-07", 1), ("2024-01-14", 2)):
        store.publish({"t": spark.createDataFrame([("a", n), ("b", n)], "template_id string, n int")}, path, day)
    assert [r.n for r in store.lookup(spark, path, "t", template_id="a").collect()] == [2]
    assert [r.n for r in store.lookup(spark, path, "t", "2024-01-07", template_id="a").collect()] == [1]


def test_functions(spark):
    df = spark.createDataFrame([("Run_2024-01-03_v12",)], "n string")
    row = df.select(templated_name(F.col("n")).alias("a"), jf.templated_name_udf()("n").alias("b")).collect()[0]
    assert row.a == row.b == "run_<date>_v<n>"
    jf.register(spark)
    assert spark.sql("select * from scenario_grid('a,b', '0.2,0.4', '1')").count() == 4
    names = jf.register_views(spark, SF)
    assert spark.sql("select count(*) n from jobdag_edges").collect()[0].n == 668 and len(names) == 6
    steps = spark.sql("select array(struct(1 as t, 2.0D as loss), struct(5 as t, 3.0D as loss)) s")
    assert steps.select(jf.value_at_expr(F.col("s"), F.lit(1))).collect()[0][0] == 3.0


def test_recurring_fixture(spark):
    rows = [("r", 0), ("r", 11), ("r", 25), ("once", 1), ("once", 2), ("once", 3), ("gap", 1), ("gap", 29), ("two", 0), ("two", 12)]
    jobs = spark.createDataFrame([(i, t, T0 + dt.timedelta(days=d)) for i, (t, d) in enumerate(rows)], "job_id long, template_id string, submit_ts timestamp_ntz")
    assert [r.template_id for r in recurring_templates(jobs).collect()] == ["r"]


def test_refit_on_stream(spark, tmp_path):
    seen = []
    refit_each(events_stream(spark, SF), lambda df, n: seen.append(df.count()), str(tmp_path)).awaitTermination()
    assert sum(seen) == 1000


def batches(spark, tmp_path, schema, files, name):
    """A stream that takes one file a batch, in order."""
    for i, rows in enumerate(files):
        spark.createDataFrame(rows, schema).coalesce(1).write.parquet(str(tmp_path / name / f"b={i}"))
        for f in (tmp_path / name / f"b={i}").glob("*.parquet"):
            f.rename(tmp_path / name / f"{i}.parquet")
            os.utime(tmp_path / name / f"{i}.parquet", (1_700_000_000 + i, 1_700_000_000 + i))
        shutil.rmtree(tmp_path / name / f"b={i}")
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / name))


def test_online_edges_over_batches_in_any_order(spark, tmp_path):
    rng = random.Random(1)
    ops = [(k, rng.choice("RWW"), f"f{rng.randint(0, 4)}", T0 + dt.timedelta(minutes=rng.randint(0, 3000))) for k in range(400)]
    ops.sort(key=lambda o: o[3] + dt.timedelta(minutes=rng.randint(0, 55)))  # up to an hour out of order
    end = (9999, "W", "end", T0 + dt.timedelta(days=40))
    files = [ops[i : i + 80] for i in range(0, 400, 80)] + [[end]]
    micros = lambda t: int((t - dt.datetime(1970, 1, 1)).total_seconds()) * 1_000_000
    want = set()
    for job, kind, f, t in ops:
        before = [(u, j) for j, k, g, u in ops if k == "W" and g == f and u < t and t - u <= dt.timedelta(days=1)]
        if kind == "R" and before and max(before)[1] != job:
            want.add((job, max(before)[1], micros(t), micros(max(before)[0])))
    stream = batches(spark, tmp_path, "job_id long, kind string, file_id string, op_ts timestamp", files, "ops")
    got = run_once(online_edges(stream.withColumn("op_us", F.unix_micros("op_ts")), T_days=1, late="1 hour"), "edges_over_batches")
    assert {tuple(r) for r in got.collect()} == want and len(want) > 60


def test_late_rows_are_left_out(spark, tmp_path):
    at = lambda h: T0 + dt.timedelta(hours=h)
    files = [[(1, "view", at(1))], [(2, "view", at(60))], [(6, "view", at(61))], [(3, "view", at(2)), (4, "view", at(59.5))], [(5, "view", at(200))]]
    stream = batches(spark, tmp_path, "user_id long, event_type string, ts timestamp", files, "views")
    got = {r.start: r.n for r in run_once(counts(stream), "late_views").collect()}
    # The row of hour 2 comes when the watermark is past its day; the one of hour 59.5 is still in time.
    assert got == {at(0): 1, at(48): 3}


def test_interval_join_and_replays(spark, tmp_path):
    at = lambda h: T0 + dt.timedelta(hours=h)
    reads = batches(spark, tmp_path, "job long, file_id string, read_ts timestamp", [[(1, "a", at(5))], [(2, "a", at(30)), (3, "b", at(6))]], "reads")
    writes = batches(spark, tmp_path, "dep_on long, w_file string, write_ts timestamp", [[(7, "a", at(4)), (1, "a", at(3))], [(8, "a", at(5)), (9, "b", at(7))]], "writes")
    got = run_once(interval_edges(reads, writes, "25 hours"), "interval_rows")
    assert {(r.job, r.dep_on) for r in got.collect()} == {(1, 7), (2, 8)}
    twice = batches(spark, tmp_path, "event_id long, ts timestamp", [[(1, at(0)), (1, at(0))], [(1, at(0.5)), (2, at(1))]], "twice")
    assert sorted(r.event_id for r in run_once(distinct_rows(twice, ["event_id"]), "replayed_rows").collect()) == [1, 2]


def test_bucketed_table_and_look_up_by_key(spark, tmp_path):
    sinks.save_bucketed(spark.range(100).withColumnRenamed("id", "k"), "jobdag_bucketed_test", "k", 4)
    t = spark.table("jobdag_bucketed_test")
    assert "Exchange" not in t.groupBy("k").count()._jdf.queryExecution().executedPlan().toString().replace("BroadcastExchange", "")
    spark.sql("drop table jobdag_bucketed_test")
    path = str(tmp_path)
    store.publish({"jobs": spark.range(1000).selectExpr("id job_id", "id * 2 v")}, path, "2024-01-07", by={"jobs": "job_id"})
    found = store.lookup(spark, path, "jobs", job_id=77)
    assert [tuple(r)[:2] for r in found.select("job_id", "v").collect()] == [(77, 154)]
    plan = found._jdf.queryExecution().executedPlan().toString()
    assert "part_" in plan.split("PartitionFilters:")[1].split("]")[0] and "EqualTo(job_id,77)" in plan


def test_sample_by_and_sum_paths(spark):
    df = spark.range(20_000).withColumn("k", F.col("id") % 2)
    n = {r.k: r["count"] for r in df.sampleBy("k", {0: 0.1, 1: 0.5}, seed=3).groupBy("k").count().collect()}
    assert 800 < n[0] < 1200 and 4700 < n[1] < 5300
    jf.register(spark)
    df.withColumn("w", F.lit(0.5)).createOrReplaceTempView("jobdag_weights")
    assert {tuple(r) for r in spark.sql("select k, sum_paths(w) from jobdag_weights group by k").collect()} == {(0, 5000.0), (1, 5000.0)}


def test_what_a_stream_gives_lies_in_files_not_in_the_driver(spark):
    sf = "/root/testdata/sf0.001"
    stream, rows = events_stream(spark, sf), spark.read.parquet(f"{sf}/events.parquet")
    told = run_once(distinct_rows(stream, ["event_id"]), "kept_rows")
    assert told.inputFiles() and told.count() == rows.count()
    told = run_once(counts(stream), "kept_counts", "complete")
    assert told.inputFiles() and sum(r.n for r in told.collect()) == rows.filter("event_type in ('view', 'click')").count()


def test_files_of_one_bucket_keep_apart_online(spark, tmp_path):
    """Several files in one group of state: each read finds the last earlier writer of its own file, ties by the largest job"""
    t0 = dt.datetime(2024, 1, 1)
    rows = [("W", "a", 1, 0), ("W", "b", 2, 1), ("R", "a", 3, 2), ("R", "b", 4, 2), ("W", "a", 5, 2), ("W", "a", 6, 2), ("R", "a", 7, 3), ("R", "b", 8, 30), ("R", "c", 9, 3), ("R", "a", 6, 4)]
    spark.createDataFrame([(j, k, f, t0 + dt.timedelta(hours=h)) for k, f, j, h in rows], "job_id long, kind string, file_id string, op_ts timestamp").coalesce(1).write.parquet(f"{tmp_path}/log")
    stream = spark.readStream.schema("job_id long, kind string, file_id string, op_ts timestamp").parquet(f"{tmp_path}/log")
    got = run_once(online_edges(stream.withColumn("op_us", F.unix_micros("op_ts")), T_days=1, buckets=1), "edges_of_one_bucket")
    assert sorted((r.job, r.dep_on) for r in got.collect()) == [(3, 1), (4, 2), (7, 6)]


def test_interval_join_meets_only_near_rows(spark):
    """The key holds a time slot, so that a read and a write of one busy file far apart never meet"""
    sf = "/root/testdata/sf0.001"
    ev = events_stream(spark, sf).withColumn("f", F.lit("f"))
    reads, writes = ev.select(F.col("event_id").alias("job"), F.col("f").alias("file_id"), F.col("ts").alias("read_ts")), ev.select(F.col("event_id").alias("dep_on"), F.col("f").alias("w_file"), F.col("ts").alias("write_ts"))
    joined = interval_edges(reads, writes, "2 hours")
    assert "w_slot" in joined._jdf.queryExecution().analyzed().toString()
    b = spark.read.parquet(f"{sf}/events.parquet").select("event_id", "ts")
    want = b.alias("r").join(b.alias("w"), F.expr("w.ts < r.ts and w.ts >= r.ts - interval 2 hours")).count()
    assert run_once(joined, "near_rows").count() == want


def test_signatures_make_the_shingles_once(spark):
    """A text's shingles are not made again for each of the hashes, and the minima are those of the plain definition"""
    from jobdag.classify.signature import script_signature

    docs = spark.createDataFrame([(1, "a b c d e f"), (2, "a b"), (3, "b c d e f g h a b c")], "doc_id long, text string")
    signed = script_signature(docs, n_hash=8)
    plain = F.transform(F.sequence(F.lit(1), F.lit(8)), lambda k: F.array_min(F.transform(F.transform("tokens", lambda x: F.xxhash64(x)), lambda x: F.xxhash64(x, k))))
    assert signed.filter(F.col("signature") != plain).count() == 0 and signed.count() == 3
    plan = signed.select("doc_id", "signature")._jdf.queryExecution().optimizedPlan().toString()
    assert "array_min" not in plan and plan.count("array_distinct") == 1
