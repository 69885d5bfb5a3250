"""Streams replayed to their end equal their batch twins; files round-trip."""

import datetime as dt

from pyspark.sql import functions as F

from prefroute import catalog, network
from prefroute.operators import preprocess, search

from prefroute.plans import workloads
from prefroute.sources import io
from prefroute.streaming import streams

D = "/root/testdata/sf0.001"


def run(df, sink, tmp_path, mode="append"):
    q = sink(df.writeStream.outputMode(mode).option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True)).start()
    q.awaitTermination()


def test_behaviour_counts(spark, tmp_path):
    steps = workloads.grid_readings(spark, D).select("ts", F.col("k").alias("seg"))
    steps.repartition(3).write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(steps.schema).parquet(str(tmp_path / "in"))
    counts = stream.groupBy("seg").agg(F.count(F.lit(1)).alias("f"))
    target = str(tmp_path / "counts")
    run(counts, lambda w: w.foreachBatch(streams.merge_counts(target)), tmp_path, "complete")
    got = {r.seg: r.f for r in streams.total_counts(spark, target).collect()}
    assert got == {r.seg: r["count"] for r in steps.groupBy("seg").count().collect()}
    windowed = streams.stream_behaviors(stream.withColumn("ts", F.col("ts").cast("timestamp")), "1 day")
    assert windowed.isStreaming and windowed.columns == ["start", "seg", "f"]


def test_model_and_readings_round_trip(spark, tmp_path):
    f = spark.createDataFrame([(1, "A", 5, None, 3, 2.0), (2, "T", 5, 6, 4, 1.0)], "user bigint, kind string, a int, b int, t int, f double")
    io.write_model(f, str(tmp_path / "m"))
    asked = spark.createDataFrame([(2, 4)], "user bigint, t int")
    assert [tuple(r) for r in io.read_model(spark, str(tmp_path / "m"), asked).collect()] == [(2, "T", 5, 6, 4, 1.0)]
    r = workloads.grid_readings(spark, D).select("rid", "user", "ts", "lat", "lng")
    for fmt in ("csv", "json", "parquet"):
        r.write.option("header", True).format(fmt).save(str(tmp_path / fmt))
        assert io.read_readings(spark, str(tmp_path / fmt), fmt).count() == r.count()


def in_order(df, folder, parts=4):
    """df as files in the order of time."""
    rows = sorted(df.collect(), key=lambda r: r.ts)
    step = -(-len(rows) // parts)
    for k in range(parts):
        df.sparkSession.createDataFrame(rows[k * step : (k + 1) * step], df.schema).coalesce(1).write.mode("append").parquet(folder)
    return df.sparkSession.readStream.schema(df.schema).option("maxFilesPerTrigger", 1).parquet(folder)


def test_trips_of_a_stream_equal_those_of_the_table(spark, tmp_path):
    readings = workloads.grid_readings(spark, D).select("user", "rid", F.col("ts").cast("timestamp").alias("ts"), "x_m", "y_m")
    trips = preprocess.segment_trips(readings.withColumn("ts", F.col("ts").cast("timestamp_ntz"))).groupBy("user", "trip").agg(F.min("ts").alias("start"), F.max("ts").alias("end"), F.count(F.lit(1)).alias("n")).collect()
    last = max(r.end for r in trips)
    closed = {(r.user, r.start, r.end, r.n) for r in trips if r.end + dt.timedelta(hours=12) < last - dt.timedelta(hours=3)}
    for name, make in (("session", lambda s: streams.stream_trips(s, "12 hours", "2 hours")), ("state", lambda s: streams.open_trips(s, 43200, "2 hours"))):
        folder = tmp_path / name
        folder.mkdir()
        stream = in_order(readings.select("user", "ts"), str(folder / "in"))
        run(make(stream), lambda w, f=folder: w.format("parquet").option("path", str(f / "out")), folder)
        got = spark.read.parquet(str(folder / "out")).withColumn("start", F.col("start").cast("timestamp_ntz")).withColumn("end", F.col("end").cast("timestamp_ntz")).collect()
        ends = {(r.user, r.start, r.end if name == "state" else r.end - dt.timedelta(hours=12), r.n) for r in got}
        assert len(got) == len(ends) and closed <= ends, name
        assert ends <= {(r.user, r.start, r.end, r.n) for r in trips}, name


def test_repeated_readings_and_the_network(spark, tmp_path):
    readings = workloads.grid_readings(spark, D).select("rid", F.col("ts").cast("timestamp").alias("ts"), F.col("k").alias("start"))
    twice = in_order(readings.unionByName(readings), str(tmp_path / "in"))
    joined = streams.with_network(streams.dedup_readings(twice).withColumn("seg", 100 * F.col("start") + F.when(F.col("start") % 10 < 9, F.col("start") + 1).otherwise(F.col("start") - 1)).select("rid", "seg"), network.lattice(spark, 10, 1000.0))
    run(joined, lambda w: w.format("parquet").option("path", str(tmp_path / "out")), tmp_path)
    got = spark.read.parquet(str(tmp_path / "out"))
    assert got.count() == got.select("rid").distinct().count() == readings.count()


def test_routes_for_a_stream_of_queries(spark, tmp_path):
    f, net, q = catalog.toy_inputs(spark)
    io.write_model(f, str(tmp_path / "model"))
    q.write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(q.schema).parquet(str(tmp_path / "in"))
    run(stream, lambda w: w.foreachBatch(streams.answer_queries(spark, str(tmp_path / "model"), net, str(tmp_path / "out"), 1.0)), tmp_path)
    got, want = spark.read.parquet(str(tmp_path / "out")).first(), search.dijkstra_batch(f, net, q, 1.0).first()
    assert got.path == want.path == [12, 25, 56] and got.cost == want.cost


def test_segments_tables_and_routes_as_files(spark, tmp_path):
    (tmp_path / "net.json").write_text('{"properties": {"seg": 12, "start": 1, "end": 2, "length_m": 4.0}}\n{"type": "other"}\n')
    assert [tuple(r) for r in io.read_segments_json(spark, str(tmp_path / "net.json")).collect()] == [(12, 1, 2, 4.0)]
    answers = spark.createDataFrame([(1, [12, 25]), (2, None)], "qid bigint, path array<int>")
    for fmt in ("csv", "json", "parquet"):
        io.save_routes(answers, str(tmp_path / fmt), fmt)
        got = {r.qid: r.path for r in spark.read.option("header", True).option("inferSchema", True).format(fmt).load(str(tmp_path / fmt)).collect()}
        assert got[1] == ("12 25" if fmt == "csv" else [12, 25]), fmt
    spark.sql("drop table if exists prefroute_counts")
    io.save_bucketed(spark.range(50).withColumnRenamed("id", "user"), "prefroute_counts", buckets=4)
    assert spark.table("prefroute_counts").count() == 50
    assert "Exchange" not in spark.table("prefroute_counts").groupBy("user").count()._jdf.queryExecution().executedPlan().toString().split("AdaptiveSparkPlan")[0]
    spark.sql("drop table prefroute_counts")
