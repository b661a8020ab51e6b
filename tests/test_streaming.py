from pyspark.sql import functions as F

from rowtrace.operators import Transformation
from rowtrace.plans import Pipeline
from rowtrace.streaming import session_step, sliding_steps, source_stream, stream_load, tumbling_step
from rowtrace.streaming.windows import windowed_counts
from rowtrace.tracers import trace
from rowtrace.traits import Trait


def events(spark, smoke):
    return spark.read.parquet(f"{smoke}/events.parquet").select("event_id", F.col("ts").cast("timestamp").alias("ts"), "user_id", "event_type", "value")


def test_streamed_rows_are_traced_as_accepted(spark, smoke, tmp_path):
    rows, folder = events(spark, smoke), str(tmp_path / "in")
    rows.repartition(3).write.parquet(folder)
    step = tumbling_step({"n": "count(1)"}, "DAY")
    assert isinstance(step, Transformation) and step.best is Trait.FORWARD_KEY
    load = stream_load(source_stream(spark, folder, rows.schema, watermark="60 days", per_trigger=1), step, dedupe_by=["event_id", "ts"])
    assert load.accepted().count() == rows.count()
    wanted = load.output().where("event_type = 'click'").limit(3)
    found = load.trace(wanted)
    batch = trace(step, wanted, rows).lineage
    assert sorted(r.event_id for r in found.collect()) == sorted(r.event_id for r in batch.collect())
    assert load.output().count() == step(rows).count()


def test_plain_streaming_counts(spark, smoke, tmp_path):
    rows, folder = events(spark, smoke), str(tmp_path / "in")
    rows.write.parquet(folder)
    stream = windowed_counts(source_stream(spark, folder, rows.schema))
    q = stream.writeStream.outputMode("append").format("memory").queryName("counts").option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start()
    q.awaitTermination()
    assert spark.sql("SELECT * FROM counts").count() > 0


def test_sliding_windows(spark, smoke):
    rows = events(spark, smoke)
    pipe = Pipeline(sliding_steps({"n": "count(1)"}, 3))
    out = pipe.run(rows).orderBy("window_start", "event_type").limit(1)
    n = out.first().n
    assert pipe.trace_stepwise(out, rows).lineage.count() == n


def test_sessions(spark):
    rows = spark.createDataFrame([(1, 7, 0), (2, 7, 50), (3, 7, 500), (4, 8, 60)], "event_id long, user_id long, at long")
    t = session_step({"n": "count(1)", "first": "min(at)"}, 100, ("event_id", "user_id", "at"))
    wanted = t(rows).where("user_id = 7 AND n = 2")
    assert sorted(r.event_id for r in trace(t, wanted, rows).lineage.collect()) == [1, 2]
