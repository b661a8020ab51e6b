"""Tumbling, sliding and session windows as transformations, and as streaming loads.

A watermark drops late rows by arrival, which no later run repeats: the rows that were accepted are saved batch by
batch, and traces read these.
"""

from __future__ import annotations

import uuid
from collections.abc import Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.streaming import StreamingQuery

from ..errors import NotTraceable
from ..functions.mappings import matching
from ..operators import Transformation, flat_map_rows, fold_groups, gap_groups
from ..sources.store import shared_folder

EVENTS = ("event_id", "ts", "user_id", "event_type", "value")


def source_stream(spark: SparkSession, folder: str, schema, at: str = "ts", watermark: str = "1 hour", per_trigger: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", per_trigger).parquet(folder).withWatermark(at, watermark)


def tumbling_step(aggs: dict[str, str], unit: str = "HOUR", by: Sequence[str] = ("event_type",), columns: Sequence[str] = EVENTS, at: str = "ts") -> Transformation:
    """One window per row: a fold whose key is the truncated time, so one scan traces it."""
    return fold_groups("tumbling windows", {**{b: b for b in by}, "window_start": f"date_trunc('{unit}', {at})"}, aggs, columns)


def sliding_steps(aggs: dict[str, str], hours: int = 3, by: Sequence[str] = ("event_type",), columns: Sequence[str] = EVENTS, at: str = "ts", key: Sequence[str] = ("event_id",)) -> list[Transformation]:
    """A row is in several windows: expanded to one row per window, then folded; both steps trace exactly."""
    starts = f"transform(sequence(0, {hours - 1}), i -> struct(date_trunc('HOUR', {at}) - make_interval(0, 0, 0, 0, i) AS window_start))"
    outs = [*columns, "window_start"]
    return [flat_map_rows("to windows", starts, columns, outs, key, {c: c for c in columns}), fold_groups("sliding windows", {**{b: b for b in by}, "window_start": "window_start"}, aggs, outs)]


def session_step(aggs: dict[str, str], gap_seconds: float, columns: Sequence[str], by: str = "user_id", at: str = "at") -> Transformation:
    """Sessions by gaps over an epoch-seconds column; blocks depend on third rows."""
    return gap_groups("sessions", by, at, gap_seconds, aggs, columns)


class IndexedLoad:
    """A streaming load that saves, batch by batch, the accepted rows beside the output key each one goes to, sorted by
    that key with a Bloom filter on it: an index from output to input that grows with the stream. A batch that is tried
    again replaces its own files. Steps without a map onto their output key have rows alone."""

    def __init__(self, spark: SparkSession, step: Transformation, root: str | None = None):
        self.spark, self.step = spark, step
        self.root = root or f"{shared_folder(spark)}/stream-{uuid.uuid4().hex}"
        self.schema = None
        self.map = step.forward_key()
        self.keys = [f"__to{i}" for i in range(len(self.map.exprs))] if self.map is not None else []

    def _save(self, batch: DataFrame, batch_id: int) -> None:
        self.schema = batch.schema
        keyed = batch.withColumns({k: F.expr(e) for k, e in zip(self.keys, self.map.exprs, strict=True)}).sortWithinPartitions(*self.keys) if self.keys else batch
        writer = keyed.write.mode("overwrite")
        for k in self.keys:
            writer = writer.option(f"parquet.bloom.filter.enabled#{k}", "true")
        writer.parquet(f"{self.root}/accepted/batch={batch_id}")

    def start(self, stream: DataFrame) -> StreamingQuery:
        self.schema = stream.schema
        return stream.writeStream.foreachBatch(self._save).option("checkpointLocation", f"{self.root}/progress").trigger(availableNow=True).start()

    def indexed(self) -> DataFrame:
        """Accepted rows with the batch they came in and the output key they went to."""
        keyed = self.spark.createDataFrame([], self.schema)
        keyed = keyed.withColumns({k: F.expr(e) for k, e in zip(self.keys, self.map.exprs, strict=True)}) if self.keys else keyed
        return self.spark.read.schema(T.StructType([*keyed.schema.fields, T.StructField("batch", T.LongType())])).parquet(f"{self.root}/accepted")

    def accepted(self) -> DataFrame:
        return self.indexed().select(*self.schema.names)

    def output(self) -> DataFrame:
        return self.step(self.accepted())

    def trace(self, wanted: DataFrame) -> DataFrame:
        """By the index where there is one: the scan reads the key columns and skips what the wanted keys cannot be in."""
        from ..tracers.dispatch import trace

        if self.keys:
            return matching(self.indexed(), self.keys, wanted, [f"`{o}`" for o in self.map.outputs]).select(*self.schema.names)
        return trace(self.step, wanted, self.accepted()).lineage

    def trace_batches(self, wanted: DataFrame) -> DataFrame:
        """(batch, rows): the batches that the lineage came in."""
        if not self.keys:
            raise NotTraceable(f"{self.step.name}: no map onto its output key, so batches hold no index")
        return matching(self.indexed(), self.keys, wanted, [f"`{o}`" for o in self.map.outputs]).groupBy("batch").agg(F.count(F.lit(1)).alias("rows"))


def stream_load(stream: DataFrame, step: Transformation, dedupe_by: Sequence[str] = ()) -> IndexedLoad:
    """Run all that is available; rows repeated within the watermark are dropped by key."""
    load = IndexedLoad(stream.sparkSession, step)
    rows = stream.dropDuplicatesWithinWatermark(list(dedupe_by)) if dedupe_by else stream
    load.start(rows).awaitTermination()
    return load


def windowed_counts(stream: DataFrame, at: str = "ts", by: str = "event_type", every: str = "1 hour") -> DataFrame:
    """The plain streaming aggregate, for append-mode sinks."""
    return stream.groupBy(F.window(at, every), by).agg(F.count(F.lit(1)).alias("n"))
