"""Shared helpers: written tables in the session's shared folder, size-checked broadcasts, prefix ranks."""

from __future__ import annotations

import atexit
import contextlib
import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

#: A side is broadcast only when its counted rows stay below this.
BROADCAST_ROWS = 200_000

_written: list[tuple[SparkSession, str]] = []
_path_of: dict[int, str] = {}


def load(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


#: Rows that go to Python at a time: whole texts are long, and workers share an executor's memory.
BATCH_ROWS = 500


def modest_batches(spark: SparkSession, rows: int = BATCH_ROWS) -> None:
    """Lower the session's Arrow batch size (a runtime setting) to `rows`, if it is larger."""
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if int(spark.conf.get(key)) > rows:
        spark.conf.set(key, str(rows))


def shared_folder(spark: SparkSession) -> str:
    """The folder all executors share (spark.checkpoint.dir); a local one only where that setting is unset and all run on one machine."""
    folder = spark.conf.get("spark.checkpoint.dir", None)
    if not folder:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        folder = tempfile.mkdtemp(prefix="corpus-tables-")
        spark.conf.set("spark.checkpoint.dir", folder)
    return folder.rstrip("/")


@contextlib.contextmanager
def released_shuffles(spark: SparkSession):
    """Within it, a query's shuffle files go when the query ends (a runtime setting, put back afterwards)."""
    key = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
    before = spark.conf.get(key, None)
    if before is None:
        yield
        return
    spark.conf.set(key, "true")
    try:
        yield
    finally:
        spark.conf.set(key, before)


def materialise(df: DataFrame, name: str, bloom: str | None = None) -> DataFrame:
    """Write df as Parquet in the shared folder and reread it: cuts lineage and survives lost executors.

    The files go when the driver's Python ends; the shuffles behind them go at once."""
    spark = df.sparkSession
    path = f"{shared_folder(spark)}/{name}-{uuid.uuid4().hex}"
    writer = df.write
    if bloom:
        # Sized by what a file holds: fixed at its most, a filter is a megabyte in every small file.
        writer = writer.option(f"parquet.bloom.filter.enabled#{bloom}", "true").option("parquet.bloom.filter.adaptive.enabled", "true")
    with released_shuffles(spark):
        writer.parquet(path)
    _written.append((spark, path))
    out = spark.read.schema(df.schema).parquet(path)
    _path_of[id(out)] = path
    return out


def _delete(spark: SparkSession, path: str) -> None:
    where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


def release(df: DataFrame) -> None:
    """Delete the files of a materialised table that nothing reads any more, what is still lazy included."""
    path = _path_of.pop(id(df))
    _written.remove((df.sparkSession, path))
    _delete(df.sparkSession, path)


@atexit.register
def _remove_written() -> None:
    for spark, path in _written:
        try:
            _delete(spark, path)
        except Exception:  # the session has ended: its folder is the owner's to clear
            return


def broadcast_if_small(df: DataFrame, rows: int = BROADCAST_ROWS) -> DataFrame:
    """Broadcast df if its counted rows are at most `rows`; beyond that the join shuffles (AQE splits skewed keys)."""
    return F.broadcast(df) if df.limit(rows + 1).count() <= rows else df


def whole_id(id_col: str) -> list[Column]:
    """An id as (key, no_id), neither ever null: a null beside it would make a batch's ids floats in Python, which hold 53 bits."""
    return [F.coalesce(F.col(id_col).cast("long"), F.lit(0)).alias("key"), F.col(id_col).isNull().alias("no_id")]


def with_id(df: DataFrame, id_col: str) -> DataFrame:
    """df with (key, no_id) as the id again, in first place."""
    return df.select(F.when(~F.col("no_id"), F.col("key")).alias(id_col), *[c for c in df.columns if c not in ("key", "no_id")])


def spread(key: Column, buckets: int | Column) -> Column:
    """A bucket number for key, even for null keys."""
    return F.pmod(F.xxhash64(key), F.lit(buckets) if isinstance(buckets, int) else buckets).cast("long")


def salted_offsets(rows: DataFrame, keys: list[str], bucket: str, amount: Column, name: str) -> DataFrame:
    """Per (keys, bucket): how much the lower buckets of the same keys hold.

    Pre-aggregated before the shuffle, so a hot key costs one row per bucket."""
    sums = rows.groupBy(*keys, bucket).agg(amount.alias("_amount"))
    before = Window.partitionBy(*keys).orderBy(bucket).rowsBetween(Window.unboundedPreceding, -1)
    return sums.withColumn(name, F.coalesce(F.sum("_amount").over(before), F.lit(0))).drop("_amount")
