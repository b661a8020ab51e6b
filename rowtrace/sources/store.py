"""Saved intermediate sets: Parquet folders in the session's shared folder, with a manifest."""

from __future__ import annotations

import atexit
import tempfile
import uuid
from collections.abc import Sequence

from pyspark.sql import DataFrame, SparkSession

from ..errors import LineageError, MissingIntermediate

_passing: list[tuple[SparkSession, str]] = []


def shared_folder(spark: SparkSession) -> str:
    """spark.checkpoint.dir of the session. Where it is unset, a local folder, on one machine alone: executors
    elsewhere would not see it."""
    folder = spark.conf.get("spark.checkpoint.dir", None)
    if not folder:
        if not spark.sparkContext.master.startswith("local"):
            raise LineageError("set spark.checkpoint.dir to a folder that all executors share")
        folder = tempfile.mkdtemp(prefix="lineage-sets-")
        spark.conf.set("spark.checkpoint.dir", folder)
    return folder.rstrip("/")


def exists(spark: SparkSession, path: str) -> bool:
    where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).exists(where)


def _delete(spark: SparkSession, path: str) -> None:
    where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


def written(df: DataFrame, name: str) -> DataFrame:
    """df written to the shared folder and reread: one run of its plan, kept if executors go. The files go when the
    driver's Python ends."""
    spark = df.sparkSession
    path = f"{shared_folder(spark)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    _passing.append((spark, path))
    return spark.read.schema(df.schema).parquet(path)


@atexit.register
def _remove_passing() -> None:
    for spark, path in _passing:
        try:
            _delete(spark, path)
        except Exception:  # the session has ended: its folder is the owner's to clear
            return


class IntermediateStore:
    """Sets by step number or name. Saved columns may be fewer than the step's; rows are clustered by what tracing looks up."""

    def __init__(self, spark: SparkSession, root: str | None = None, passing: bool = False):
        """passing: the sets serve one trace, and go when the driver's Python ends."""
        self.spark = spark
        self.root = root or f"{shared_folder(spark)}/sets-{uuid.uuid4().hex}"
        if passing:
            _passing.append((spark, self.root))
        self.sets: dict[int | str, dict] = {}

    def save(self, step: int | str, df: DataFrame, columns: Sequence[str] | None = None, cluster_by: Sequence[str] = (), folders: Sequence[str] = ()) -> DataFrame:
        """folders: columns whose values get folders of their own, which may be read and dropped apart."""
        picked = df.select(*columns) if columns else df
        if cluster_by:
            picked = picked.repartitionByRange(*cluster_by).sortWithinPartitions(*cluster_by)
        path = f"{self.root}/{step}-{uuid.uuid4().hex[:8]}"
        picked.write.partitionBy(*folders).parquet(path)
        self.sets[step] = {"path": path, "schema": picked.schema, "columns": picked.columns, "cluster_by": list(cluster_by)}
        return self.read(step)

    def read(self, step: int | str) -> DataFrame:
        if step not in self.sets:
            raise MissingIntermediate(f"the input of step {step} was not saved")
        return self.spark.read.schema(self.sets[step]["schema"]).parquet(self.sets[step]["path"])

    def folder(self, step: int | str, name: str) -> str | None:
        """The path of one folder of a set, such as open=true; None if no row went there."""
        path = f"{self.sets[step]['path']}/{name}"
        return path if exists(self.spark, path) else None

    def drop_folder(self, step: int | str, name: str) -> None:
        _delete(self.spark, f"{self.sets[step]['path']}/{name}")

    def __contains__(self, step: int | str) -> bool:
        return step in self.sets

    def bytes_of(self, step: int | str) -> int:
        where = self.spark.sparkContext._jvm.org.apache.hadoop.fs.Path(self.sets[step]["path"])
        return where.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).getContentSummary(where).getLength()

    def drop(self, step: int | str) -> None:
        _delete(self.spark, self.sets.pop(step)["path"])

    def clear(self) -> None:
        for step in list(self.sets):
            self.drop(step)

    def manifest(self, count: bool = False) -> list[dict]:
        return [{"step": s, "columns": m["columns"], "cluster_by": m["cluster_by"], "bytes": self.bytes_of(s), **({"rows": self.read(s).count()} if count else {})} for s, m in sorted(self.sets.items(), key=lambda x: str(x[0]).zfill(9))]
