"""Exact deduplication over a log-structured merge index of text digests (operator 2).

Every task holds its rows' digest entries as a memtable and flushes it as sorted files with a Parquet Bloom filter on the
digest; the tasks' files form up to RUNS runs. Compaction merges TIER runs of a level into one of the next, until one is
left: entries of one digest become one, which counts the rows and keeps the best survivor, the smallest identifier among the
longest texts. Digests with several entries are hits. They are looked up in the runs behind the filters, and the rows they
come from are verified byte by byte: the smallest and the largest normalised text of a digest must be equal; a digest where
they differ is regrouped by the text itself. Texts that hit nothing are normalised and hashed once.

Defined cases: null text counts as empty; null ids come last among survivors; all empty texts form one group; rows that repeat
an id are each a row of their group, of which one stays, also if they are equal in all; an empty table gives an empty
result; further columns are ignored, whatever their names; a text however long is one value of one row.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import broadcast_if_small, materialise

BLANKS = r"[\x20\x09-\x0D]+"


def normalised(text: Column) -> Column:
    return F.regexp_replace(F.coalesce(text, F.lit("")), BLANKS, "")


#: Runs of the first level, at most, and how many runs a compaction merges.
RUNS, TIER = 16, 4
#: What a survivor is chosen by: most code points, then an id at all, then the smallest; the row decides between equal rows.
BEST = "struct(-n_chars AS a, id IS NULL AS b, id AS c, row AS d)"


class DigestIndex:
    """Levels of sorted runs of (digest, group_size, best), over flushed entries (digest, id, n_chars, row)."""

    def __init__(self, spark: SparkSession):
        self.spark = spark
        self.flushed: list[DataFrame] = []
        self.levels: list[list[DataFrame]] = []

    def flush(self, entries: DataFrame) -> DataFrame:
        """Write entries (digest, id, n_chars) as runs, sorted in every file, with a filter on the digest; each row gets a number."""
        numbered = entries.withColumn("run", F.spark_partition_id() % RUNS).sortWithinPartitions("digest")
        row = F.struct(F.lit(len(self.flushed)).alias("flush"), F.monotonically_increasing_id().alias("place"))
        flushed = materialise(numbered.withColumn("row", row), "digest-runs", bloom="digest")
        self.flushed.append(flushed)
        self.levels = self.levels or [[]]
        runs = sorted(r[0] for r in flushed.select("run").distinct().collect())
        single = lambda run: flushed.where(F.col("run") == run).select("digest", F.lit(1).cast("long").alias("group_size"), F.expr(BEST).alias("best"))
        self.levels[0] += [single(r) for r in runs]
        return flushed

    def merged(self, runs: list[DataFrame], level: int) -> DataFrame:
        """One sorted run of several: the counts of a digest are added, the best of its survivors stays."""
        several = reduce(DataFrame.unionByName, runs)
        one = several.groupBy("digest").agg(F.sum("group_size").alias("group_size"), F.min("best").alias("best"))
        return materialise(one.sortWithinPartitions("digest"), f"digest-level-{level}", bloom="digest")

    def compact(self) -> DataFrame:
        """(digest, group_size, best, keep_id): tier by tier, until one run is left."""
        level = 0
        while level == 0 or len(self.levels[level]) > 1:
            runs = self.levels[level]
            self.levels.append([self.merged(runs[i : i + TIER], level + 1) for i in range(0, len(runs), TIER)])
            level += 1
            if not self.levels[level]:
                empty = self.flushed[0].where("false").select("digest", F.lit(1).cast("long").alias("group_size"), F.expr(BEST).alias("best"))
                self.levels[level] = [self.merged([empty], level)]
        return self.levels[-1][0].withColumn("keep_id", F.col("best.c"))

    def entries(self) -> DataFrame:
        return reduce(DataFrame.unionByName, self.flushed)

    def lookup(self, digests: DataFrame) -> DataFrame:
        """The entries of the given digests; where they are few, the scan skips what the filters rule out."""
        return self.entries().join(broadcast_if_small(digests), "digest", "left_semi")

    def contains(self, digests: DataFrame) -> DataFrame:
        """The rows of digests whose digest the index holds."""
        return digests.join(self.entries().select("digest").distinct(), "digest", "left_semi")


def exact_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", digest=lambda c: F.sha2(c, 256)) -> DataFrame:
    """One row per input row: id, keep_id, group_size, kept, text_sha256."""
    spark = docs.sparkSession
    base = docs.select(F.col(id_col).alias("id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    keyed = lambda rows: rows.select("id", normalised(F.col("text")).alias("norm"), F.length("text").cast("long").alias("n_chars")).withColumn("digest", digest(F.col("norm")))
    index = DigestIndex(spark)
    entries = index.flush(keyed(base).select("digest", "id", "n_chars"))
    level = index.compact()
    hits = level.where("group_size > 1").select("digest")
    suspects = broadcast_if_small(materialise(index.lookup(hits).select("id").distinct(), "digest-hits"))
    same_id = base["id"].eqNullSafe(suspects["id"])
    texts = keyed(base.join(suspects, same_id, "left_semi")).join(broadcast_if_small(hits), "digest", "left_semi")
    # Compared by their extremes, combined before the shuffle.
    collided = materialise(texts.groupBy("digest").agg(F.min("norm").alias("lo"), F.max("norm").alias("hi")).where("lo <> hi").select("digest"), "collisions")
    columns = ["id", "row", "group_size", "best", "digest"]
    if collided.isEmpty():
        out = entries.join(level, "digest").select(*columns)
    else:
        sound = entries.join(collided, "digest", "left_anti").join(level, "digest").select(*columns)
        clash = keyed(base).join(collided, "digest", "left_semi")
        split = DigestIndex(spark)
        apart = split.flush(clash.select(F.concat_ws(":", "digest", "norm").alias("digest"), "id", "n_chars"))
        out = sound.unionByName(apart.join(split.compact(), "digest").withColumn("digest", F.substring_index("digest", ":", 1)).select(*columns))
    return out.select(F.col("id").alias(id_col), F.col("best.c").alias("keep_id"), "group_size", (F.col("row") == F.col("best.d")).alias("kept"), F.col("digest").alias("text_sha256"))
