"""Context-free aggregators: blocks found by testing whether two rows share one output."""

from __future__ import annotations

from itertools import count

from pyspark.sql import DataFrame, Observation, Row
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..costs import Meter
from ..functions.mappings import matching, same_rows
from ..operators.base import Transformation
from ..sources.store import IntermediateStore
from .simple import ITEM, _callable

#: Representatives that a round takes at most; rounds double theirs up to it.
MOST_AT_ONCE = 128
#: Pairs that one task tests, so that it groups them in memory.
PAIRS_PER_TASK = 250_000
#: A row beside its name, where the name is its key alone.
ROW = "__row"


def _named(t: Transformation, rows: DataFrame) -> DataFrame:
    """Every row as one value beside its name: its input key where one is declared, else the row itself."""
    struct = lambda columns: F.struct(*[F.col(f"`{c}`") for c in columns])
    return rows.select(struct(t.in_key).alias(ITEM), struct(rows.columns).alias(ROW)) if t.in_key else rows.select(struct(rows.columns).alias(ITEM))


def _alone(t: Transformation, tries: DataFrame, tags: list[str]) -> DataFrame:
    """The tags with `alone`: whether their rows share one output. Outputs are counted before duplicates go, so blocks of
    equal output stay apart."""
    return t.lift(tries, tags).groupBy(*tags).agg((F.count(F.lit(1)) == 1).alias("alone"))


def _one_per_block(t: Transformation, reps: DataFrame, row: str) -> set[int]:
    """Of representatives (rep, their row) the first of each block."""
    other = reps.select(F.col("rep").alias("later"), F.col(row).alias("__other"))
    both = reps.join(F.broadcast(other), F.col("rep") < F.col("later")).select("rep", "later", F.explode(F.array(row, "__other")).alias("x"))
    again = _alone(t, both.select("rep", "later", "x.*"), ["rep", "later"]).where("alone").select("later").distinct()
    return {r.rep for r in reps.select("rep").collect()} - {r.later for r in again.collect()}


def find_blocks(t: Transformation, rows: DataFrame, at_once: int = 16, meter: Meter | None = None, store: IntermediateStore | None = None) -> DataFrame:
    """(item, block): rounds of a few representatives, each open row tested against all of them in one lifted run.

    Context-freeness makes the test of a pair hold for the whole block, so a round first keeps one representative of each
    block. Rows are dealt into tasks by their item once a round, and its pairs are made, run and counted there: pairs are
    never shuffled. A round writes the rows it placed and those still open in folders of their own, so that plans stay
    the same size however many rounds there are; the open rows of the round before go. Duplicates go in the first round.
    An item is named by its input key where the step declares one; else it is the row itself."""
    _callable(t)
    spark = rows.sparkSession
    store = store or IntermediateStore(spark, passing=True)
    tags, row = ([ITEM, ROW], ROW) if t.in_key else ([ITEM], ITEM)
    left, placed = _named(t, rows), []
    schema = T.StructType([T.StructField("rep", T.IntegerType()), *left.schema.fields])
    blocks = T.StructType([left.schema[ITEM], T.StructField("block", left.schema[ITEM].dataType)])
    for n in count():
        seen = Observation()
        # Copies of one item are next to each other in the order of hashes; one of them is enough.
        picked = left.observe(seen, F.count(F.lit(1)).alias("n")).orderBy(F.xxhash64(ITEM)).limit(at_once).collect()
        if not picked:
            break
        reps = [Row(i, *r) for i, r in enumerate(picked)]
        if len(reps) > 1:
            first = _one_per_block(t, spark.createDataFrame(reps, schema), row)
            reps = [r for r in reps if r[0] in first]
        table = F.broadcast(spark.createDataFrame(reps, schema).select("rep", F.col(ITEM).alias("other"), F.col(row).alias("__other")))
        tasks = max(spark.sparkContext.defaultParallelism, -(-seen.get["n"] * len(reps) // PAIRS_PER_TASK))
        dealt = left.repartition(tasks, ITEM)
        dealt = dealt if n else dealt.dropDuplicates([ITEM])
        pair = F.when(F.col(ITEM).eqNullSafe(F.col("other")), F.array(row)).otherwise(F.array(row, "__other"))
        tries = dealt.join(table).select(*tags, "rep", F.explode(pair).alias("x")).select(*tags, "rep", "x.*")
        found = _alone(t, tries, [*tags, "rep"]).groupBy(*tags).agg(F.min(F.when(F.col("alone"), F.col("rep"))).alias("rep"))
        found = found.join(table.select("rep", F.col("other").alias("block")), "rep", "left").select(*tags, "block", F.col("rep").isNull().alias("open"))
        tried = store.save(f"round-{n}", found, folders=["open"])
        if meter is not None:
            calls = tried.count() * len(reps) + len(picked) * (len(picked) - 1) // 2
            meter.add("calls", calls)
            meter.add("reads", calls)
        if n:
            store.drop_folder(f"round-{n - 1}", "open=true")
        placed.append(store.folder(f"round-{n}", "open=false"))
        if (rest := store.folder(f"round-{n}", "open=true")) is None:
            break
        left = spark.read.schema(left.schema).parquet(rest)
        at_once = min(MOST_AT_ONCE, 2 * at_once)
    placed = [p for p in placed if p is not None]
    return spark.read.schema(blocks).parquet(*placed) if placed else spark.createDataFrame([], blocks)


def trace_by_pairing(t: Transformation, wanted: DataFrame, rows: DataFrame, at_once: int = 16, meter: Meter | None = None, blocks: DataFrame | None = None) -> DataFrame:
    """The blocks whose output is wanted. blocks: those of find_blocks, which serve any wanted rows; else they are found here."""
    blocks = find_blocks(t, rows, at_once, meter) if blocks is None else blocks
    if t.in_key:
        named = _named(t, rows).dropDuplicates([ITEM])
        members = named.join(blocks.withColumnRenamed(ITEM, "__of"), F.col(ITEM).eqNullSafe(F.col("__of"))).select("block", f"{ROW}.*")
    else:
        members = blocks.select("block", f"{ITEM}.*")
    hit = same_rows(t.lift(members, ["block"]), wanted, t.out_cols).select("block").distinct()
    return matching(members, ["block"], hit, ["block"], small=True).select(*[f"`{c}`" for c in rows.columns])
