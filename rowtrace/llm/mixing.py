"""Mixing sources to target weights by proportionate-fair scheduling (operator 1).

A source's documents are cut into blocks of equal size on a running sum over the whole source. While all
sources last, block i of a source with share w is released at slot floor(i / w) and due by slot
ceil((i + 1) / w); when a source runs out, the shares of the rest scale up, which bends these times and
nothing else. All of it is integer arithmetic over the exact values of the weights, so no rounding error
repeats. Earliest deadline first over the released blocks keeps every source within one block of its
share at every slot. The driver plans one number per block, not per row; the plan is a table, and a
document finds its slot by a join.

Running sums are taken within hash buckets of a source and put together by the buckets' sizes, so that no
task ever holds a whole source.

Defined cases: null sources form one source; null texts weigh nothing but keep their row; a document
longer than a block fills several block numbers; rows that repeat an id are all placed; sources without
a target get none until the others run out; very long texts count by their length alone; an empty table gives an empty
result; further columns are ignored, whatever their names, and laid out with their rows (`at` puts slot and place in the
stead of columns of these names).
"""

from __future__ import annotations

import heapq
from bisect import bisect_left
from collections.abc import Iterator
from fractions import Fraction
from functools import reduce
from itertools import accumulate, islice
from math import lcm

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import broadcast_if_small, materialise, salted_offsets, spread

#: Sources beyond this are refused: the plan of a frame is made on the driver and must stay small.
MAX_SOURCES = 100_000
MAX_BUCKETS = 1 << 20
#: Rows of the plan (of `frame` blocks each) that go by broadcast; more go by the shuffled way.
PLAN_ROWS = 2_000


def whole_parts(weights: dict[str, float], frame: int) -> dict[str, int]:
    """Weights as whole slots of a frame, by largest remainder, at least one slot each."""
    frame = max(frame, len(weights))
    total = sum(weights.values())
    shares = {s: w * frame / total for s, w in weights.items()}
    parts = {s: max(1, int(x)) for s, x in shares.items()}
    order = sorted(shares, key=lambda s: (int(shares[s]) - shares[s], s))
    while (spare := frame - sum(parts.values())) > 0:
        for s in order[:spare]:
            parts[s] += 1
    while (over := sum(parts.values()) - frame) > 0:
        for s in sorted((s for s in parts if parts[s] > 1), key=lambda s: shares[s] - parts[s])[:over]:
            parts[s] -= 1
    return parts


def windows(blocks: dict[str, int], weights: dict[str, Fraction]) -> dict[str, Iterator[tuple[int, int]]]:
    """(release, deadline) of each source's blocks in order, slots counted from 0.

    With rates proportional to the weights, a source of n blocks ends at time n / w. Up to time v, the sources
    that end sooner have had all their blocks and each other one w v: that sum is the slot of time v."""
    scale = lcm(*(w.denominator for w in weights.values()))
    rate = {s: int(weights[s] * scale) for s in blocks}
    order = sorted(((n / rate[s], n, rate[s]) for s, n in blocks.items()))
    near, ends = [x[0] for x in order], [x[1:] for x in order]
    for k in range(1, len(ends)):  # floats sort nearly; whole numbers settle what is close
        at = k
        while at and ends[at][0] * ends[at - 1][1] < ends[at - 1][0] * ends[at][1]:
            ends[at - 1], ends[at] = ends[at], ends[at - 1]
            at -= 1
    before = [0, *accumulate(n for n, _ in ends)]
    after = [sum(rate.values())]
    for _, w in ends:
        after.append(after[-1] - w)

    def of(w: int, n: int) -> Iterator[tuple[int, int]]:
        release = 0
        for i in range(1, n + 1):
            k = bisect_left(near, i / w)
            while k and ends[k - 1][0] * w > i * ends[k - 1][1]:
                k -= 1
            while k < len(ends) and ends[k][0] * w < i * ends[k][1]:
                k += 1
            whole, rest = divmod(i * after[k], w)
            yield release, before[k] + whole + (rest > 0)
            release = before[k] + whole

    return {s: of(rate[s], n) for s, n in blocks.items()}


def scheduled(blocks: dict[str, int], weights: dict[str, Fraction]) -> Iterator[tuple[str, int, int, int]]:
    """(source, block, release, deadline) of slot 0, 1, ...: earliest deadline first among the released blocks."""
    left = windows(blocks, weights)
    waiting = [(*next(of), s, 0) for s, of in left.items()]
    heapq.heapify(waiting)
    ready: list[tuple[int, str, int, int]] = []
    for t in range(sum(blocks.values())):
        while waiting and waiting[0][0] <= t:
            r, d, s, i = heapq.heappop(waiting)
            heapq.heappush(ready, (d, s, i, r))
        d, s, i, r = heapq.heappop(ready)
        yield s, i, r, d
        if i + 1 < blocks[s]:
            r, d = next(left[s])
            heapq.heappush(waiting, (r, d, s, i + 1))


def frame_schedule(parts: dict[str, int]) -> list[str]:
    """The source served in each slot of a frame in which every source has its whole parts."""
    return [s for s, *_ in scheduled(parts, {s: Fraction(n) for s, n in parts.items()})]


def plan_phases(blocks: dict[str, int], weights: dict[str, float], frame: int) -> list[tuple]:
    """The rows of plan_rows at once."""
    return list(plan_rows(blocks, weights, frame))


def plan_rows(blocks: dict[str, int], weights: dict[str, float], frame: int) -> Iterator[tuple]:
    """(source, first block, end block, slots, releases, deadlines), at most `frame` blocks in each row.

    The sources with a target come first, then, in equal shares, those without."""
    start = 0
    aimed = {s: n for s, n in blocks.items() if n > 0 and weights.get(s, 0.0) > 0}
    for group in (aimed, {s: n for s, n in blocks.items() if n > 0 and s not in aimed}):
        held: dict[str, list[tuple[int, int, int]]] = {s: [] for s in group}
        for t, (s, i, r, d) in enumerate(scheduled(group, {s: Fraction(weights[s]) if group is aimed else Fraction(1) for s in group}), start):
            held[s].append((t, start + r, start + d))
            if len(held[s]) == frame or i + 1 == group[s]:
                slots, releases, deadlines = map(list, zip(*held[s]))
                yield s, i + 1 - len(slots), i + 1, slots, releases, deadlines
                held[s] = []
        start += sum(group.values())


def mix_sources(
    docs: DataFrame,
    weights: dict[str, float] | None = None,
    temperature: float = 0.5,
    id_col: str = "doc_id",
    source_col: str = "source",
    text_col: str = "text",
    block_chars: int = 65_536,
    frame: int = 1_024,
    rows_per_bucket: int = 512,
) -> DataFrame:
    """One row per input row: id, source, block, release, deadline, slot, place (order within the block's slot).

    weights: target shares by source; by default each source's size to the power `temperature`.
    release and deadline are the block's window, counted in slots like slot itself. frame: blocks in a row of the plan."""
    spark = docs.sparkSession
    base = docs.select(F.col(id_col).alias("_id"), F.coalesce(F.col(source_col).cast("string"), F.lit("")).alias("_source"), F.coalesce(F.length(text_col), F.lit(0)).cast("long").alias("_size"))
    rows = base.count()
    buckets = min(MAX_BUCKETS, max(1, rows // rows_per_bucket))
    base = base.withColumn("_bucket", spread(F.col("_id"), buckets))
    within = Window.partitionBy("_source", "_bucket").orderBy("_id", "_size").rowsBetween(Window.unboundedPreceding, -1)
    local = materialise(base.withColumn("_local", F.coalesce(F.sum("_size").over(within), F.lit(0))), "mix-blocks")
    offsets = materialise(salted_offsets(local, ["_source"], "_bucket", F.sum("_size"), "_offset"), "mix-offsets")
    before = F.col("_offset") + F.col("_local")
    cut = local.join(offsets, ["_source", "_bucket"]).select("_id", "_source", "_size", before.alias("_before"), F.floor(before / block_chars).alias("block"))
    totals = cut.groupBy("_source").agg(F.max("block").alias("last"), F.sum("_size").alias("size"))
    found = totals.limit(MAX_SOURCES + 1).collect()
    if len(found) > MAX_SOURCES:
        raise ValueError(f"more than {MAX_SOURCES} sources: map them to fewer groups first")
    target = weights if weights is not None else {r["_source"]: float(max(1, r["size"])) ** temperature for r in found}
    blocks = {r["_source"]: max(r["last"] + 1, -(-r["size"] // block_chars)) for r in found}
    plan = plan_table(spark, plan_rows(blocks, target, frame))
    placed = cut.withColumn("_part", F.expr(f"block div {frame}")).join(broadcast_if_small(plan, PLAN_ROWS), ["_source", "_part"])
    at = (F.col("block") - F.col("_first") + 1).cast("int")
    planned = [F.element_at(f"_{c}s", at).alias(c) for c in ("release", "deadline", "slot")]
    return placed.select(F.col("_id").alias(id_col), F.col("_source").alias("source"), "block", *planned, (F.col("_before") - F.col("block") * block_chars).cast("long").alias("place"))


PLAN = "_source string, _first long, _end long, _slots array<long>, _releases array<long>, _deadlines array<long>, _part long"


def plan_table(spark: SparkSession, plan: Iterator[tuple], rows: int = 10_000) -> DataFrame:
    """The plan as a written table, sent in parts of `rows` rows; a source's rows are numbered by _part."""
    at: dict[str, int] = {}
    parts = []
    while held := list(islice(plan, rows)):
        numbered = []
        for row in held:
            numbered.append((*row, at.get(row[0], 0)))
            at[row[0]] = at.get(row[0], 0) + 1
        parts.append(materialise(spark.createDataFrame(numbered, PLAN), "mix-plan"))
    return reduce(DataFrame.unionByName, parts) if parts else spark.createDataFrame([], PLAN)


def mixed_order(docs: DataFrame, id_col: str = "doc_id", at: bool = False, **how) -> DataFrame:
    """docs with all rows and columns, laid out in the order of the schedule: range-partitioned and sorted by slot.

    at: keep slot and place as columns."""
    order = mix_sources(docs, id_col=id_col, **how).groupBy(F.col(id_col).alias("__mix_key")).agg(F.min(F.struct("slot", "place")).alias("__mix_at"))
    joined = docs.join(order, docs[id_col].eqNullSafe(order["__mix_key"]), "left")
    keys = [F.col("__mix_at.slot"), F.col("__mix_at.place"), F.col("__mix_key")]
    laid = joined.repartitionByRange(*keys).sortWithinPartitions(*keys)
    return (laid.withColumns({"slot": F.col("__mix_at.slot"), "place": F.col("__mix_at.place")}) if at else laid).drop("__mix_key", "__mix_at")
