"""General aggregators: the smallest subset that makes the wanted output and whose complement makes the rest."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..costs import Meter
from ..errors import NotInOutput, SearchBudgetExceeded
from ..operators.base import Transformation
from .simple import _callable


def trace_by_subset_search(t: Transformation, wanted: DataFrame, rows: DataFrame, max_items: int = 18, prune: str = "safe", meter: Meter | None = None) -> DataFrame:
    """Subsets by size, each layer one lifted run over masks.

    prune="safe" tries every subset of a layer. prune="printed" grows only supersets once a subset gives the
    wanted output but its complement fails, and, should that end empty, goes on with the full search."""
    _callable(t)
    spark, cols = rows.sparkSession, rows.columns
    items = rows.distinct().limit(max_items + 1).collect()
    n = len(items)
    if n > max_items:
        raise SearchBudgetExceeded(f"{t.name}: over {max_items} rows to search; declare a key, a mapping or context-freeness")
    ordered = sorted(items, key=repr)
    table = F.broadcast(spark.createDataFrame([(i, *r) for i, r in enumerate(ordered)], rows.select(F.lit(0).alias("__i"), *cols).schema)) if n else None
    signature = lambda df, by: df.groupBy(*by).agg(F.array_sort(F.collect_set(F.struct(*t.out_cols))).alias("__out"))
    target = wanted.select(*t.out_cols).distinct()
    every = t(rows).select(*t.out_cols).distinct()
    if target.join(every, [target[c].eqNullSafe(every[c]) for c in t.out_cols], "left_anti").limit(1).count():
        raise NotInOutput(f"{t.name}: a traced row is no output")
    rest = every.join(target, [every[c].eqNullSafe(target[c]) for c in t.out_cols], "left_anti")
    goal = target.agg(F.array_sort(F.collect_set(F.struct(*t.out_cols))).alias("__want"))
    left = rest.agg(F.array_sort(F.collect_set(F.struct(*t.out_cols))).alias("__rest"))
    calls = reads = 0

    def layer(k: int, supersets_of: list[int]) -> tuple[int | None, list[int]]:
        nonlocal calls, reads
        masks = spark.range(1 << n).where(F.bit_count("id") == k)
        if supersets_of:
            masks = masks.where(" OR ".join(f"(id & {m}L) = {m}L" for m in supersets_of))
        masks = masks.select(F.col("id").alias("__mask"))
        tried = masks.count()
        calls, reads = calls + 2 * tried, reads + tried * n  # both sides of a subset are run, and hold all rows together
        sides = masks.join(table).withColumn("__in", F.expr("cast(shiftright(__mask, __i) & 1 AS int)"))
        outs = signature(t.lift(sides.select("__mask", "__in", *cols), ["__mask", "__in"]), ["__mask", "__in"])
        inside = masks.join(outs.where("__in = 1"), "__mask", "left").join(F.broadcast(goal)).where(F.coalesce("__out", F.filter("__want", lambda x: F.lit(False))) == F.col("__want")).select("__mask")
        outside = outs.where("__in = 0").select("__mask", "__out")
        both = inside.join(outside, "__mask", "left").join(F.broadcast(left)).select("__mask", (F.coalesce("__out", F.filter("__rest", lambda x: F.lit(False))) == F.col("__rest")).alias("ok")).collect()
        good = sorted(r[0] for r in both if r["ok"])
        return (good[0] if good else None), [r[0] for r in both if not r["ok"]]

    def search(printed: bool) -> int | None:
        grow: list[int] = []
        for k in range(1, n + 1):
            mask, failed = layer(k, grow if printed else [])
            if mask is not None:
                return mask
            if printed and failed and not grow:
                grow = failed
        return None

    mask = search(prune == "printed") if n and target.limit(1).count() else 0
    if mask is None and prune == "printed":
        mask = search(False)
    if meter is not None:
        meter.add("calls", calls)
        meter.add("reads", reads)
    picked = [r for i, r in enumerate(ordered) if (mask or 0) >> i & 1]
    return spark.createDataFrame(picked, rows.schema)
