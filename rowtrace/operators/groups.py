"""Grouping steps: folds, pivots, nests, grouping sets, duplicate removal."""

from __future__ import annotations

from collections.abc import Callable, Sequence

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.mappings import BackwardMap, ForwardMap
from ..traits import Trait
from .base import Transformation


def fold_groups(name: str, by: dict[str, str], aggs: dict[str, str], columns: Sequence[str], keep_keys: bool = True) -> Transformation:
    """Group by expressions and aggregate. Dropping the keys leaves a context-free aggregator."""
    def run(df: DataFrame, tags: list[str]) -> DataFrame:
        keys = [F.expr(e).alias(o) for o, e in by.items()]
        folded = [F.expr(e).alias(o) for o, e in aggs.items()]
        grouped = df.groupBy(*tags, *keys)
        out = grouped.agg(*folded) if folded else grouped.agg(F.lit(1).alias("__n")).drop("__n")
        return out if keep_keys else out.select(*tags, *aggs)

    out_cols = (*by, *aggs) if keep_keys else tuple(aggs)
    maps = (ForwardMap(tuple(by.values()), tuple(by)),) if keep_keys else ()
    return Transformation(name, lambda df: run(df, []), frozenset() if keep_keys else frozenset({Trait.CONTEXT_FREE}), tuple(columns), out_cols, (), tuple(by) if keep_keys else None, maps, (), run, complete=True)


def fold_all(name: str, aggs: dict[str, str], columns: Sequence[str]) -> Transformation:
    """One row for everything; none for empty input, which a bare global aggregate would not give."""

    def run(df: DataFrame, tags: list[str]) -> DataFrame:
        return df.groupBy(*tags, F.lit(1).alias("__all")).agg(*[F.expr(e).alias(o) for o, e in aggs.items()]).drop("__all")

    return Transformation(name, lambda df: run(df, []), frozenset(), tuple(columns), tuple(aggs), (), (), (), (), run, complete=True)


def vector_udaf(name: str, by: Sequence[str], column: str, fn: Callable[..., object], returns: str, reads: Sequence[str], columns: Sequence[str]) -> Transformation:
    """Group by attributes and fold each group's columns by a Python function; the group's key traces it, so the function is not run again."""

    def folded(*series: pd.Series) -> object:
        return fn(*series)

    def run(df: DataFrame, tags: list[str]) -> DataFrame:
        call = F.pandas_udf(folded, returns)
        return df.groupBy(*tags, *by).agg(call(*[F.col(f"`{c}`") for c in reads]).alias(column))

    forward = ForwardMap(tuple(f"`{b}`" for b in by), tuple(by))
    return Transformation(name, lambda df: run(df, []), frozenset(), tuple(columns), (*by, column), (), tuple(by), (forward,), (), run, complete=True)


def pivot_groups(name: str, by: Sequence[str], cells: dict[str, tuple[str, str]], columns: Sequence[str]) -> Transformation:
    """One column per condition: {output: (condition, value)}, summed. Rows outside all conditions still form their group."""
    return fold_groups(name, {b: b for b in by}, {o: f"sum(CASE WHEN {c} THEN {v} ELSE 0 END)" for o, (c, v) in cells.items()}, columns)


def nest_groups(name: str, by: Sequence[str], nested: Sequence[str], columns: Sequence[str], into: str = "items") -> Transformation:
    """Rows of a group as one sorted array; unnesting is its exact inverse."""
    fields = ", ".join(nested)
    step = fold_groups(name, {b: b for b in by}, {into: f"array_sort(collect_list(struct({fields})))"}, columns)
    return step.but(inverse=lambda df: df.select(*by, F.inline(into)).select(*columns), backward=(BackwardMap(tuple(by), tuple(by)),))


def expand_groups(name: str, sets: Sequence[Sequence[str]], aggs: dict[str, str], columns: Sequence[str], key: Sequence[str]) -> list[Transformation]:
    """Grouping sets as two exact steps: expand every row once per set, then fold on keys and set number."""
    by = list(dict.fromkeys(c for s in sets for c in s))
    rows = [f"struct({', '.join([*(f'{c} AS g_{c}' if c in s else f'if(true, NULL, {c}) AS g_{c}' for c in by), f'{i} AS grouping_set'])})" for i, s in enumerate(sets)]
    from .rows import flat_map_rows

    outs = [*columns, *(f"g_{c}" for c in by), "grouping_set"]
    expand = flat_map_rows(f"{name}: expand", f"array({', '.join(rows)})", columns, outs, key, {c: c for c in columns})
    keys = {**{f"g_{c}": f"g_{c}" for c in by}, "grouping_set": "grouping_set"}
    return [expand, fold_groups(f"{name}: fold", keys, aggs, outs)]


def dedupe(name: str, columns: Sequence[str], by: Sequence[str] | None = None, latest: str | None = None) -> Transformation:
    """Set duplicates, or one row per key (the greatest by `latest`)."""
    if by is None:
        return fold_groups(name, {c: c for c in columns}, {}, columns).but(apply=lambda df: df.dropDuplicates(list(columns)), lift=lambda df, tags: df.dropDuplicates([*tags, *columns]))
    rest = [c for c in columns if c not in by]
    step = fold_groups(name, {b: b for b in by}, {"__last": f"max_by(struct({', '.join(rest)}), {latest})"}, columns)
    run = lambda df, tags: step.lift(df, tags).select(*tags, *by, "__last.*")
    return step.but(apply=lambda df: run(df, []), lift=run, out_cols=(*by, *rest))
