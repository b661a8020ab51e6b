"""Steps whose inside is not seen: Python code, windows, limits, samples, SQL text."""

from __future__ import annotations

from collections.abc import Callable, Iterable, Sequence

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.mappings import BackwardMap, ForwardMap, same
from ..traits import Trait
from .base import Transformation


def blackbox(name: str, run: Callable[[DataFrame], DataFrame], columns: Sequence[str], out_cols: Sequence[str], carried: Sequence[str] = (), complete: bool = False) -> Transformation:
    """Anything over the whole input. `carried`: attributes that keep blocks of the input together (declared jointly)."""
    forward, backward = same(carried)
    maps = ((forward,), (backward,)) if carried else ((), ())
    return Transformation(name, run, frozenset(), tuple(columns), tuple(out_cols), (), None, *maps, None, complete=complete)


def opaque_rows(name: str, fn: Callable[[Iterable[pd.DataFrame]], Iterable[pd.DataFrame]], schema: str, columns: Sequence[str], out_cols: Sequence[str], key: Sequence[str] = (), carried: Sequence[str] = (), complete: bool = False) -> Transformation:
    """Row-wise Python over batches; traced by running it on tagged rows, whose tags ride along by position.

    fn maps a batch to (index of the input row, output row) frames: its output carries a column `__at`."""

    def run(df: DataFrame, tags: list[str]) -> DataFrame:
        def batches(parts: Iterable[pd.DataFrame]) -> Iterable[pd.DataFrame]:
            for part in parts:
                part = part.reset_index(drop=True)
                for out in fn([part[list(columns)]]):
                    at = out.pop("__at").to_numpy()
                    for tag in reversed(tags):
                        out.insert(0, tag, part[tag].to_numpy()[at])
                    yield out

        kinds = dict(df.dtypes)
        return df.mapInPandas(batches, ", ".join([*(f"`{t}` {kinds[t]}" for t in tags), schema]))

    forward, backward = same(carried)
    return Transformation(name, lambda df: run(df, []), frozenset({Trait.DISPATCHER}), tuple(columns), tuple(out_cols), tuple(key), None, (forward,) if carried else (), (backward,) if carried else (), run, complete=complete, row_wise=True)


def _per_tag(df: DataFrame, tags: list[str], by: Sequence[str], fn: Callable[[pd.DataFrame], pd.DataFrame], schema: str, columns: Sequence[str]) -> DataFrame:
    kinds = dict(df.dtypes)

    def one(key: tuple, part: pd.DataFrame) -> pd.DataFrame:
        out = fn(part[list(columns)])
        for i in range(len(tags) - 1, -1, -1):
            out.insert(0, tags[i], [key[i]] * len(out))
        return out

    keys = [*tags, *by] or [F.lit(1).alias("__all")]
    return df.groupBy(*keys).applyInPandas(one, ", ".join([*(f"`{t}` {kinds[t]}" for t in tags), schema]))


def opaque_groups(name: str, by: Sequence[str], fn: Callable[[pd.DataFrame], pd.DataFrame], schema: str, columns: Sequence[str], out_cols: Sequence[str], out_key: Sequence[str] | None = None, traits: Iterable[Trait] = (Trait.CONTEXT_FREE,)) -> Transformation:
    """Python over each group, one row out; key-preserving where the output key is declared."""
    run = lambda df, tags: _per_tag(df, tags, by, fn, schema, columns)
    return Transformation(name, lambda df: run(df, []), frozenset(traits), tuple(columns), tuple(out_cols), (), tuple(out_key) if out_key else None, (), (), run, complete=True)


def opaque_set(name: str, fn: Callable[[pd.DataFrame], pd.DataFrame], schema: str, columns: Sequence[str], out_cols: Sequence[str], traits: Iterable[Trait] = (), maps: Sequence[str] = (), complete: bool = True, blocks: Sequence[str] = ()) -> Transformation:
    """Python over a whole set that fits one task; `maps`: attributes carried through, `blocks`: what it may be split by."""
    run = lambda df, tags: _per_tag(df, tags, blocks, fn, schema, columns)
    forward, backward = same(maps)
    return Transformation(name, lambda df: run(df, []), frozenset(traits), tuple(columns), tuple(out_cols), (), None, (forward,) if maps else (), (backward,) if maps else (), run, complete=complete)


def gap_groups(name: str, by: str, at: str, gap: float, aggs: dict[str, str], columns: Sequence[str]) -> Transformation:
    """Runs of one key whose neighbours lie at most `gap` apart: an aggregator whose blocks depend on third rows."""

    def run(df: DataFrame, tags: list[str]) -> DataFrame:
        order = Window.partitionBy(*tags, by).orderBy(at)
        starts = F.when(F.col(at) - F.lag(at).over(order) <= gap, 0).otherwise(1)
        marked = df.withColumn("__new", starts).withColumn("__run", F.sum("__new").over(order.rowsBetween(Window.unboundedPreceding, 0)))
        return marked.groupBy(*tags, by, "__run").agg(*[F.expr(e).alias(o) for o, e in aggs.items()]).drop("__run")

    forward, backward = same([by])
    return Transformation(name, lambda df: run(df, []), frozenset({Trait.AGGREGATOR}), tuple(columns), (by, *aggs), (), None, (forward,), (backward,), run, complete=True)


def _windowed(name: str, column: str, value, columns: Sequence[str], partition: Sequence[str]) -> Transformation:
    return blackbox(name, lambda df: df.withColumn(column, value()), columns, [*columns, column], partition, complete=True)


def rank_rows(name: str, partition: Sequence[str], order: Sequence[str], columns: Sequence[str], fn: str = "row_number", column: str = "rank") -> Transformation:
    """A ranking over partitions: opaque, but rows of a partition stay together."""
    return _windowed(name, column, lambda: getattr(F, fn)().over(Window.partitionBy(*partition).orderBy(*order)), columns, partition)


def shift_rows(name: str, partition: Sequence[str], order: Sequence[str], value: str, columns: Sequence[str], fn: str = "lag", column: str = "shifted") -> Transformation:
    return _windowed(name, column, lambda: getattr(F, fn)(value).over(Window.partitionBy(*partition).orderBy(*order)), columns, partition)


def frame_rows(name: str, partition: Sequence[str], order: Sequence[str], value: str, columns: Sequence[str], before: int, after: int = 0, by_range: bool = False, column: str = "framed") -> Transformation:
    def framed():
        window = Window.partitionBy(*partition).orderBy(*order)
        return F.expr(value).over(window.rangeBetween(-before, after) if by_range else window.rowsBetween(-before, after))

    return _windowed(name, column, framed, columns, partition)


def serial_number(name: str, order: Sequence[str], columns: Sequence[str], column: str = "serial") -> Transformation:
    """Position in a total order, by range partitions and their offsets: no single task sees all rows.

    The rows are dealt into ranges and sorted once, and written with their partition and place there: sizes and
    rows then come from one and the same dealing. Applying the step therefore runs a job."""

    def run(df: DataFrame) -> DataFrame:
        from ..sources.store import written

        # The id holds the partition's number above bit 33 and the row's place in it below.
        ranged = df.select(*columns).repartitionByRange(*[F.col(c) for c in order]).sortWithinPartitions(*order)
        dealt = written(ranged.withColumn("__at", F.monotonically_increasing_id()), "serial").withColumn("__part", F.expr("shiftright(__at, 33)"))
        sizes = dealt.groupBy("__part").agg(F.count(F.lit(1)).alias("__n"))
        before = Window.orderBy("__part").rowsBetween(Window.unboundedPreceding, -1)
        offsets = F.broadcast(sizes.withColumn("__before", F.coalesce(F.sum("__n").over(before), F.lit(0))).drop("__n"))
        place = F.col("__at") - F.expr("shiftleft(__part, 33)") + 1
        return dealt.join(offsets, "__part").select(*columns, (F.col("__before") + place).cast("long").alias(column))

    return blackbox(name, run, columns, [*columns, column], complete=True)


def top_rows(name: str, order: Sequence, k: int, columns: Sequence[str], author: bool = False) -> Transformation:
    """The first k rows: opaque, unless the author says that a kept row is its own lineage."""
    step = blackbox(name, lambda df: df.orderBy(*order).limit(k), columns, columns)
    return step.but(author=lambda rows: rows.select(*columns), author_needs_input=False) if author else step


def sample_rows(name: str, fraction: float, seed: int | None, columns: Sequence[str]) -> Transformation:
    """A random part: a filter that must never be run again."""
    forward, backward = same(columns)
    return Transformation(name, lambda df: df.sample(fraction=fraction, seed=seed), frozenset({Trait.FILTER}), tuple(columns), tuple(columns), (), None, (forward,), (backward,), None, deterministic=False)


def sort_rows(name: str, order: Sequence, columns: Sequence[str]) -> Transformation:
    """Sets have no order: a sort is a filter that keeps all."""
    forward, backward = same(columns)
    return Transformation(name, lambda df: df.orderBy(*order), frozenset({Trait.FILTER}), tuple(columns), tuple(columns), (), None, (forward,), (backward,), lambda df, tags: df, complete=True)


def sql_step(name: str, text: str, columns: Sequence[str], out_cols: Sequence[str], traits: Iterable[Trait] = (), forward: Sequence[ForwardMap] = (), backward: Sequence[BackwardMap] = (), in_key: Sequence[str] = (), out_key: Sequence[str] | None = None, complete: bool = False) -> Transformation:
    """SQL over the view `input`; what is known about it is declared."""
    run = lambda df: df.sparkSession.sql(text, input=df)
    return Transformation(name, run, frozenset(traits), tuple(columns), tuple(out_cols), tuple(in_key), tuple(out_key) if out_key is not None else None, tuple(forward), tuple(backward), None, complete=complete)
