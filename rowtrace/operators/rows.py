"""Row-wise steps: filters, projections, derived columns, expansions."""

from __future__ import annotations

from collections.abc import Callable, Sequence

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.mappings import BackwardMap, ForwardMap, same
from ..traits import Trait
from .base import Transformation


def keep_rows(name: str, condition: str, columns: Sequence[str], key: Sequence[str] = ()) -> Transformation:
    """A filter: every row is its own lineage."""
    forward, backward = same(columns)
    return Transformation(
        name, lambda df: df.where(condition), frozenset({Trait.FILTER}), tuple(columns), tuple(columns), tuple(key), tuple(key) or None,
        (forward,), (backward,), lambda df, tags: df.where(condition), row_wise=True,
    )


def project(name: str, exprs: dict[str, str], columns: Sequence[str], key: Sequence[str] = (), out_key: Sequence[str] | None = None, recover: dict[str, str] | None = None) -> Transformation:
    """A projection. Plain columns map both ways; `recover` gives input attributes from output ones."""
    plain = {o: e for o, e in exprs.items() if e in columns}
    back = {e: o for o, e in plain.items()} | (recover or {})
    picked = lambda df, tags: df.select(*tags, *[F.expr(e).alias(o) for o, e in exprs.items()])
    return Transformation(
        name, lambda df: picked(df, []), frozenset({Trait.DISPATCHER}), tuple(columns), tuple(exprs), tuple(key), tuple(out_key) if out_key is not None else None,
        (ForwardMap(tuple(exprs.values()), tuple(exprs)),), (BackwardMap(tuple(back), tuple(back.values())),) if back else (), picked, complete=True, row_wise=True,
    )


def derive(name: str, added: dict[str, str], columns: Sequence[str], key: Sequence[str] = ()) -> Transformation:
    """New columns beside all old ones: the input row is in the output row."""
    return project(name, {**{c: c for c in columns}, **added}, columns, key, key or None)


def vector_udf(name: str, column: str, fn: Callable[..., pd.Series], returns: str, reads: Sequence[str], columns: Sequence[str], key: Sequence[str] = ()) -> Transformation:
    """One more column by a Python function over columns in batches; the input row is in the output row, so nothing is run to trace it."""

    def added(*series: pd.Series) -> pd.Series:
        return fn(*series)

    def run(df: DataFrame, tags: list[str]) -> DataFrame:
        call = F.pandas_udf(added, returns)
        return df.select(*tags, *[F.col(f"`{c}`") for c in columns], call(*[F.col(f"`{c}`") for c in reads]).alias(column))

    forward, backward = same(columns)
    return Transformation(name, lambda df: run(df, []), frozenset({Trait.DISPATCHER}), tuple(columns), (*columns, column), tuple(key), tuple(key) or None, (forward,), (backward,), run, complete=True, row_wise=True)


def flat_map_rows(name: str, emit: str, columns: Sequence[str], out_cols: Sequence[str], key: Sequence[str] = (), kept: dict[str, str] | None = None, outer: bool = False) -> Transformation:
    """Each row emits the structs of an array expression, beside `kept` columns (output name: input expression)."""
    kept = kept or {}
    plain = {e: o for o, e in kept.items() if e in columns}
    generate = F.inline_outer if outer else F.inline

    def run(df: DataFrame, tags: list[str]) -> DataFrame:
        return df.select(*tags, *[F.expr(e).alias(o) for o, e in kept.items()], generate(F.expr(emit))).select(*tags, *out_cols)

    return Transformation(
        name, lambda df: run(df, []), frozenset({Trait.DISPATCHER}), tuple(columns), tuple(out_cols), tuple(key), None,
        (ForwardMap(tuple(kept.values()), tuple(kept)),) if kept else (), (BackwardMap(tuple(plain), tuple(plain.values())),) if plain else (), run, complete=outer, row_wise=True,
    )


def split_list(name: str, column: str, item: dict[str, str], columns: Sequence[str], kept: Sequence[str], key: Sequence[str] = (), separator: str = ",") -> Transformation:
    """Split a delimited list; `item` gives output columns as expressions over the element `x`."""
    fields = ", ".join(f"{e} AS {o}" for o, e in item.items())
    emit = f"transform(split({column}, '{separator}'), x -> struct({fields}))"
    return flat_map_rows(name, emit, columns, [*kept, *item], key, {c: c for c in kept})


def table_fn(name: str, call: str, columns: Sequence[str], out_cols: Sequence[str], key: Sequence[str] = (), kept: Sequence[str] = ()) -> Transformation:
    """Rows of a registered table function, called for each input row by a lateral join; `call` reads the row as `x`."""

    def run(df: DataFrame, tags: list[str]) -> DataFrame:
        carried = ", ".join(f"x.`{c}`" for c in [*tags, *kept])
        outs = ", ".join(f"f.{c}" for c in out_cols if c not in kept)
        return df.sparkSession.sql(f"SELECT {carried}{', ' if carried else ''}{outs} FROM {{rows}} x, LATERAL {call} f", rows=df)

    forward, backward = same(kept)
    return Transformation(name, lambda df: run(df, []), frozenset({Trait.DISPATCHER}), tuple(columns), tuple(out_cols), tuple(key), None, (forward,) if kept else (), (backward,) if kept else (), run, row_wise=True)
