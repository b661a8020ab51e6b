"""Indexes over a step's input, so that a trace reads what matches instead of everything."""

from __future__ import annotations

import uuid
from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..errors import NotTraceable
from ..functions.mappings import matching
from ..operators.base import Transformation
from .store import shared_folder

KINDS = ("key", "function", "output", "block")
#: Wanted keys up to this many are written into the scan's filter.
INLINED = 100


def row_hash(columns: Sequence[str]) -> str:
    """A hash that tells nulls apart by their place: a plain one skips them, so (1, null) and (null, 1) would be alike."""
    return f"xxhash64({', '.join(f'`{c}`, `{c}` IS NULL' for c in columns)})"


@dataclass(frozen=True)
class LineageIndex:
    """Rows clustered by lookup columns, with Bloom filters on them.

    gives: what a wanted row is looked up by. stored and outputs: the columns in which a hit is compared with the
    wanted row itself, where the lookup is a hash."""

    kind: str
    path: str
    schema: object
    lookups: tuple[str, ...]
    gives: tuple[str, ...]
    columns: tuple[str, ...]
    stored: tuple[str, ...] = ()
    outputs: tuple[str, ...] = ()

    def rows(self, spark) -> DataFrame:
        return spark.read.schema(self.schema).parquet(self.path)

    def trace(self, wanted: DataFrame, rows: DataFrame | None = None) -> DataFrame:
        """The lineage by one semi-join on the clustered columns. Few wanted keys are inlined, so the scan skips files and pages.

        An output or block index over a step with an input key holds that key alone: give `rows` to get whole rows."""
        found = self._found(wanted)
        return matching(rows, [f"`{c}`" for c in self.columns], found, [f"`{c}`" for c in self.columns]) if rows is not None else found

    def _found(self, wanted: DataFrame) -> DataFrame:
        rows = self.rows(wanted.sparkSession)
        few = wanted.select(F.expr(self.gives[0]).alias("k")).distinct().limit(INLINED + 1).collect()
        if len(few) <= INLINED:
            first = F.col(self.lookups[0])
            values = [r[0] for r in few if r[0] is not None]
            test = first.isin(values) if values else F.lit(False)
            rows = rows.where(test | first.isNull() if any(r[0] is None for r in few) else test)
            if len(self.lookups) == 1 and not self.stored:
                return rows.select(*[f"`{c}`" for c in self.columns])
        found = matching(rows, [*self.lookups, *self.stored], wanted, [*self.gives, *(f"`{o}`" for o in self.outputs)])
        return found.select(*[f"`{c}`" for c in self.columns]).distinct() if self.stored else found.select(*[f"`{c}`" for c in self.columns])


def build_index(t: Transformation, rows: DataFrame, kind: str) -> LineageIndex:
    """key: input key; function: the forward key map's value; output: what each row emits; block: its block's key.

    The last two are looked up by a hash and hold the outputs beside it, against which hits are checked."""
    cols, outs, stored = rows.columns, [], []
    if kind == "key" and (b := t.backward_over(t.in_key)) is not None:
        keyed, lookups, gives = rows.withColumns({f"__x{i}": F.expr(f"`{c}`") for i, c in enumerate(b.inputs)}), [f"__x{i}" for i in range(len(b.inputs))], b.exprs
    elif kind == "function" and (m := t.forward_key()) is not None and m.exprs:
        keyed, lookups, gives = rows.withColumns({f"__x{i}": F.expr(e) for i, e in enumerate(m.exprs)}), [f"__x{i}" for i in range(len(m.exprs))], tuple(f"`{o}`" for o in m.outputs)
    elif kind in ("output", "block") and t.lift is not None:
        from ..tracers.simple import ITEM, tagged_items

        outs = list(t.out_key or t.out_cols) if kind == "block" else list(t.out_cols)
        stored = [f"__o{i}" for i in range(len(outs))]
        held = [F.expr(row_hash(outs)).alias("__x0"), *[F.col(f"`{o}`").alias(s) for o, s in zip(outs, stored, strict=True)]]
        if t.in_key:
            tags = [f"__key{i}" for i in range(len(t.in_key))]
            lifted = t.lift(rows.select(*[F.col(f"`{k}`").alias(tag) for k, tag in zip(t.in_key, tags, strict=True)], *[F.col(f"`{c}`") for c in cols]), tags)
            cols = list(t.in_key)
            keyed = lifted.select(*[F.col(tag).alias(k) for k, tag in zip(t.in_key, tags, strict=True)], *held)
        else:
            keyed = t.lift(tagged_items(rows), [ITEM]).select(f"{ITEM}.*", *held)
        keyed, lookups, gives = keyed.dropDuplicates([*cols, *stored]), ["__x0"], (row_hash(outs),)
    else:
        raise NotTraceable(f"{t.name}: no {kind} index")
    path = f"{shared_folder(rows.sparkSession)}/index-{kind}-{uuid.uuid4().hex}"
    writer = keyed.repartitionByRange(*lookups).sortWithinPartitions(*lookups).write
    for c in lookups:
        writer = writer.option(f"parquet.bloom.filter.enabled#{c}", "true")
    writer.parquet(path)
    return LineageIndex(kind, path, keyed.schema, tuple(lookups), tuple(gives), tuple(cols), tuple(stored), tuple(outs))
