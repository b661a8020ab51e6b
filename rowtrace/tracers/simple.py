"""Procedures without search: identity, everything, replay, key probe, and the author's own."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..costs import Meter, tapped
from ..errors import InverseNotUsable, NotTraceable
from ..functions.mappings import matching, same_rows
from ..operators.base import Transformation
from ..traits import Trait, close

ITEM = "__item"


def tagged_items(rows: DataFrame) -> DataFrame:
    """Every row beside itself as one tag: a lifted run then works row by row, in one job."""
    return rows.select(F.struct(*[F.col(f"`{c}`") for c in rows.columns]).alias(ITEM), *[F.col(f"`{c}`") for c in rows.columns])


def found_items(t: Transformation, rows: DataFrame, hits: Callable[[DataFrame], DataFrame], meter: Meter | None = None) -> DataFrame:
    """The rows whose own lifted output hits(output) keeps. With a declared input key only the key rides along and the
    rows are picked by it afterwards, so wide rows are not copied for each output; else the row itself is the tag."""
    if t.in_key:
        tags = [f"__key{i}" for i in range(len(t.in_key))]
        tagged = rows.select(*[F.col(f"`{k}`").alias(tag) for k, tag in zip(t.in_key, tags, strict=True)], *[F.col(f"`{c}`") for c in rows.columns])
        keys = hits(t.lift(tapped(meter, tagged, "calls", "reads"), tags)).select(*tags).distinct()
        return matching(rows, [f"`{k}`" for k in t.in_key], keys, tags)
    return hits(t.lift(tapped(meter, tagged_items(rows), "calls", "reads"), [ITEM])).select(ITEM).distinct().select(f"{ITEM}.*")


def _callable(t: Transformation) -> None:
    if not t.deterministic:
        raise NotTraceable(f"{t.name} is not deterministic: running it again would trace another run")
    if t.lift is None:
        raise NotTraceable(f"{t.name} cannot be run per tag")


def trace_identity(wanted: DataFrame) -> DataFrame:
    """A filter's rows are their own lineage; nothing is read."""
    return wanted


def trace_everything(rows: DataFrame) -> DataFrame:
    """Nothing known: the whole input."""
    return rows


def trace_by_replay(t: Transformation, wanted: DataFrame, rows: DataFrame, meter: Meter | None = None) -> DataFrame:
    """The rows whose own output meets the wanted rows."""
    _callable(t)
    return found_items(t, rows, lambda out: same_rows(out, wanted, t.out_cols), meter)


def trace_by_key_probe(t: Transformation, wanted: DataFrame, rows: DataFrame, meter: Meter | None = None) -> DataFrame:
    """Each row alone yields its block's output key; keep the rows whose key is wanted."""
    _callable(t)
    if t.out_key is None:
        raise NotTraceable(f"{t.name} declares no output key")
    return found_items(t, rows, lambda out: matching(out, [f"`{k}`" for k in t.out_key], wanted, [f"`{k}`" for k in t.out_key]), meter)


def trace_by_author(t: Transformation, wanted: DataFrame, rows: DataFrame | None = None) -> DataFrame:
    """The procedure that came with the transformation."""
    if t.author is None:
        raise NotTraceable(f"{t.name} has no procedure of its own")
    return t.author(wanted, rows) if t.author_needs_input else t.author(wanted)


def trace_by_inverse(t: Transformation, wanted: DataFrame) -> DataFrame:
    """An aggregator's inverse gives the blocks back; of other classes it would not be the lineage."""
    if t.inverse is None or Trait.AGGREGATOR not in close(t.traits):
        raise InverseNotUsable(f"{t.name}: an inverse traces aggregators only")
    return t.inverse(wanted)
