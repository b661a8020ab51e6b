"""Procedures by attribute maps: one semi-join, or none."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..costs import Meter, tapped
from ..errors import NotTraceable
from ..functions.mappings import matching
from ..operators.base import Transformation


def trace_by_forward_key(t: Transformation, wanted: DataFrame, rows: DataFrame, small: bool | None = None, meter: Meter | None = None) -> DataFrame:
    """Rows whose mapped attributes are some wanted row's key. An empty key means everything, if anything is wanted."""
    m = t.forward_key()
    if m is None:
        raise NotTraceable(f"{t.name} does not map onto its output key")
    return matching(tapped(meter, rows, "reads"), m.exprs, wanted, m.outputs, small)


def trace_by_backward_key(t: Transformation, wanted: DataFrame, rows: DataFrame, small: bool | None = None, meter: Meter | None = None) -> DataFrame:
    """Rows whose key the wanted rows give."""
    m = t.backward_over(t.in_key)
    if m is None:
        raise NotTraceable(f"{t.name} does not give its input key back")
    return matching(tapped(meter, rows, "reads"), m.inputs, wanted, m.exprs, small)


def trace_by_rebuild(t: Transformation, wanted: DataFrame) -> DataFrame:
    """The input rows computed from the wanted rows alone."""
    m = t.backward_over(t.in_cols)
    if m is None:
        raise NotTraceable(f"{t.name} does not give its whole input back")
    return wanted.select(*[F.expr(e).alias(c) for c, e in zip(m.inputs, m.exprs, strict=True)]).distinct()
