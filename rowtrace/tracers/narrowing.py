"""Cutting the input down by attribute maps before a class procedure runs."""

from __future__ import annotations

from pyspark.sql import DataFrame

from ..functions.mappings import matching
from ..operators.base import Transformation


def narrow(t: Transformation, wanted: DataFrame, rows: DataFrame) -> DataFrame:
    """The rows that every map lets through: forward by value, backward by the value given back."""
    for m in t.forward:
        if set(m.outputs) <= set(wanted.columns):
            rows = matching(rows, m.exprs, wanted, m.outputs)
    for b in t.backward:
        if all(e in wanted.columns or not e.isidentifier() for e in b.exprs):
            rows = matching(rows, b.inputs, wanted, b.exprs)
    return rows
