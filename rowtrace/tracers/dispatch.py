"""The choice of procedure by the best trait, narrowing, costs, and row-to-row edges."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..costs import Meter, TraceReport, TraceResult, tapped
from ..errors import NotInOutput, NotTraceable, SearchBudgetExceeded, UnstableTransformation
from ..functions.mappings import same_rows
from ..operators.base import Transformation
from ..traits import Trait, close
from .keymaps import trace_by_backward_key, trace_by_forward_key, trace_by_rebuild
from .narrowing import narrow
from .pairing import trace_by_pairing
from .simple import ITEM, tagged_items, trace_by_author, trace_by_inverse, trace_by_key_probe, trace_by_replay, trace_everything, trace_identity
from .subsets import trace_by_subset_search

#: Traits whose procedure runs the transformation again.
REPLAYING = (Trait.KEY_PRESERVING, Trait.DISPATCHER, Trait.CONTEXT_FREE, Trait.AGGREGATOR)


def trace(t: Transformation, wanted: DataFrame, rows: DataFrame | None = None, trait: Trait | None = None, measure: bool = False, narrowed: bool = True, strict: bool = False, on_budget: str = "raise", prune: str = "safe") -> TraceResult:
    """The lineage of the wanted rows by the best trait, or by a given one.

    measure: compute the lineage once and count, as the rows pass, what was handed to the transformation and read of
    the input. narrowed: cut the input by all maps before a class procedure. strict: refuse rows that are no output, and steps that
    make output of nothing, which no class describes. on_budget="everything": the whole input, marked inexact."""
    trait = trait or t.best
    if trait not in close(t.traits) and trait is not Trait.BLACK_BOX:
        raise NotTraceable(f"{t.name} is not known to be {trait.label}")
    if rows is None and trait.needs_input:
        raise NotTraceable(f"{trait.label} needs the input of {t.name}")
    if strict and not t.stable and trait is not Trait.BLACK_BOX:
        raise UnstableTransformation(f"{t.name} gives output without input: what class it has does not explain that output")
    if strict and rows is not None:
        out = t(rows)
        if wanted.select(*t.out_cols).subtract(out.select(*t.out_cols)).limit(1).count():
            raise NotInOutput(f"{t.name}: a traced row is no output")
    began, meter, exact = time.perf_counter(), Meter() if measure else None, trait is not Trait.BLACK_BOX and not t.assumed
    base = narrow(t, wanted, rows) if narrowed and trait in REPLAYING and rows is not None else rows
    if trait is Trait.FILTER:
        found = trace_identity(wanted)
    elif trait is Trait.AUTHOR_FREE:
        found = trace_by_author(t, wanted) if t.author is not None and not t.author_needs_input else trace_by_inverse(t, wanted)
    elif trait is Trait.TOTAL_MAP:
        found = trace_by_rebuild(t, wanted)
    elif trait is Trait.AUTHOR_INPUT:
        found = trace_by_author(t, wanted, tapped(meter, rows, "reads"))
    elif trait is Trait.BACKWARD_KEY:
        found = trace_by_backward_key(t, wanted, rows, meter=meter)
    elif trait is Trait.FORWARD_KEY:
        found = trace_by_forward_key(t, wanted, rows, meter=meter)
    elif trait is Trait.KEY_PRESERVING:
        found = trace_by_key_probe(t, wanted, base, meter)
    elif trait is Trait.DISPATCHER:
        found = trace_by_replay(t, wanted, base, meter)
    elif trait is Trait.CONTEXT_FREE:
        found = trace_by_pairing(t, wanted, base, meter=meter)
    elif trait is Trait.AGGREGATOR:
        try:
            found = trace_by_subset_search(t, wanted, base, prune=prune, meter=meter)
        except SearchBudgetExceeded:
            if on_budget != "everything":
                raise
            found, exact = base, False
    else:
        found = trace_everything(rows)
    report = TraceReport(trait.label, steps=1)
    if measure:
        report.lineage_rows = found.count()
        report.reads = meter.total("reads")
        report.calls = None if trait in (Trait.AUTHOR_INPUT, Trait.AUTHOR_FREE) else meter.total("calls")
    report.wall_ms = 1000 * (time.perf_counter() - began)
    return TraceResult(found, exact, trait, report)


def trace_pairs(t: Transformation, wanted: DataFrame, rows: DataFrame) -> DataFrame:
    """Edges (output, input) instead of their union, for traits that match row by row."""
    out = F.struct(*t.out_cols).alias("output")
    item = F.struct(*[F.col(f"`{c}`") for c in rows.columns]).alias("input")
    if t.has(Trait.FILTER):
        return wanted.select(out, F.struct(*t.out_cols).alias("input"))
    m = t.forward_key()
    exprs, given = (m.exprs, m.outputs) if m is not None else (None, None)
    if exprs is None and (b := t.backward_over(t.in_key)) is not None:
        exprs, given = b.inputs, b.exprs
    if exprs is not None:
        left = rows.select(item, *[F.expr(e).alias(f"__a{i}") for i, e in enumerate(exprs)])
        right = wanted.select(out, *[F.expr(e).alias(f"__b{i}") for i, e in enumerate(given)])
        return left.join(right, [left[f"__a{i}"].eqNullSafe(right[f"__b{i}"]) for i in range(len(exprs))]).select("output", "input")
    if t.has(Trait.DISPATCHER):
        emitted = same_rows(t.lift(tagged_items(narrow(t, wanted, rows)), [ITEM]), wanted, t.out_cols)
        return emitted.select(out, F.col(ITEM).alias("input")).distinct()
    raise NotTraceable(f"{t.name}: no trait that matches row by row")
