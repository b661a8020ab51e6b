"""Sequences: running, planning what to save, loading, and tracing step by step."""

from __future__ import annotations

import time
from collections.abc import Sequence
from dataclasses import dataclass, field

from pyspark.sql import DataFrame

from ..costs import TraceReport, TraceResult
from ..errors import MissingIntermediate
from ..functions.mappings import BackwardMap, ForwardMap
from ..operators.base import Transformation
from ..sources.store import IntermediateStore
from ..traits import Trait
from ..tracers.dispatch import trace
from .normalize import Merger, collapse_all, normalize, vector


@dataclass(frozen=True)
class LineagePlan:
    """The steps to trace and, per step (from 1), the columns of its input to save; None means all. Step 0's input is the source."""

    steps: tuple[Transformation, ...]
    needed: dict[int, tuple[str, ...] | None]
    combinations: int = 0

    def vector(self) -> tuple[int, ...]:
        return vector(self.steps)

    def explain(self) -> str:
        return "\n".join(f"{i}: {s.name} [{s.best.label}]" + ("" if i == 0 or i not in self.needed else f" saves {list(self.needed[i] or ('all',))}") for i, s in enumerate(self.steps))


def needed_sets(steps: Sequence[Transformation]) -> dict[int, tuple[str, ...] | None]:
    """Inputs to save: those of steps whose best trait needs them. A key-map step's input is saved without the
    columns that neither its own map nor any earlier step's tracing reads."""
    return {i: _columns(steps, i) for i, s in enumerate(steps) if i and s.best.needs_input}


def _columns(steps: Sequence[Transformation], i: int) -> tuple[str, ...] | None:
    step, earlier = steps[i], steps[i - 1]
    if step.best not in (Trait.FORWARD_KEY, Trait.BACKWARD_KEY) or not step.in_cols:
        return None
    own: ForwardMap | BackwardMap | None = step.forward_key() if step.best is Trait.FORWARD_KEY else step.backward_over(step.in_key)
    if own is None:
        return None
    reads = own.reads() if isinstance(own, ForwardMap) else set(own.inputs)
    match earlier.best:
        case Trait.FORWARD_KEY:
            reads |= set(earlier.out_key or ())
        case Trait.BACKWARD_KEY:
            reads |= earlier.backward_over(earlier.in_key).reads()
        case _:
            return None
    return tuple(c for c in step.in_cols if c in reads) if reads <= set(step.in_cols) else None


def plan_lineage(steps: Sequence[Transformation], normalized: bool = True, all_sets: bool = False) -> LineagePlan:
    merger = Merger()
    chosen = tuple(normalize(steps, merger)) if normalized else tuple(steps)
    needed = {i: None for i in range(1, len(chosen))} if all_sets else needed_sets(chosen)
    return LineagePlan(chosen, needed, merger.combinations)


@dataclass
class Pipeline:
    """A sequence of transformations over one source."""

    steps: list[Transformation]
    policy: str = "store"
    report: TraceReport = field(default_factory=TraceReport)

    def run(self, rows: DataFrame) -> DataFrame:
        for s in self.steps:
            rows = s(rows)
        return rows

    def vector(self) -> tuple[int, ...]:
        return vector(self.steps)

    def collapsed(self) -> Transformation:
        return collapse_all(self.steps)

    def load(self, rows: DataFrame, plan: LineagePlan, store: IntermediateStore) -> DataFrame:
        """Run the load, saving the needed sets on the way; later steps go on from a set saved whole."""
        for i, s in enumerate(plan.steps):
            if i in plan.needed and self._saves(plan, i):
                columns = plan.needed[i]
                saved = store.save(i, rows, columns, self._cluster(s))
                rows = saved if columns is None else rows
            rows = s(rows)
        return rows

    def _saves(self, plan: LineagePlan, i: int) -> bool:
        """store: always. recompute: never. auto: unless everything since the last saved set is row-wise and repeatable."""
        if self.policy == "store":
            return True
        since = []
        for j in range(i - 1, -1, -1):
            since.append(plan.steps[j])
            if j in plan.needed:
                break
        repeatable = all(s.deterministic for s in since)
        if self.policy == "recompute":
            return not repeatable
        return not (repeatable and all(s.row_wise for s in since))

    @staticmethod
    def _cluster(s: Transformation) -> tuple[str, ...]:
        m = s.forward_key() if s.best is Trait.FORWARD_KEY else None
        if m is not None and m.exprs and all(e in s.in_cols for e in m.exprs):
            return m.exprs
        b = s.backward_over(s.in_key) if s.best is Trait.BACKWARD_KEY else None
        return b.inputs if b is not None else ()

    def _input(self, plan: LineagePlan, i: int, rows: DataFrame, store: IntermediateStore | None) -> DataFrame:
        if i == 0:
            return rows
        if store is not None and i in store:
            return store.read(i)
        if self.policy == "store" and store is not None:
            raise MissingIntermediate(f"the input of step {i} was not saved")
        self.report.recomputed += 1
        at, out = 0, rows
        for j in range(i - 1, 0, -1):
            if store is not None and j in store and plan.needed.get(j) is None:
                at, out = j, store.read(j)
                break
        for s in plan.steps[at:i]:
            out = s(out)
        return out

    def trace_planned(self, wanted: DataFrame, rows: DataFrame, plan: LineagePlan, store: IntermediateStore | None = None, measure: bool = False, cut_every: int = 8) -> TraceResult:
        """Backwards through the plan's steps. Long chains are written every few steps, so plans stay small."""
        self.report = TraceReport("sequence")
        began, exact = time.perf_counter(), True
        for k, i in enumerate(range(len(plan.steps) - 1, -1, -1)):
            step = plan.steps[i]
            source = self._input(plan, i, rows, store) if step.best.needs_input else None
            found = trace(step, wanted, source, measure=measure)
            wanted, exact = found.lineage, exact and found.exact
            self.report.add(found.report)
            if (k + 1) % cut_every == 0 and i:
                wanted = self._cut(wanted)
        if store is not None and measure:
            self.report.stored_rows = sum(m["rows"] for m in store.manifest(count=True))
            self.report.stored_bytes = sum(m["bytes"] for m in store.manifest())
        self.report.wall_ms = 1000 * (time.perf_counter() - began)
        return TraceResult(wanted, exact, None, self.report)

    @staticmethod
    def _cut(df: DataFrame) -> DataFrame:
        return IntermediateStore(df.sparkSession, passing=True).save(0, df)

    def trace_stepwise(self, wanted: DataFrame, rows: DataFrame, store: IntermediateStore | None = None, measure: bool = False) -> TraceResult:
        """The baseline: every step on its own, every intermediate saved (or recomputed without a store)."""
        plan = plan_lineage(self.steps, normalized=False, all_sets=True)
        held, self.policy = self.policy, self.policy if store is not None else "recompute"
        try:
            return self.trace_planned(wanted, rows, plan, store, measure)
        finally:
            self.policy = held
