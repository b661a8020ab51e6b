"""What a trace costs: calls of the transformation, rows read, steps, saved rows and bytes."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F


class Meter:
    """Counts rows as they pass through a trace's plan: rows handed to the transformation one by one, rows read.

    A search adds what it counts itself. Read `total` after the traced rows were computed once."""

    def __init__(self) -> None:
        self.taps: list[tuple[tuple[str, ...], Observation]] = []
        self.added: dict[str, int] = {}

    def tap(self, df: DataFrame, *names: str) -> DataFrame:
        seen = Observation()
        self.taps.append((names, seen))
        return df.observe(seen, F.count(F.lit(1)).alias("n"))

    def add(self, name: str, n: int) -> None:
        self.added[name] = self.added.get(name, 0) + n

    def total(self, name: str) -> int:
        rows = [seen._jo.getRowOrEmpty() for names, seen in self.taps if name in names]
        seen = [r.get() for r in rows if r.isDefined()]  # of a branch that the run left out there is no row, or an empty one
        return self.added.get(name, 0) + sum(r.getLong(0) for r in seen if r.size())


def tapped(meter: Meter | None, df: DataFrame, *names: str) -> DataFrame:
    return df if meter is None else meter.tap(df, *names)


@dataclass
class TraceReport:
    """Counters of one trace. calls and reads are None where the author's procedure decides them."""

    trait: str = ""
    calls: int | None = 0
    reads: int | None = 0
    steps: int = 0
    recomputed: int = 0
    stored_rows: int = 0
    stored_bytes: int = 0
    lineage_rows: int | None = None
    wall_ms: float = 0.0

    def add(self, other: TraceReport) -> TraceReport:
        plus = lambda a, b: None if a is None or b is None else a + b
        self.calls, self.reads = plus(self.calls, other.calls), plus(self.reads, other.reads)
        self.steps += other.steps
        return self


@dataclass(frozen=True)
class TraceResult:
    lineage: DataFrame
    exact: bool
    trait: object
    report: TraceReport = field(default_factory=TraceReport)


def precision(exact: DataFrame, got: DataFrame) -> tuple[float, float]:
    """(share of the found rows that are lineage, share of the lineage that was found)."""
    n_exact, n_got, both = exact.count(), got.count(), exact.intersect(got).count()
    return (both / n_got if n_got else 1.0, both / n_exact if n_exact else 1.0)
