"""A transformation: a plan over one or several inputs, with what is known about it."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame

from ..functions.mappings import BackwardMap, ForwardMap
from ..traits import Trait, best_trait, close

Lift = Callable[[DataFrame, list[str]], DataFrame]


@dataclass(frozen=True)
class Transformation:
    """One step. `lift` runs it once per value of some tag columns in a single job; opaque plans have none.

    needs_all: traits that hold whatever the maps say; key traits are derived from maps and keys."""

    name: str
    apply: Callable[[DataFrame], DataFrame]
    declared: frozenset[Trait] = frozenset()
    in_cols: tuple[str, ...] = ()
    out_cols: tuple[str, ...] = ()
    in_key: tuple[str, ...] = ()
    out_key: tuple[str, ...] | None = None
    forward: tuple[ForwardMap, ...] = ()
    backward: tuple[BackwardMap, ...] = ()
    lift: Lift | None = None
    stable: bool = True
    deterministic: bool = True
    complete: bool = False
    author: Callable[..., DataFrame] | None = None
    author_needs_input: bool = True
    inverse: Callable[[DataFrame], DataFrame] | None = None
    row_wise: bool = field(default=False)
    parts: tuple[str, ...] = ()
    assumed: bool = False

    def forward_key(self) -> ForwardMap | None:
        """The map onto the whole output key, which with completeness makes one scan enough."""
        if not self.complete or self.out_key is None:
            return None
        have = {o: e for m in self.forward for o, e in zip(m.outputs, m.exprs, strict=True)}
        return ForwardMap(tuple(have[k] for k in self.out_key), self.out_key) if set(self.out_key) <= set(have) else None

    def backward_over(self, columns: tuple[str, ...]) -> BackwardMap | None:
        have = {i: e for m in self.backward for i, e in zip(m.inputs, m.exprs, strict=True)}
        return BackwardMap(columns, tuple(have[c] for c in columns)) if columns and set(columns) <= set(have) else None

    @property
    def traits(self) -> frozenset[Trait]:
        found = set(self.declared)
        if self.forward_key() is not None:
            found.add(Trait.FORWARD_KEY)
        if self.backward_over(self.in_key) is not None:
            found.add(Trait.BACKWARD_KEY)
        if self.backward_over(self.in_cols) is not None:
            found.add(Trait.TOTAL_MAP)
        if self.author is not None:
            found.add(Trait.AUTHOR_INPUT if self.author_needs_input else Trait.AUTHOR_FREE)
        if self.inverse is not None and Trait.AGGREGATOR in close(found):
            found.add(Trait.AUTHOR_FREE)
        return close(found)

    @property
    def best(self) -> Trait:
        return best_trait(self.traits)

    def has(self, trait: Trait) -> bool:
        return trait in self.traits

    def but(self, **changes) -> Transformation:
        return replace(self, **changes)

    def __call__(self, df: DataFrame) -> DataFrame:
        return self.apply(df)


@dataclass(frozen=True)
class MultiTransformation:
    """A step over several named inputs. Each port is traced with the others held fixed.

    ports: per input, how the traced output rows find its rows: (input, inputs by name, rows) -> lineage."""

    name: str
    apply: Callable[[dict[str, DataFrame]], DataFrame]
    ports: dict[str, Callable[[DataFrame, dict[str, DataFrame]], DataFrame]]
    traits: dict[str, Trait]
    out_cols: tuple[str, ...] = ()

    def __call__(self, inputs: dict[str, DataFrame]) -> DataFrame:
        return self.apply(inputs)

    def trace(self, rows: DataFrame, inputs: dict[str, DataFrame]) -> dict[str, DataFrame]:
        return {port: find(rows, inputs) for port, find in self.ports.items()}
