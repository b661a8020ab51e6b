"""Lineage straight from the class definitions, in plain Python on a few rows: an oracle for tests."""

from __future__ import annotations

from collections.abc import Callable, Iterable, Sequence
from itertools import combinations

Rows = Sequence[tuple]
Fn = Callable[[Rows], Iterable[tuple]]


def dispatcher_lineage(fn: Fn, wanted: Rows, rows: Rows) -> set:
    return {r for r in rows if set(fn([r])) & set(wanted)}


def partitions(rows: Sequence) -> Iterable[list[list]]:
    if not rows:
        yield []
        return
    head, *rest = rows
    for p in partitions(rest):
        for i in range(len(p)):
            yield [*p[:i], [head, *p[i]], *p[i + 1 :]]
        yield [[head], *p]


def aggregator_blocks(fn: Fn, rows: Rows, most: int = 10) -> list[list[list]]:
    """All partitions whose blocks each give one output and together the whole; an aggregator has exactly one."""
    if len(rows) > most:
        raise ValueError(f"more than {most} rows")
    whole = sorted(fn(rows))
    return [p for p in partitions(list(rows)) if all(len(list(fn(b))) == 1 for b in p) and sorted(o for b in p for o in fn(b)) == whole]


def aggregator_lineage(fn: Fn, wanted: Rows, rows: Rows) -> set:
    found = aggregator_blocks(fn, rows)
    return {r for b in found[0] for r in b if set(fn(b)) <= set(wanted)} if found else set()


def smallest_subset(fn: Fn, wanted: Rows, rows: Rows) -> set | None:
    """The first subset by size that makes exactly the wanted rows while the rest makes the rest."""
    out = set(fn(rows))
    for k in range(len(rows) + 1):
        for some in combinations(rows, k):
            if set(fn(some)) == set(wanted) and set(fn([r for r in rows if r not in some])) == out - set(wanted):
                return set(some)
    return None
