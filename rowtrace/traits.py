"""What is known about a transformation, ranked by how cheaply and exactly it lets one trace."""

from __future__ import annotations

from collections.abc import Iterable
from enum import Enum


class Trait(Enum):
    """Tracing properties in the order in which they are preferred; `group` is the class of cost that the planner compares."""

    FILTER = (1, 1, False)
    AUTHOR_FREE = (2, 1, False)
    TOTAL_MAP = (3, 1, False)
    AUTHOR_INPUT = (4, 2, True)
    BACKWARD_KEY = (5, 2, True)
    FORWARD_KEY = (6, 2, True)
    KEY_PRESERVING = (7, 2, True)
    DISPATCHER = (8, 2, True)
    CONTEXT_FREE = (9, 3, True)
    AGGREGATOR = (10, 4, True)
    BLACK_BOX = (11, 5, True)

    def __init__(self, rank: int, group: int, needs_input: bool):
        self.rank, self.group, self.needs_input = rank, group, needs_input

    @property
    def label(self) -> str:
        return self.name.lower()


#: What follows from what: preserving keys is context-free, a filter returns its own rows, and so on.
IMPLIED = {
    Trait.KEY_PRESERVING: (Trait.CONTEXT_FREE,),
    Trait.CONTEXT_FREE: (Trait.AGGREGATOR,),
    Trait.FILTER: (Trait.TOTAL_MAP,),
    Trait.TOTAL_MAP: (Trait.BACKWARD_KEY,),
    Trait.BACKWARD_KEY: (Trait.DISPATCHER,),
    Trait.FORWARD_KEY: (Trait.KEY_PRESERVING,),
}


def close(traits: Iterable[Trait]) -> frozenset[Trait]:
    """The traits and all they imply; nothing known is a black box."""
    found, todo = set(), list(traits)
    while todo:
        t = todo.pop()
        if t not in found:
            found.add(t)
            todo.extend(IMPLIED.get(t, ()))
    if not found - {Trait.BLACK_BOX}:
        return frozenset({Trait.BLACK_BOX})
    return frozenset(found - {Trait.BLACK_BOX})


def best_trait(traits: Iterable[Trait]) -> Trait:
    return min(close(traits), key=lambda t: t.rank)


def group_of(traits: Iterable[Trait]) -> int:
    return best_trait(traits).group


def group_vector(all_traits: Iterable[Iterable[Trait]]) -> tuple[int, ...]:
    """How many transformations fall in each of the five groups."""
    groups = [group_of(t) for t in all_traits]
    return tuple(groups.count(g) for g in range(1, 6))
