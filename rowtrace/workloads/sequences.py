"""Generated sequences of up to 60 steps, over one table, for planning and tracing at length."""

from __future__ import annotations

import random

from ..operators import Transformation, derive, fold_groups, keep_rows, rank_rows

COLS = ("event_id", "user_id", "event_type", "value", "k")


def random_sequence(n: int, seed: int, opaque: float = 0.05) -> list[Transformation]:
    """Filters, derived columns, folds and a few rankings; columns are tracked so that every step is runnable."""
    rng = random.Random(seed)
    steps: list[Transformation] = []
    cols, key, level = list(COLS), ["event_id"], 0
    keys = [["user_id", "event_type", "k"], ["user_id", "event_type"], ["user_id"]]
    for i in range(n):
        draw = rng.random()
        if draw < opaque:
            steps.append(rank_rows(f"rank {i}", [c for c in keys[-1] if c in cols], ["value"], tuple(cols), column=f"r{i}"))
            cols.append(f"r{i}")
        elif draw < 0.15 + opaque and level < len(keys):
            steps.append(fold_groups(f"fold {i}", {c: c for c in keys[level]}, {"value": "sum(value)"}, tuple(cols)))
            cols, key, level = [*keys[level], "value"], keys[level], level + 1
        elif draw < 0.55:
            steps.append(keep_rows(f"keep {i}", f"value % {rng.randint(50, 97)} <> 0", tuple(cols), tuple(key)))
        else:
            steps.append(derive(f"derive {i}", {f"d{i}": f"value + {i}"}, tuple(cols), tuple(key)))
            cols.append(f"d{i}")
    return steps
