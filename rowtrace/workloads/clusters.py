"""Distance clusters: an aggregator whose blocks depend on third rows."""

from __future__ import annotations

from collections.abc import Sequence

import pandas as pd

from ..operators import Transformation, opaque_set
from ..traits import Trait


def near_groups(name: str, coords: Sequence[str], reach: float, columns: Sequence[str], key: str = "vec_id") -> Transformation:
    """Groups of points linked by steps of at most `reach`, over a set that fits one task."""

    def run(part: pd.DataFrame) -> pd.DataFrame:
        points = part[list(coords)].astype(float).to_numpy()
        owner = list(range(len(points)))

        def root(i: int) -> int:
            while owner[i] != i:
                owner[i] = owner[owner[i]]
                i = owner[i]
            return i

        for i in range(len(points)):
            for j in range(i):
                if ((points[i] - points[j]) ** 2).sum() <= reach**2:
                    owner[root(i)] = root(j)
        groups = part.groupby([root(i) for i in range(len(points))])[key]
        return pd.DataFrame({"least_id": groups.min().to_numpy(), "size": groups.size().to_numpy()})

    return opaque_set(name, run, "least_id long, size long", columns, ("least_id", "size"), (Trait.AGGREGATOR,))
