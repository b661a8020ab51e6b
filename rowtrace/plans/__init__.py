"""Sequences and graphs of transformations: composition, normalisation, what to save, tracing."""

from .compose import combine
from .graph import LineageGraph
from .normalize import best_pair, collapse_all, exhaustive_normalize, normalize
from .pipeline import LineagePlan, Pipeline, plan_lineage

__all__ = ["LineageGraph", "LineagePlan", "Pipeline", "best_pair", "collapse_all", "combine", "exhaustive_normalize", "normalize", "plan_lineage"]
