"""Tracing procedures for one transformation, and the choice among them."""

from .dispatch import trace, trace_pairs
from .keymaps import trace_by_backward_key, trace_by_forward_key, trace_by_rebuild
from .narrowing import narrow
from .pairing import trace_by_pairing
from .simple import trace_by_author, trace_by_inverse, trace_by_key_probe, trace_by_replay, trace_everything, trace_identity
from .subsets import trace_by_subset_search

__all__ = [
    "narrow", "trace", "trace_by_author", "trace_by_backward_key", "trace_by_forward_key", "trace_by_inverse", "trace_by_key_probe", "trace_by_pairing",
    "trace_by_rebuild", "trace_by_replay", "trace_by_subset_search", "trace_everything", "trace_identity", "trace_pairs",
]
