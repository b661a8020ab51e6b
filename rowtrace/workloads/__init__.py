"""The running example, generated sequences, experiments, and the registered queries."""

from . import further, registry

__all__ = ["further", "registry"]
