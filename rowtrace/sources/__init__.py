"""Where rows come from and where intermediate sets and indexes are kept."""

from .index import LineageIndex, build_index
from .store import IntermediateStore
from .tables import source, source_rows, table

__all__ = ["IntermediateStore", "LineageIndex", "build_index", "source", "source_rows", "table"]
