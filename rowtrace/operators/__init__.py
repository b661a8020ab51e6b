"""Transformations and the builders that declare what is known about them."""

from .base import MultiTransformation, Transformation
from .groups import dedupe, expand_groups, fold_all, fold_groups, nest_groups, pivot_groups, vector_udaf
from .joins import anti, cross, except_all, except_sets, intersect_all, intersect_sets, join_asof, join_on, join_valid_period, join_where, semi, union_all, union_sets
from .opaque import blackbox, frame_rows, gap_groups, opaque_groups, opaque_rows, opaque_set, rank_rows, sample_rows, serial_number, shift_rows, sort_rows, sql_step, top_rows
from .rows import derive, flat_map_rows, keep_rows, project, split_list, table_fn, vector_udf

__all__ = [
    "MultiTransformation", "Transformation", "anti", "blackbox", "cross", "dedupe", "derive", "except_all", "except_sets", "expand_groups", "flat_map_rows", "fold_all",
    "fold_groups", "frame_rows", "gap_groups", "intersect_all", "intersect_sets", "join_asof", "join_on", "join_valid_period", "join_where", "keep_rows", "nest_groups",
    "opaque_groups", "opaque_rows", "opaque_set", "pivot_groups", "project", "rank_rows", "sample_rows", "semi", "serial_number", "shift_rows", "sort_rows",
    "split_list", "sql_step", "table_fn", "top_rows", "union_all", "union_sets", "vector_udaf", "vector_udf",
]
