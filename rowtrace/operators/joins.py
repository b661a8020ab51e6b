"""Steps over two inputs. Each side is traced by the attributes of it that the output still holds."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.mappings import matching, same_rows
from ..traits import Trait
from .base import MultiTransformation


def _by_key(port: str, exprs: dict[str, str]):
    """Rows of a port whose key equals what the output says of it; a null key from an outer join finds nothing."""

    def find(rows: DataFrame, inputs: dict[str, DataFrame]) -> DataFrame:
        seen = rows.where(" OR ".join(f"({e}) IS NOT NULL" for e in exprs.values()))
        return matching(inputs[port], list(exprs), seen, list(exprs.values()))

    return find


def join_where(name: str, condition: str, left_key: dict[str, str], right_key: dict[str, str], select: dict[str, str], how: str = "inner") -> MultiTransformation:
    """A join by any condition over aliases l and r; keys: {port attribute: output expression}."""

    def run(inputs: dict[str, DataFrame]) -> DataFrame:
        joined = inputs["l"].alias("l").join(inputs["r"].alias("r"), F.expr(condition), how)
        return joined.select(*[F.expr(e).alias(o) for o, e in select.items()])

    return MultiTransformation(name, run, {"l": _by_key("l", left_key), "r": _by_key("r", right_key)}, {"l": Trait.BACKWARD_KEY, "r": Trait.BACKWARD_KEY}, tuple(select))


def join_on(name: str, on: dict[str, str], left_key: dict[str, str], right_key: dict[str, str], select: dict[str, str], how: str = "inner") -> MultiTransformation:
    return join_where(name, " AND ".join(f"l.{a} = r.{b}" for a, b in on.items()), left_key, right_key, select, how)


def cross(name: str, left_key: dict[str, str], right_key: dict[str, str], select: dict[str, str]) -> MultiTransformation:
    """Every left row with every right row; each side is found by its own key."""
    return join_where(name, "true", left_key, right_key, select)


def join_valid_period(name: str, on: dict[str, str], at: str, low: str, high: str, left_key: dict[str, str], right_key: dict[str, str], select: dict[str, str]) -> MultiTransformation:
    """Facts with the version valid at their time; an open period has no end. at, low, high: expressions over l and r."""
    keys = " AND ".join(f"l.{a} = r.{b}" for a, b in on.items())
    return join_where(name, f"{keys} AND {at} >= {low} AND ({high} IS NULL OR {at} < {high})", left_key, right_key, select)


def join_asof(name: str, on: str, left_at: str, right_at: str, left_key: dict[str, str], right_key: dict[str, str], left_cols: Sequence[str], right_cols: Sequence[str]) -> MultiTransformation:
    """The latest right row at or before each left row, by one merged, ordered pass per key."""
    from pyspark.sql import Window

    def run(inputs: dict[str, DataFrame]) -> DataFrame:
        right = inputs["r"].select(F.col(on).alias("__on"), F.col(right_at).alias("__at"), F.lit(0).alias("__side"), F.struct(*right_cols).alias("__r"))
        left = inputs["l"].select(F.col(on).alias("__on"), F.col(left_at).alias("__at"), F.lit(1).alias("__side"), F.struct(*left_cols).alias("__l"))
        both = right.unionByName(left, allowMissingColumns=True)
        order = Window.partitionBy("__on").orderBy("__at", "__side").rowsBetween(Window.unboundedPreceding, 0)
        return both.withColumn("__found", F.last("__r", ignorenulls=True).over(order)).where("__side = 1").select("__l.*", *[F.col("__found")[c].alias(c) for c in right_cols])

    return MultiTransformation(name, run, {"l": _by_key("l", left_key), "r": _by_key("r", right_key)}, {"l": Trait.BACKWARD_KEY, "r": Trait.BACKWARD_KEY}, (*left_cols, *right_cols))


def semi(name: str, on: dict[str, str], columns: Sequence[str]) -> MultiTransformation:
    """Left rows with a partner: the left side is its own lineage, the right side is found by the join key."""
    run = lambda i: i["l"].join(i["r"].select(*[F.col(b).alias(f"__{b}") for b in on.values()]), F.expr(" AND ".join(f"{a} = __{b}" for a, b in on.items())), "left_semi")
    right = lambda rows, i: matching(i["r"], list(on.values()), rows, list(on))
    return MultiTransformation(name, run, {"l": lambda rows, i: rows, "r": right}, {"l": Trait.FILTER, "r": Trait.BACKWARD_KEY}, tuple(columns))


def _all_if_any(side: DataFrame, rows: DataFrame) -> DataFrame:
    """The whole side, or none of it where no row is traced."""
    return side.join(F.broadcast(rows.limit(1).select(F.lit(1).alias("__any")))).drop("__any")


def anti(name: str, on: dict[str, str], columns: Sequence[str], right: str = "none") -> MultiTransformation:
    """Left rows without a partner. The right side's lineage is nothing, or all of it (`right`)."""
    run = lambda i: i["l"].join(i["r"].select(*[F.col(b).alias(f"__{b}") for b in on.values()]), F.expr(" AND ".join(f"{a} = __{b}" for a, b in on.items())), "left_anti")
    other = (lambda rows, i: _all_if_any(i["r"], rows)) if right == "all" else (lambda rows, i: i["r"].where("false"))
    return MultiTransformation(name, run, {"l": lambda rows, i: rows, "r": other}, {"l": Trait.FILTER, "r": Trait.BLACK_BOX if right == "all" else Trait.FILTER}, tuple(columns))


def union_sets(name: str, columns: Sequence[str]) -> MultiTransformation:
    """A set union: each port holds those traced rows that occur in it."""
    ports = {p: (lambda rows, i, p=p: same_rows(i[p].select(*columns), rows, columns)) for p in ("l", "r")}
    return MultiTransformation(name, lambda i: i["l"].select(*columns).unionByName(i["r"].select(*columns)).distinct(), ports, {"l": Trait.FILTER, "r": Trait.FILTER}, tuple(columns))


def union_all(name: str, columns: Sequence[str]) -> MultiTransformation:
    """Bags put together: a traced row stands for every equal row of either port."""
    return MultiTransformation(name, lambda i: i["l"].select(*columns).unionByName(i["r"].select(*columns)), union_sets(name, columns).ports, {"l": Trait.FILTER, "r": Trait.FILTER}, tuple(columns))


def intersect_all(name: str, columns: Sequence[str]) -> MultiTransformation:
    """Bags in common: the traced rows are found in both ports."""
    return MultiTransformation(name, lambda i: i["l"].select(*columns).intersectAll(i["r"].select(*columns)), union_sets(name, columns).ports, {"l": Trait.FILTER, "r": Trait.FILTER}, tuple(columns))


def except_all(name: str, columns: Sequence[str], right: str = "none") -> MultiTransformation:
    """Left rows beyond the right's copies: found in the left port."""
    ports = {"l": union_sets(name, columns).ports["l"], "r": except_sets(name, columns, right).ports["r"]}
    return MultiTransformation(name, lambda i: i["l"].select(*columns).exceptAll(i["r"].select(*columns)), ports, {"l": Trait.FILTER, "r": Trait.BLACK_BOX if right == "all" else Trait.FILTER}, tuple(columns))


def intersect_sets(name: str, columns: Sequence[str]) -> MultiTransformation:
    return MultiTransformation(name, lambda i: i["l"].select(*columns).intersect(i["r"].select(*columns)), {"l": lambda rows, i: rows, "r": lambda rows, i: rows}, {"l": Trait.FILTER, "r": Trait.FILTER}, tuple(columns))


def except_sets(name: str, columns: Sequence[str], right: str = "none") -> MultiTransformation:
    other = (lambda rows, i: _all_if_any(i["r"].select(*columns), rows)) if right == "all" else (lambda rows, i: i["r"].select(*columns).where("false"))
    return MultiTransformation(name, lambda i: i["l"].select(*columns).subtract(i["r"].select(*columns)), {"l": lambda rows, i: rows, "r": other}, {"l": Trait.FILTER, "r": Trait.BLACK_BOX if right == "all" else Trait.FILTER}, tuple(columns))
