"""Attribute mappings between the input and output of a transformation, and null-safe matching on them."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass
from functools import lru_cache, reduce

from pyspark import SparkContext
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..errors import LineageError

@lru_cache(maxsize=65_536)
def references(expression: str) -> tuple[tuple[str, int, int, frozenset[str]], ...]:
    """The attributes an expression reads, by Spark's own parser: (name, start, end, lambda variables in force there)."""
    jvm = SparkContext._jvm
    if jvm is None:
        raise LineageError("attribute expressions are read by Spark's parser: start a session first")
    parser = getattr(getattr(jvm.org.apache.spark.sql.catalyst.parser, "CatalystSqlParser$"), "MODULE$")
    found: list[tuple[str, int, int, frozenset[str]]] = []

    def walk(node, bound: frozenset[str]) -> None:
        kind = node.getClass().getSimpleName()
        if kind in ("UnresolvedAttribute", "UnresolvedNamedLambdaVariable"):
            name = node.nameParts().apply(0)
            if name.lower() not in bound:
                start = node.origin().startIndex().get()
                end = expression.index("`", start + 1) + 1 if expression[start] == "`" else start + len(name)
                found.append((name, start, end, bound))
            return
        if kind == "LambdaFunction":
            named = node.arguments()
            walk(node.function(), bound | {named.apply(i).nameParts().apply(0).lower() for i in range(named.size())})
            return
        below = node.children()
        for i in range(below.size()):
            walk(below.apply(i), bound)

    walk(parser.parseExpression(expression), frozenset())
    return tuple(sorted(found, key=lambda f: f[1]))


def names_in(expression: str) -> set[str]:
    """The attribute names an expression reads."""
    return {name for name, *_ in references(expression)}


def captures(expression: str, values: dict[str, str]) -> bool:
    """Whether a value put into the expression would read a lambda variable in place of an attribute."""
    return any(bound & {n.lower() for n in names_in(values[name])} for name, _, _, bound in references(expression) if bound and name in values)


def substitute(expression: str, values: dict[str, str]) -> str:
    """The expression with attributes replaced by expressions of their own."""
    out, at = [], 0
    for name, start, end, _ in references(expression):
        inner = values.get(name)
        out += [expression[at:start], expression[start:end] if inner is None else inner if inner.isidentifier() else f"({inner})"]
        at = end
    return "".join([*out, expression[at:]])


@dataclass(frozen=True)
class ForwardMap:
    """Expressions over input attributes that equal output attributes."""

    exprs: tuple[str, ...]
    outputs: tuple[str, ...]

    def reads(self) -> set[str]:
        return set().union(*map(names_in, self.exprs)) if self.exprs else set()

    def then(self, following: ForwardMap) -> ForwardMap | None:
        """This map followed by one over its outputs, where all it reads is mapped."""
        values = dict(zip(self.outputs, self.exprs, strict=True))
        if not following.reads() <= set(values) or any(captures(e, values) for e in following.exprs):
            return None
        return ForwardMap(tuple(substitute(e, values) for e in following.exprs), following.outputs)


@dataclass(frozen=True)
class BackwardMap:
    """Input attributes that equal expressions over output attributes."""

    inputs: tuple[str, ...]
    exprs: tuple[str, ...]

    def reads(self) -> set[str]:
        return set().union(*map(names_in, self.exprs)) if self.exprs else set()

    def then(self, following: BackwardMap) -> BackwardMap | None:
        """This step's map read through the following step's: input attributes from the last output."""
        values = dict(zip(following.inputs, following.exprs, strict=True))
        if not self.reads() <= set(values) or any(captures(e, values) for e in self.exprs):
            return None
        return BackwardMap(self.inputs, tuple(substitute(e, values) for e in self.exprs))

    def restrict(self, inputs: Sequence[str]) -> BackwardMap | None:
        have = dict(zip(self.inputs, self.exprs, strict=True))
        return BackwardMap(tuple(inputs), tuple(have[i] for i in inputs)) if set(inputs) <= set(have) else None


def same(columns: Sequence[str]) -> tuple[ForwardMap, BackwardMap]:
    """Attributes carried through unchanged."""
    cols = tuple(columns)
    return ForwardMap(cols, cols), BackwardMap(cols, cols)


def matching(rows: DataFrame, exprs: Sequence[str], wanted: DataFrame, wanted_exprs: Sequence[str], small: bool | None = None) -> DataFrame:
    """The rows whose expressions equal, null-safe, those of some wanted row: one semi-join, no copies.

    small: broadcast the wanted keys (True), never (False), or let the optimiser's size estimate decide (None)."""
    keys = wanted.select(*[F.expr(e).alias(f"__k{i}") for i, e in enumerate(wanted_exprs)])
    if not exprs:
        return rows.join(keys.limit(1), F.lit(True), "left_semi")
    keys = F.broadcast(keys.distinct()) if small else keys
    condition: Column = reduce(lambda a, b: a & b, [F.expr(e).eqNullSafe(F.col(f"__k{i}")) for i, e in enumerate(exprs)])
    return rows.join(keys, condition, "left_semi")


def same_rows(rows: DataFrame, wanted: DataFrame, columns: Sequence[str]) -> DataFrame:
    """The rows that equal some wanted row on the columns."""
    names = [f"`{c}`" for c in columns]
    return matching(rows, names, wanted, names)
