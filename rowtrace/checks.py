"""Falsifiers: traits, maps and procedures are tried on a small sample and either refuted or merely not refuted."""

from __future__ import annotations

from collections import Counter
from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .brute import partitions
from .errors import UnstableTransformation
from .functions.mappings import BackwardMap, ForwardMap
from .operators.base import Transformation
from .tracers.keymaps import trace_by_rebuild
from .tracers.simple import ITEM, tagged_items
from .traits import Trait


def _equal(a: DataFrame, b: DataFrame, columns: tuple[str, ...]) -> bool:
    a, b = a.select(*columns).distinct(), b.select(*columns).distinct()
    return a.exceptAll(b).limit(1).count() == 0 and b.exceptAll(a).limit(1).count() == 0


def stable(t: Transformation, rows: DataFrame) -> bool:
    """Nothing in, nothing out."""
    return t(rows.limit(0)).limit(1).count() == 0


def deterministic(t: Transformation, rows: DataFrame) -> bool:
    return _equal(t(rows), t(rows), t.out_cols)


def complete(t: Transformation, rows: DataFrame) -> bool:
    """Every single row gives output."""
    tagged = tagged_items(rows.distinct())
    return t.lift is not None and t.lift(tagged, [ITEM]).select(ITEM).distinct().count() == rows.distinct().count()


def dispatcher(t: Transformation, rows: DataFrame) -> bool:
    """The output is the union of what single rows give."""
    return t.lift is not None and _equal(t.lift(tagged_items(rows), [ITEM]), t(rows), t.out_cols)


def filter_(t: Transformation, rows: DataFrame) -> bool:
    return set(t.out_cols) == set(rows.columns) and dispatcher(t, rows) and t(rows).select(*rows.columns).exceptAll(rows).limit(1).count() == 0


#: Rows of a sample on which every subset is tried.
SUBSET_ROWS = 6


def _outputs_of_subsets(t: Transformation, rows: DataFrame, sizes: range) -> tuple[list, dict[int, Counter]]:
    """A few different rows, and by mask what each subset of them gives, as a bag; one lifted run over all subsets."""
    picked = rows.distinct().orderBy(F.xxhash64(*[F.col(f"`{c}`") for c in rows.columns])).limit(SUBSET_ROWS).collect()
    masks = [m for m in range(1, 1 << len(picked)) if m.bit_count() in sizes]
    cases = [(m, *r) for m in masks for i, r in enumerate(picked) if m >> i & 1]
    outs: dict[int, Counter] = {m: Counter() for m in masks}
    if cases:
        schema = rows.select(F.lit(0).cast("long").alias("__mask"), *[F.col(f"`{c}`") for c in rows.columns]).schema
        for r in t.lift(rows.sparkSession.createDataFrame(cases, schema), ["__mask"]).select("__mask", F.struct(*t.out_cols).alias("__out")).collect():
            outs[r["__mask"]][repr(r["__out"])] += 1
    return picked, outs


def aggregator(t: Transformation, rows: DataFrame) -> bool:
    """Complete, and every subset of a few rows falls into exactly one partition whose blocks each give one output and
    together what the subset gives. Outputs are counted before duplicates go."""
    if t.lift is None:
        return False
    picked, outs = _outputs_of_subsets(t, rows, range(1, SUBSET_ROWS + 1))
    for mask, whole in outs.items():
        members = [1 << i for i in range(len(picked)) if mask >> i & 1]
        single = {sum(b) for p in partitions(members) for b in p if outs[sum(b)].total() == 1}
        fits = sum(all(sum(b) in single for b in p) and sum((outs[sum(b)] for b in p), Counter()) == whole for p in partitions(members))
        if not whole or fits != 1:
            return False
    return True


def context_free(t: Transformation, rows: DataFrame) -> bool:
    """Whether two rows share a block does not change with a third beside them: single rows give one output, sharing one
    is an equivalence, and three rows give as many outputs as it says."""
    if t.lift is None:
        return False
    picked, outs = _outputs_of_subsets(t, rows, range(1, 4))
    count = {m: o.total() for m, o in outs.items()}
    if any(count[1 << i] != 1 for i in range(len(picked))) or any(n not in (1, 2) for m, n in count.items() if m.bit_count() == 2):
        return False
    for m, n in count.items():
        if m.bit_count() == 3:
            one = [1 << i for i in range(len(picked)) if m >> i & 1]
            together = sum(count[m ^ x] == 1 for x in one)
            if n != {0: 3, 1: 2, 3: 1}.get(together):
                return False
    return True


#: Blocks tried one by one where a step cannot be run per tag.
MOST_BLOCKS = 16


def _blockwise(t: Transformation, rows: DataFrame, inside: tuple[str, ...], outside: tuple[str, ...]) -> bool:
    """Rows with equal values of `inside` give exactly the outputs with these values of `outside`."""
    tags = [f"__b{i}" for i in range(len(inside))]
    tagged = rows.select(*[F.expr(e).alias(tag) for e, tag in zip(inside, tags, strict=True)], *[F.col(f"`{c}`") for c in rows.columns])
    if t.lift is not None:
        outs = t.lift(tagged, tags)
    else:
        parts = []
        for value in tagged.select(*tags).distinct().limit(MOST_BLOCKS + 1).collect():
            same = [F.col(tag).eqNullSafe(F.lit(value[tag])) for tag in tags]
            block = tagged.where(reduce(lambda a, b: a & b, same)).drop(*tags)
            parts.append(t(block).select(*[F.lit(value[tag]).alias(tag) for tag in tags], *t.out_cols))
        if len(parts) > MOST_BLOCKS:
            raise ValueError(f"{t.name}: more than {MOST_BLOCKS} blocks to run one by one; try a smaller sample")
        if not parts:
            return stable(t, rows)
        outs = reduce(DataFrame.unionByName, parts)
    astray = outs.where(" OR ".join(f"NOT (({o}) <=> {tag})" for o, tag in zip(outside, tags, strict=True)))
    return astray.limit(1).count() == 0 and _equal(outs, t(rows), t.out_cols)


def forward_map(t: Transformation, rows: DataFrame, m: ForwardMap) -> bool:
    """Blocks of equal mapped values give the outputs that hold these values, and nothing else gives them."""
    return _blockwise(t, rows, m.exprs, tuple(f"`{o}`" for o in m.outputs))


def backward_map(t: Transformation, rows: DataFrame, m: BackwardMap) -> bool:
    """Blocks of equal input attributes give the outputs that give these values back, and nothing else gives them."""
    return _blockwise(t, rows, tuple(f"`{i}`" for i in m.inputs), m.exprs)


def maps(t: Transformation, rows: DataFrame) -> list[ForwardMap | BackwardMap]:
    """The declared maps that the sample refutes."""
    return [m for m in t.forward if not forward_map(t, rows, m)] + [m for m in t.backward if not backward_map(t, rows, m)]


def author_procedure(t: Transformation, rows: DataFrame, most: int = 5) -> bool:
    """For a few outputs: the procedure finds input rows only, and those that the step's class defines; of a step
    without a class, rows that make the output again."""
    if t.author is None:
        return False
    from .tracers.dispatch import trace
    from .tracers.simple import trace_by_author

    plain = t.but(author=None, author_needs_input=True, inverse=None)
    for out in t(rows).distinct().limit(most).collect():
        wanted = rows.sparkSession.createDataFrame([out], t(rows.limit(0)).schema)
        found = trace_by_author(t, wanted, rows).select(*[F.col(f"`{c}`") for c in rows.columns])
        if found.subtract(rows).limit(1).count():
            return False
        if plain.best is Trait.BLACK_BOX:
            if wanted.select(*t.out_cols).subtract(t(found).select(*t.out_cols)).limit(1).count():
                return False
        elif not _equal(found, trace(plain, wanted, rows).lineage, tuple(rows.columns)):
            return False
    return True


def key_preserving(t: Transformation, rows: DataFrame) -> bool:
    """Each row alone gives one output, with a key of the whole output."""
    if t.lift is None or t.out_key is None:
        return False
    alone = t.lift(tagged_items(rows.distinct()), [ITEM])
    if alone.groupBy(ITEM).agg(F.count(F.lit(1)).alias("n")).where("n <> 1").limit(1).count():
        return False
    return not t.out_key or _equal(alone, t(rows), t.out_key)


def total_map(t: Transformation, rows: DataFrame) -> bool:
    return t.backward_over(t.in_cols) is not None and trace_by_rebuild(t, t(rows)).select(*rows.columns).exceptAll(rows.distinct()).limit(1).count() == 0


def inverse(t: Transformation, rows: DataFrame) -> bool:
    """Round trip both ways."""
    return t.inverse is not None and _equal(t.inverse(t(rows)), rows, tuple(rows.columns)) and _equal(t(t.inverse(t(rows))), t(rows), t.out_cols)


FALSIFIERS: dict[Trait, Callable[[Transformation, DataFrame], bool]] = {
    Trait.FILTER: filter_,
    Trait.DISPATCHER: dispatcher,
    Trait.AGGREGATOR: aggregator,
    Trait.CONTEXT_FREE: context_free,
    Trait.KEY_PRESERVING: key_preserving,
    Trait.TOTAL_MAP: total_map,
}


def suggest_traits(t: Transformation, sample: DataFrame) -> list[Trait]:
    """Traits the sample does not refute: a suggestion to whoever declares them, never taken by itself.

    Nothing is suggested for steps that make output of nothing, or another one each time."""
    if not (stable(t, sample) and deterministic(t, sample)):
        return []
    found = [trait for trait, holds in FALSIFIERS.items() if holds(t, sample)]
    return [f for f in found if f is not Trait.CONTEXT_FREE or Trait.AGGREGATOR in found]


def require_stable(t: Transformation, rows: DataFrame) -> Transformation:
    """t, or an error where it gives output without input."""
    if not stable(t, rows):
        raise UnstableTransformation(f"{t.name} gives output without input")
    return t


def advise(steps: list[Transformation]) -> list[tuple[str, str]]:
    """Steps that trace poorly, and what to declare to move them to a cheaper group."""
    out = []
    for s in steps:
        if s.best.group >= 3:
            if s.out_key is None and s.best is not Trait.BLACK_BOX:
                out.append((s.name, "keep the grouping attributes in the output, as its key"))
            elif s.best is Trait.BLACK_BOX:
                out.append((s.name, "declare attributes that keep rows of a block together, a class, or a procedure"))
            else:
                out.append((s.name, "declare a forward map onto the output key"))
    return out
