"""Ranks, groups, composition rules, normalisation."""

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from rowtrace.functions.mappings import BackwardMap, ForwardMap, names_in, substitute
from rowtrace.operators import blackbox, derive, flat_map_rows, fold_groups, keep_rows, nest_groups, pivot_groups, project, rank_rows, sample_rows, serial_number
from rowtrace.plans import best_pair, collapse_all, combine, exhaustive_normalize, normalize, plan_lineage
from rowtrace.plans.normalize import Merger, vector, worst_first
from rowtrace.traits import IMPLIED, Trait, best_trait, close, group_of, group_vector
from rowtrace.workloads.registry import TRAIT_ROWS, example_steps
from rowtrace.workloads.sales_jump import tail
from rowtrace.workloads.sequences import random_sequence

PAIR = ("a", "b")
pytestmark = pytest.mark.usefixtures("spark")  # attribute expressions are read by Spark's parser


def test_closure_and_ranks():
    assert close([Trait.FORWARD_KEY]) == {Trait.FORWARD_KEY, Trait.KEY_PRESERVING, Trait.CONTEXT_FREE, Trait.AGGREGATOR}
    assert close([Trait.FILTER]) == {Trait.FILTER, Trait.TOTAL_MAP, Trait.BACKWARD_KEY, Trait.DISPATCHER}
    assert close([]) == {Trait.BLACK_BOX} and best_trait([Trait.DISPATCHER, Trait.AGGREGATOR]) is Trait.DISPATCHER
    assert [t.group for t in Trait] == [1, 1, 1, 2, 2, 2, 2, 2, 3, 4, 5]
    assert all(t.rank < i.rank for t, more in IMPLIED.items() for i in more)
    assert {t for t in Trait if not t.needs_input} == {Trait.FILTER, Trait.AUTHOR_FREE, Trait.TOTAL_MAP}


def test_example_traits():
    for step, best, further in TRAIT_ROWS:
        t = example_steps()[step]
        assert t.best.label == best
        assert not further or t.has(Trait[further.upper()])
    steps = example_steps()
    assert all(steps[s].has(Trait.BACKWARD_KEY) for s in ("T1", "T2", "T5", "T6", "T7")) and not steps["T4"].has(Trait.BACKWARD_KEY)
    assert all(steps[s].has(Trait.TOTAL_MAP) for s in ("T2", "T5", "T6"))
    assert all(steps[s].has(Trait.FORWARD_KEY) for s in ("T4", "T5", "T7"))


def test_expression_names_and_substitution():
    assert names_in("cast(q1 + coalesce(x, 'q9') as double) / 3") == {"q1", "x"}
    assert substitute("a + f(b)", {"a": "x", "b": "y + 1"}) == "x + f((y + 1))"
    assert ForwardMap(("month(d)",), ("m",)).then(ForwardMap(("m * 2",), ("k",))) == ForwardMap(("(month(d)) * 2",), ("k",))
    assert BackwardMap(("a",), ("b",)).then(BackwardMap(("b",), ("c",))) == BackwardMap(("a",), ("c",))


def test_normalisation_example():
    steps, merger = tail(), Merger()
    assert vector(steps) == (2, 2, 0, 0, 0)
    assert best_pair(steps, merger) == 0
    for i in range(3):
        merged = combine(steps[i], steps[i + 1])
        assert vector([*steps[:i], merged, *steps[i + 2 :]]) == (1, 2, 0, 0, 0)
    out = normalize(steps, merger)
    assert [s.best for s in out] == [Trait.FORWARD_KEY, Trait.BACKWARD_KEY] and vector(out) == (0, 2, 0, 0, 0)
    assert merger.combinations <= len(steps) * (len(steps) - 1) // 2
    assert [s.name for s in normalize(out)] == [s.name for s in out]
    assert exhaustive_normalize(steps)[0] == (0, 2, 0, 0, 0)


QUARTERS = ("name", "q1", "q4")
PIVOT = pivot_groups("pivot", ["name"], {"q1": ("q = 1", "v"), "q4": ("q = 4", "v")}, ("id", "name", "q", "v"))
MEAN = derive("mean", {"m": "q1 / 3"}, QUARTERS, ["name"])
KEEP = keep_rows("keep", "q4 > 2", QUARTERS, ["name"])


@pytest.mark.parametrize(
    "a, b, best",
    [
        (flat_map_rows("split", "array(struct(1 AS x))", ("id", "t"), ("id", "x"), ["id"], {"id": "id"}), keep_rows("keep", "x = 1", ("id", "x"), ["id"]), Trait.BACKWARD_KEY),
        (MEAN, keep_rows("keep", "q4 > 2", (*QUARTERS, "m"), ["name"]), Trait.TOTAL_MAP),
        (KEEP, project("names", {"name": "name"}, QUARTERS, ["name"], ["name"]), Trait.BACKWARD_KEY),
        (project("no key", {"b": "b"}, PAIR, ["a"]), project("next", {"c": "b + 1"}, ("b",)), Trait.DISPATCHER),
        (PIVOT, MEAN, Trait.FORWARD_KEY),
        (derive("month", {"m": "month(d)"}, ("d", "v"), ["d"]), fold_groups("by month", {"m": "m"}, {"t": "sum(v)"}, ("d", "v", "m")), Trait.FORWARD_KEY),
        (fold_groups("by part", {"p": "p"}, {"brand": "min(brand)", "v": "sum(v)"}, ("p", "brand", "v")), fold_groups("by brand", {"brand": "brand"}, {"v": "sum(v)"}, ("p", "brand", "v")), Trait.AGGREGATOR),
        (fold_groups("sums", {"k": "k"}, {"s": "sum(v)"}, ("k", "v")), fold_groups("by sum", {"s": "s"}, {"n": "count(1)"}, ("k", "s")), Trait.AGGREGATOR),
        (PIVOT, KEEP, Trait.BLACK_BOX),
        (flat_map_rows("lines", "array(struct(1 AS line))", ("id", "t"), ("line",)), fold_groups("by line", {"line": "line"}, {"n": "count(1)"}, ("line",)), Trait.BLACK_BOX),
        (rank_rows("rank", ["n"], ["v"], ("n", "v")), fold_groups("per n", {"n": "n"}, {"m": "max(rank)"}, ("n", "v", "rank")), Trait.FORWARD_KEY),
        (serial_number("serial", ["a"], PAIR), keep_rows("keep", "serial < 3", (*PAIR, "serial")), Trait.BLACK_BOX),
        (KEEP, KEEP, Trait.FILTER),
    ],
)
def test_composition_table(a, b, best):
    assert combine(a, b).best is best


def test_author_procedures_compose():
    free = blackbox("with source", lambda df: df, PAIR, PAIR).but(author=lambda rows: rows, author_needs_input=False)
    assert combine(free, keep_rows("keep", "a > 1", PAIR)).best is Trait.AUTHOR_FREE
    given = blackbox("with input", lambda df: df, PAIR, PAIR).but(author=lambda rows, source: source)
    kept = blackbox("free too", lambda df: df, PAIR, PAIR).but(author=lambda rows: rows, author_needs_input=False)
    assert combine(given, kept).best is Trait.AUTHOR_INPUT


def test_flags_travel():
    s = sample_rows("part", 0.5, 1, PAIR)
    assert not combine(s, keep_rows("keep", "a > 1", PAIR)).deterministic
    assert not combine(PIVOT, KEEP).complete and combine(PIVOT, MEAN).complete


def test_declared_map_rescues_a_second_fold():
    first = fold_groups("by part", {"p": "p"}, {"brand": "min(brand)", "v": "sum(v)"}, ("p", "brand", "v"))
    first = first.but(forward=(*first.forward, ForwardMap(("brand",), ("brand",))))
    assert combine(first, fold_groups("by brand", {"brand": "brand"}, {"v": "sum(v)"}, ("p", "brand", "v"))).best is Trait.FORWARD_KEY


def test_inverse_gives_a_free_procedure():
    assert nest_groups("nest", ["k"], ["v"], ("k", "v")).best is Trait.AUTHOR_FREE


@settings(max_examples=40, deadline=None)
@given(st.integers(2, 9), st.integers(0, 10_000))
def test_normalisation_never_makes_it_worse(n, seed):
    steps, merger = random_sequence(n, seed, opaque=0.15), Merger()
    out = normalize(steps, merger)
    before, after = worst_first(vector(steps)), worst_first(vector(out))
    assert after <= before and merger.combinations <= n * (n - 1) // 2 + n
    black = [i for i, s in enumerate(out) if s.best is Trait.BLACK_BOX]
    assert black in ([], [len(out) - 1])
    assert sum(len(s.parts or (s.name,)) for s in out) == n
    if n <= 7:
        assert worst_first(exhaustive_normalize(steps)[0]) <= after


def test_sixty_steps_stay_cheap():
    steps = random_sequence(60, 1)
    plan = plan_lineage(steps)
    assert plan.combinations <= 60 * 59 // 2 and len(plan.needed) < 59
    assert collapse_all(steps).parts and group_vector(s.traits for s in steps) == vector(steps)


def test_plain_maps_move_no_step():
    box = blackbox("box", lambda df: df, PAIR, PAIR)
    assert group_of(box.traits) == group_of(box.but(forward=(ForwardMap(("a",), ("a",)),), backward=(BackwardMap(("a",), ("a",)),)).traits) == 5


def test_needed_sets():
    plan = plan_lineage(tail(), normalized=False)
    assert set(plan.needed) == {3} and "saves" in plan.explain()
    assert set(plan_lineage(tail()).needed) == {1}
