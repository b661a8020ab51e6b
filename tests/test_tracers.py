"""Every procedure against the class definitions, the theorems on random instances, and what is refused."""

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from rowtrace import brute, checks
from rowtrace.costs import precision
from rowtrace.errors import InverseNotUsable, MissingIntermediate, NotInOutput, NotTraceable, SearchBudgetExceeded
from rowtrace.operators import blackbox, dedupe, derive, expand_groups, flat_map_rows, fold_all, fold_groups, gap_groups, keep_rows, nest_groups, opaque_groups, opaque_rows, project, rank_rows, sample_rows, sort_rows, sql_step
from rowtrace.plans import Pipeline, plan_lineage
from rowtrace.sources import IntermediateStore, build_index, source
from rowtrace.tracers import narrow, trace, trace_by_inverse, trace_by_subset_search, trace_pairs
from rowtrace.traits import Trait

SCHEMA = "k string, v long"
COLS = ("k", "v")


def rows_of(df):
    return sorted(map(tuple, df.collect()), key=str)


@pytest.fixture(scope="module")
def items(spark):
    return spark.createDataFrame([("a", 1), ("a", 3), ("b", 4), ("b", 5), (None, 7), ("c", None)], SCHEMA)


SUMS = fold_groups("sums", {"k": "k"}, {"s": "sum(v)"}, COLS)


def test_all_procedures_agree_on_one_step(spark, items):
    t = derive("plus", {"w": "v + 1"}, COLS, ["k", "v"])
    wanted = t(items).where("k = 'a' OR k IS NULL")
    want = rows_of(items.where("k = 'a' OR k IS NULL"))
    for trait in (Trait.TOTAL_MAP, Trait.BACKWARD_KEY, Trait.FORWARD_KEY, Trait.KEY_PRESERVING, Trait.DISPATCHER, Trait.CONTEXT_FREE):
        for narrowed in (True, False):
            assert rows_of(trace(t, wanted, items, trait, narrowed=narrowed).lineage) == want, trait
    one = items.where("k = 'a'")
    assert rows_of(trace(t, t(one), items, Trait.AGGREGATOR).lineage) == rows_of(one)


def test_costs_follow_the_classes(spark, items):
    t = derive("plus", {"w": "v + 1"}, COLS, ["k", "v"])
    wanted, n = t(items).where("k = 'a'"), 6
    costs = {}
    for trait in (Trait.TOTAL_MAP, Trait.BACKWARD_KEY, Trait.FORWARD_KEY, Trait.KEY_PRESERVING, Trait.DISPATCHER, Trait.CONTEXT_FREE, Trait.AGGREGATOR, Trait.BLACK_BOX):
        r = trace(t, wanted, items, trait, measure=True, narrowed=False).report
        costs[trait] = (r.calls, r.reads)
    assert costs[Trait.TOTAL_MAP] == costs[Trait.BLACK_BOX] == (0, 0)
    assert costs[Trait.BACKWARD_KEY] == costs[Trait.FORWARD_KEY] == (0, n)
    assert costs[Trait.KEY_PRESERVING] == costs[Trait.DISPATCHER] == (n, n)
    assert costs[Trait.CONTEXT_FREE][0] <= 16 * n and costs[Trait.AGGREGATOR][0] <= 2 ** (n + 1)


def test_null_groups_and_empty_sets(spark, items):
    assert rows_of(trace(SUMS, SUMS(items).where("k IS NULL"), items).lineage) == [(None, 7)]
    assert trace(SUMS, SUMS(items).limit(0), items).lineage.count() == 0
    empty = items.limit(0)
    assert SUMS(empty).count() == 0 and trace(SUMS, SUMS(items), empty).lineage.count() == 0
    whole = fold_all("all", {"s": "sum(v)"}, COLS)
    assert whole(empty).count() == 0 and checks.stable(whole, items)
    assert trace(whole, whole(items), items).lineage.count() == items.count()
    assert trace(whole, whole(items).limit(0), items).lineage.count() == 0


def test_strict_refuses_rows_that_are_no_output(spark, items):
    with pytest.raises(NotInOutput):
        trace(SUMS, spark.createDataFrame([("zz", 1)], "k string, s long"), items, strict=True)


def test_the_printed_shortcut_resumes_safely(spark):
    rows = spark.createDataFrame([("a", 1), ("a", 3), ("b", 4), ("b", 5)], SCHEMA)
    t = fold_groups("sums, no keys", {"k": "k"}, {"s": "sum(v)"}, COLS, keep_keys=False)
    wanted = spark.createDataFrame([(4,)], "s long")
    for prune in ("safe", "printed"):
        assert rows_of(trace_by_subset_search(t, wanted, rows, prune=prune)) == [("a", 1), ("a", 3)]
    assert brute.smallest_subset(lambda r: {(sum(v for x, v in r if x == k),) for k in {x for x, _ in r}}, [(4,)], [("a", 1), ("a", 3), ("b", 4), ("b", 5)]) == {("a", 1), ("a", 3)}


def test_equal_sums_of_different_groups_stay_apart(spark):
    rows = spark.createDataFrame([("a", 2), ("b", 2), ("b", 3)], SCHEMA)
    t = fold_groups("sums, no keys", {"k": "k"}, {"s": "sum(v)"}, COLS, keep_keys=False)
    assert rows_of(trace(t, spark.createDataFrame([(2,)], "s long"), rows).lineage) == [("a", 2)]


def test_budget(spark):
    rows = spark.range(30).selectExpr("'u' AS k", "id * 1000 AS v")
    t = gap_groups("gaps", "k", "v", 10, {"n": "count(1)", "first": "min(v)"}, COLS)
    with pytest.raises(SearchBudgetExceeded):
        trace(t, t(rows).limit(1), rows)
    found = trace(t, t(rows).limit(1), rows, on_budget="everything")
    assert not found.exact and found.lineage.count() == 30


def test_nondeterministic_steps_are_not_run_again(spark, items):
    part = sample_rows("part", 0.5, 3, COLS)
    out = part(items)
    assert rows_of(trace(part, out, items).lineage) == rows_of(out)
    with pytest.raises(NotTraceable):
        trace(part, out, items, Trait.DISPATCHER)


def test_inverse_only_for_aggregators(spark, items):
    t = nest_groups("nest", ["k"], ["v"], COLS)
    assert rows_of(trace_by_inverse(t, t(items).where("k = 'b'"))) == [("b", 4), ("b", 5)]
    assert checks.inverse(t, items)
    plain = derive("plus", {"w": "v + 1"}, COLS)
    lone = blackbox("reversible", lambda df: df, COLS, COLS).but(inverse=lambda df: df)
    for x in (lone, project("shift", {"u": "v + 1"}, COLS).but(inverse=lambda df: df)):
        with pytest.raises(InverseNotUsable):
            trace_by_inverse(x, items)
    assert plain.best is Trait.DISPATCHER or plain.best is Trait.TOTAL_MAP


def test_opaque_python(spark, items):
    import pandas as pd

    doubled = opaque_rows("double", lambda parts: (pd.DataFrame({"__at": range(len(p)), "w": p["v"].fillna(0).astype("int64") * 2}) for p in parts), "w long", COLS, ("w",))
    assert rows_of(trace(doubled, spark.createDataFrame([(8,)], "w long"), items).lineage) == [("b", 4)]
    sums = opaque_groups("sums", ["k"], lambda g: pd.DataFrame({"k": [g["k"].iloc[0]], "s": [int(g["v"].sum())]}), "k string, s long", COLS, ("k", "s"), ["k"], [Trait.KEY_PRESERVING])
    assert sums.best is Trait.KEY_PRESERVING
    assert rows_of(trace(sums, sums(items).where("k = 'b'"), items).lineage) == [("b", 4), ("b", 5)]
    sql = sql_step("by sql", "SELECT k, sum(v) AS s FROM {input} GROUP BY k", COLS, ("k", "s"), forward=SUMS.forward, out_key=["k"], complete=True)
    assert rows_of(trace(sql, sql(items).where("k = 'a'"), items).lineage) == [("a", 1), ("a", 3)]


def test_narrowing_keeps_whole_blocks(spark, items):
    t = SUMS.but(declared=frozenset({Trait.AGGREGATOR}), out_key=None)
    assert t.best is Trait.AGGREGATOR
    wanted = t(items).where("k = 'a'")
    assert rows_of(narrow(t, wanted, items)) == [("a", 1), ("a", 3)]
    assert rows_of(trace(t, wanted, items).lineage) == [("a", 1), ("a", 3)]


@settings(max_examples=8, deadline=None)
@given(st.lists(st.tuples(st.sampled_from("abc"), st.integers(0, 3)), min_size=1, max_size=5, unique=True))
def test_folds_against_the_definition(spark, data):
    rows = spark.createDataFrame(data, SCHEMA)
    fn = lambda r: [(k, sum(v for x, v in r if x == k)) for k in sorted({x for x, _ in r})]
    for out in fn(data):
        want = sorted(brute.aggregator_lineage(fn, [out], data))
        wanted = spark.createDataFrame([out], "k string, s long")
        assert rows_of(trace(SUMS, wanted, rows).lineage) == want
        assert rows_of(trace(SUMS, wanted, rows, Trait.KEY_PRESERVING).lineage) == want


@settings(max_examples=8, deadline=None)
@given(st.lists(st.tuples(st.sampled_from("abc"), st.integers(0, 4)), min_size=1, max_size=6, unique=True), st.integers(0, 4))
def test_expansion_against_the_definition(spark, data, wanted):
    rows = spark.createDataFrame(data, SCHEMA)
    t = flat_map_rows("below", "transform(sequence(0, v), x -> struct(x AS o))", COLS, ("o",))
    want = sorted(brute.dispatcher_lineage(lambda r: [(o,) for _, v in r for o in range(v + 1)], [(wanted,)], data))
    s = spark.createDataFrame([(wanted,)], "o long")
    assert rows_of(trace(t, s, rows).lineage) == want
    assert sorted({tuple(p.input) for p in trace_pairs(t, s, rows).collect()}) == want


def test_union_law(spark, items):
    a, b = SUMS(items).where("k = 'a'"), SUMS(items).where("k = 'b'")
    both = trace(SUMS, a.union(b), items).lineage
    assert rows_of(both) == rows_of(trace(SUMS, a, items).lineage.union(trace(SUMS, b, items).lineage))
    assert precision(both, items)[1] == 1.0


def test_falsifiers(spark, items):
    rows = items.where("k IS NOT NULL AND v IS NOT NULL")
    keep = keep_rows("keep", "v > 2", COLS)
    assert set(checks.suggest_traits(keep, rows)) >= {Trait.FILTER, Trait.DISPATCHER}
    assert Trait.DISPATCHER not in checks.suggest_traits(SUMS, rows)
    assert {Trait.KEY_PRESERVING, Trait.CONTEXT_FREE} <= set(checks.suggest_traits(SUMS, rows))
    gaps = gap_groups("gaps", "k", "v", 2, {"n": "count(1)", "first": "min(v)"}, COLS)
    chain = spark.createDataFrame([("a", 1), ("a", 3), ("a", 5)], SCHEMA)
    assert not checks.dispatcher(gaps, chain) and checks.complete(SUMS, rows) and not checks.complete(keep, rows)
    assert checks.deterministic(SUMS, rows)
    advice = dict(checks.advise([fold_groups("no keys", {"k": "k"}, {"s": "sum(v)"}, COLS, keep_keys=False), rank_rows("rank", [], ["v"], COLS), keep]))
    assert set(advice) == {"no keys", "rank"}


def test_sequences_saved_recomputed_and_planned_agree(spark, items):
    steps = [derive("plus", {"w": "coalesce(v, 0) + 1"}, COLS, ["k", "v"]), keep_rows("some", "w > 2", (*COLS, "w"), ["k", "v"]), fold_groups("sums", {"k": "k"}, {"s": "sum(w)"}, (*COLS, "w")), project("shift", {"k": "k", "t": "s + 1"}, ("k", "s"), ["k"], ["k"])]
    results = []
    for policy in ("store", "recompute", "auto"):
        for normalized, every in ((True, False), (False, False), (False, True)):
            pipe, store = Pipeline(list(steps), policy), IntermediateStore(spark)
            plan = plan_lineage(steps, normalized, every)
            out = pipe.load(items, plan, store)
            found = pipe.trace_planned(out.where("k = 'b'"), items, plan, store, measure=True)
            results.append(rows_of(found.lineage))
            assert found.report.steps == len(plan.steps)
            if policy == "store" and every:
                assert found.report.stored_rows > 0 and len(store.manifest()) == 3
            store.clear()
    assert all(r == [("b", 4), ("b", 5)] for r in results)
    assert rows_of(Pipeline(steps).trace_stepwise(Pipeline(steps).run(items).where("k = 'b'"), items).lineage) == [("b", 4), ("b", 5)]


def test_missing_set_is_named(spark, items):
    steps = [keep_rows("some", "v > 0", COLS, ["k"]), SUMS]
    pipe = Pipeline(steps)
    plan = plan_lineage(steps, normalized=False)
    with pytest.raises(MissingIntermediate):
        pipe.trace_planned(pipe.run(items), items, plan, IntermediateStore(spark))


def test_rescued_black_box_is_never_larger(spark):
    rows = spark.createDataFrame([(i, i % 3, i * 7 % 5) for i in range(12)], "id long, n long, v long")
    cols = ("id", "n", "v")
    steps = [rank_rows("rank", ["n"], ["v", "id"], cols), fold_groups("most", {"n": "n"}, {"m": "max(rank)"}, (*cols, "rank"))]
    pipe = Pipeline(steps)
    wanted = pipe.run(rows).where("n = 1")
    merged = pipe.trace_planned(wanted, rows, plan_lineage(steps)).lineage
    assert rows_of(merged) == rows_of(rows.where("n = 1"))
    stepwise = pipe.trace_stepwise(wanted, rows)
    assert not stepwise.exact and merged.subtract(stepwise.lineage).count() == 0


def test_indexes_give_the_same_rows(spark, items):
    keyed = derive("plus", {"w": "v + 1"}, COLS, ["k", "v"])
    assert rows_of(build_index(keyed, items, "key").trace(keyed(items).where("k = 'a'"))) == [("a", 1), ("a", 3)]
    assert rows_of(build_index(SUMS, items, "function").trace(SUMS(items).where("k IS NULL OR k = 'b'"))) == [("b", 4), ("b", 5), (None, 7)]
    assert rows_of(build_index(SUMS, items, "block").trace(SUMS(items).where("k = 'b'"))) == [("b", 4), ("b", 5)]
    below = flat_map_rows("below", "transform(sequence(0, coalesce(v, 0)), x -> struct(x AS o))", COLS, ("o",), ("k", "v"))
    emitted = build_index(below, items, "output")
    s = spark.createDataFrame([(5,)], "o long")
    assert emitted.columns == ("k", "v") and rows_of(emitted.trace(s, items)) == rows_of(trace(below, s, items).lineage) == [("b", 5), (None, 7)]
    with pytest.raises(NotTraceable):
        build_index(blackbox("box", lambda df: df, COLS, COLS), items, "key")


def test_sorts_dedupes_and_grouping_sets(spark, items):
    order = sort_rows("order", ["v"], COLS)
    assert order.best is Trait.FILTER and rows_of(trace(order, order(items), items).lineage) == rows_of(items)
    twice = items.union(items)
    once = dedupe("once", COLS)
    assert rows_of(once(twice)) == rows_of(items) and rows_of(trace(once, once(twice).where("k = 'c'"), items).lineage) == [("c", None)]
    rows = items.where("k IS NOT NULL AND v IS NOT NULL")
    pipe = Pipeline(expand_groups("cube", [["k"], []], {"s": "sum(v)"}, COLS, ["k", "v"]))
    assert rows_of(pipe.trace_stepwise(pipe.run(rows).where("grouping_set = 0 AND g_k = 'a'"), rows).lineage) == [("a", 1), ("a", 3)]
    assert pipe.trace_stepwise(pipe.run(rows).where("grouping_set = 1"), rows).lineage.count() == 4


def test_sources(spark, tmp_path, items):
    path = str(tmp_path / "rows.json")
    items.union(items).write.json(path)
    assert source(spark, path, "json", SCHEMA).count() == 6
    assert source(spark, path, "json", SCHEMA, key=["k"]).count() == 12


def test_key_map_traces_stay_in_the_jvm_and_prune(spark, smoke):
    rows = spark.read.parquet(f"{smoke}/orders.parquet")
    t = fold_groups("per customer", {"o_custkey": "o_custkey"}, {"n": "count(1)"}, tuple(rows.columns))
    plan = trace(t, t(rows).where("o_custkey = 7"), rows).lineage.select("o_orderkey")._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "LeftSemi" in plan and "o_totalprice" not in plan
    assert F is not None
