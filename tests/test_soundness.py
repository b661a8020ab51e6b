"""What earlier versions got wrong, or did not look at: many partitions, names like SQL words, nulls under hashes, traits that
do not hold, saved sets, counted costs, several outputs."""

import random

import duckdb
import pandas as pd
import pytest
from pyspark.sql import functions as F

from rowtrace import checks
from rowtrace.errors import LineageError, UnstableTransformation
from rowtrace.functions.mappings import BackwardMap, ForwardMap, names_in, substitute
from rowtrace.operators import blackbox, derive, flat_map_rows, fold_all, fold_groups, gap_groups, keep_rows, project, rank_rows, serial_number, sql_step, vector_udaf, vector_udf
from rowtrace.plans import LineageGraph, Pipeline, combine, plan_lineage
from rowtrace.sources import IntermediateStore, build_index
from rowtrace.sources.store import shared_folder
from rowtrace.streaming.windows import stream_load, tumbling_step
from rowtrace.tracers import trace, trace_by_pairing
from rowtrace.tracers.pairing import find_blocks
from rowtrace.traits import Trait
from rowtrace.workloads.clusters import near_groups
from rowtrace.workloads.further import WAYS, balances_graph, traced_sequence
from rowtrace.workloads.registry import _events, region_graph
from rowtrace.workloads.sequences import COLS


def rows_of(df):
    return sorted(map(repr, df.collect()))


def test_serial_numbers_over_many_partitions(spark, tmp_path):
    path = str(tmp_path / "wide")
    wide = F.repeat(F.sha2(F.col("id").cast("string"), 256), 4)
    spark.range(1_000_000).select(F.pmod(F.xxhash64("id"), F.lit(1 << 40)).alias("a"), "id", wide.alias("wide")).write.parquet(path)
    rows = spark.read.parquet(path)
    before = {k: spark.conf.get(k) for k in ("spark.sql.shuffle.partitions", "spark.sql.adaptive.advisoryPartitionSizeInBytes")}
    try:
        spark.conf.set("spark.sql.shuffle.partitions", "8")
        spark.conf.set("spark.sql.adaptive.advisoryPartitionSizeInBytes", "4m")
        got = serial_number("serial", ["a", "id"], ("a", "id", "wide"))(rows)
        n = got.agg(F.count(F.lit(1)), F.min("serial"), F.max("serial"), F.count_distinct("serial"), F.count_distinct("wide")).first()
        assert tuple(n) == (1_000_000, 1, 1_000_000, 1_000_000, 1_000_000)
        pruned = got.select("id", "serial").where("serial % 100000 = 1")
        want = duckdb.sql(f"SELECT id, serial FROM (SELECT id, row_number() OVER (ORDER BY a, id) AS serial FROM '{path}/*.parquet') WHERE serial % 100000 = 1").fetchall()
        assert sorted(map(tuple, pruned.collect())) == sorted(want)
    finally:
        for k, v in before.items():
            spark.conf.set(k, v)


def test_serial_numbers_with_nulls_and_ties(spark):
    rows = spark.createDataFrame([(None, 1), (3, 2), (3, 2), (1, None)], "a int, b int")
    got = serial_number("serial", ["a", "b"], ("a", "b"))(rows).orderBy("serial").collect()
    assert [tuple(r) for r in got] == [(None, 1, 1), (1, None, 2), (3, 2, 3), (3, 2, 4)]
    assert serial_number("serial", ["a"], ("a", "b"))(rows.limit(0)).count() == 0


def test_names_like_sql_words(spark):
    assert names_in("month(date)") == {"date"}
    assert names_in("CASE WHEN date > date '2024-01-01' THEN `end` ELSE x END") == {"date", "end", "x"}
    assert names_in("transform(xs, x -> struct(x AS a, y + x AS b))") == {"xs", "y"}
    assert names_in("aggregate(xs, 0, (acc, x) -> acc + x * k)") == {"xs", "k"}
    assert names_in("interval 1 day + ts") == {"ts"} and names_in("cast(date as string) || 'date'") == {"date"}
    assert substitute("`end` + date", {"end": "a + 1", "date": "b"}) == "(a + 1) + b"
    assert substitute("transform(xs, x -> x + k)", {"k": "y * 2", "x": "no"}) == "transform(xs, x -> x + (y * 2))"


def test_a_value_is_not_taken_by_a_lambda_variable(spark):
    into = ForwardMap(("transform(xs, x -> x + k)",), ("o",))
    assert ForwardMap(("xs", "x * 2"), ("xs", "k")).then(into) is None
    assert ForwardMap(("xs", "y * 2"), ("xs", "k")).then(into) is not None
    assert BackwardMap(("a",), ("transform(xs, x -> x + k)",)).then(BackwardMap(("xs", "k"), ("xs", "x"))) is None


@pytest.mark.parametrize("name", ["date", "day", "end", "interval", "x"])
def test_an_unmapped_column_maps_nothing(spark, name):
    """The expansion emits a column of its own by that name; the input's column of the same name must not answer for it."""
    cols = ("id", name)
    expand = flat_map_rows("expand", f"transform(sequence(1, 3), i -> struct(cast(i + id as int) AS `{name}`))", cols, ("id", name), ["id"], {"id": "id"})
    fold = fold_groups("fold", {"k": f"`{name}` % 2"}, {"n": "count(1)"}, ("id", name))
    assert combine(expand, fold).best is Trait.BLACK_BOX


STEPS = [
    lambda c: derive("plus", {"x": f"{c} + 1"}, ("date", "end", c), ["end"]),
    lambda c: keep_rows("keep", f"`{c}` % 3 <> 0", ("date", "end", c), ["end"]),
    lambda c: project("swap", {"date": "`end` % 4", "end": "`end`", c: "date"}, ("date", "end", c), ["end"], ["end"]),
    lambda c: fold_groups("by date", {"date": "date"}, {"end": "min(`end`)", c: f"sum(`{c}`)"}, ("date", "end", c)),
    lambda c: fold_groups("by half", {"date": "date div 2"}, {"end": "max(`end`)", c: f"max(`{c}`)"}, ("date", "end", c)),
    lambda c: flat_map_rows("copies", f"transform(sequence(1, 1 + date % 2), x -> struct(x + `{c}` AS `{c}`))", ("date", "end", c), ("date", "end", c), ["end"], {"date": "date", "end": "`end`"}),
    lambda c: rank_rows("rank", ["date"], ["end"], ("date", "end", c), column="x") if c != "x" else keep_rows("all", "true", ("date", "end", c), ["end"]),
]


@pytest.mark.parametrize("seed", range(14))
def test_random_compositions_find_what_the_steps_find(spark, seed):
    rng = random.Random(seed)
    a, b = rng.choice(STEPS)("x"), rng.choice(STEPS)("x")
    rows = spark.createDataFrame([(rng.randrange(4), i, rng.randrange(9)) for i in range(9)], "date int, `end` int, x int")
    both = combine(a, b)
    middle = a(rows)
    outs = b(middle)
    wanted = outs.orderBy(*[f"`{c}`" for c in outs.columns]).limit(2)
    step = trace(a, trace(b, wanted, middle).lineage, rows).lineage
    found = trace(both, wanted, rows)
    if both.best is Trait.BLACK_BOX:
        assert step.subtract(found.lineage).count() == 0
    else:
        assert rows_of(found.lineage.distinct()) == rows_of(step.distinct()), (a.name, b.name, both.best)


COLUMNS = ("id", "k", "at")


@pytest.fixture(scope="module")
def points(spark):
    return spark.createDataFrame([(1, "a", 0), (2, "a", 4), (3, "a", 8), (4, "a", 30)], "id long, k string, at long")


def test_third_rows_refute_context_freeness(spark, points):
    gaps = gap_groups("gaps", "k", "at", 5, {"n": "count(1)", "least": "min(id)"}, COLUMNS)
    assert not checks.context_free(gaps, points) and checks.aggregator(gaps, points)
    assert Trait.CONTEXT_FREE not in checks.suggest_traits(gaps, points)
    near = near_groups("near", ("at", "at"), 7.0, COLUMNS, key="id")
    assert not checks.context_free(near, points) and Trait.AGGREGATOR in checks.suggest_traits(near, points)
    by = fold_groups("by", {"h": "at div 5"}, {"n": "count(1)"}, COLUMNS)
    assert checks.context_free(by, points) and checks.aggregator(by, points)
    without = fold_groups("without", {"h": "at div 5"}, {"n": "count(1)"}, COLUMNS, keep_keys=False)
    assert checks.context_free(without, points) and not checks.key_preserving(without, points)


def test_what_is_no_aggregator(spark, points):
    assert not checks.aggregator(keep_rows("some", "at > 3", COLUMNS, ["id"]), points)
    assert not checks.aggregator(flat_map_rows("twice", "array(struct(1 AS n), struct(2 AS n))", COLUMNS, ("id", "n"), ["id"], {"id": "id"}), points)
    assert checks.aggregator(derive("plus", {"m": "at + 1"}, COLUMNS, ["id"]), points)
    assert checks.aggregator(fold_all("all", {"n": "count(1)"}, COLUMNS), points)


def test_maps_are_tried_blockwise(spark, points):
    good = fold_groups("by", {"h": "at div 5"}, {"n": "count(1)"}, COLUMNS)
    assert checks.maps(good, points) == [] and checks.forward_map(good, points, good.forward[0])
    wrong = ForwardMap(("at div 4",), ("h",))
    assert checks.maps(good.but(forward=(wrong,)), points) == [wrong]
    plus = derive("plus", {"m": "at + 1"}, COLUMNS, ["id"])
    off = BackwardMap(("at",), ("m",))
    assert checks.maps(plus, points) == [] and checks.maps(plus.but(backward=(BackwardMap(("at",), ("m - 1",)),)), points) == []
    assert checks.maps(plus.but(backward=(off,)), points) == [off]
    text = sql_step("text", "SELECT k, count(*) AS n FROM {input} GROUP BY k", COLUMNS, ("k", "n"), forward=[ForwardMap(("k",), ("k",))])
    assert checks.maps(text, points) == []
    assert checks.maps(rank_rows("rank", ["k"], ["at"], COLUMNS), points) == []


def test_procedures_are_compared_with_the_class(spark, points):
    plus = derive("plus", {"m": "at + 1"}, COLUMNS, ["id"])
    own = plus.but(author=lambda wanted, rows: rows.join(wanted.select("id"), "id", "left_semi"))
    assert checks.author_procedure(own, points)
    assert not checks.author_procedure(plus.but(author=lambda wanted, rows: rows), points)
    assert not checks.author_procedure(plus.but(author=lambda wanted: wanted.select("id", "k", F.lit(0).cast("long").alias("at")), author_needs_input=False), points)
    box = blackbox("top", lambda df: df.orderBy("at").limit(2), COLUMNS, COLUMNS)
    assert checks.author_procedure(box.but(author=lambda wanted, rows: rows), points)


def test_output_without_input_is_refused(spark, points):
    loud = sql_step("loud", "SELECT count(*) AS n FROM {input}", COLUMNS, ("n",), [Trait.AGGREGATOR])
    assert checks.suggest_traits(loud.but(lift=lambda df, tags: df.groupBy(*tags).agg(F.count(F.lit(1)).alias("n"))), points) == []
    with pytest.raises(UnstableTransformation):
        checks.require_stable(loud, points)
    with pytest.raises(UnstableTransformation):
        trace(loud.but(stable=False), loud(points), points, strict=True)


def test_indexes_tell_nulls_apart(spark):
    rows = spark.createDataFrame([(1, 5, None), (2, None, 5), (3, 5, 5), (4, None, None), (4, None, None)], "id int, a int, b int")
    t = project("pair", {"a": "a", "b": "b"}, ("id", "a", "b"))
    for key in ((), ("id",)):
        step = t.but(in_key=key)
        for kind in ("output", "block"):
            index = build_index(step, rows, kind)
            for out in t(rows).distinct().collect():
                wanted = spark.createDataFrame([out], "a int, b int")
                want = rows.where(F.col("a").eqNullSafe(out["a"]) & F.col("b").eqNullSafe(out["b"])).select("id").distinct()
                assert rows_of(index.trace(wanted).select("id").distinct()) == rows_of(want), (key, kind, out)
    by = fold_groups("by", {"a": "a", "b": "b"}, {"n": "count(1)"}, ("id", "a", "b"))
    for kind in ("function", "block"):
        index = build_index(by, rows, kind)
        wanted = by(rows).where("a IS NULL AND b = 5")
        assert [r["id"] for r in index.trace(wanted).select("id").distinct().collect()] == [2]


def test_hits_of_a_colliding_hash_are_checked(spark, monkeypatch):
    import rowtrace.sources.index as at

    monkeypatch.setattr(at, "row_hash", lambda columns: "cast(7 as bigint)")
    rows = spark.createDataFrame([(1, "x"), (2, "y")], "id int, v string")
    index = at.build_index(project("v", {"v": "v"}, ("id", "v"), ["id"]), rows, "output")
    assert [r["id"] for r in index.trace(spark.createDataFrame([("y",)], "v string")).collect()] == [2]


def test_graph_traces_read_saved_sets(spark, smoke):
    g, store = region_graph(spark, smoke), IntermediateStore(spark)
    wanted = store.save("report", g.load("report", store)).where("r_name = 'AFRICA'")
    assert set(g.needed_sets("report")) <= set(store.sets)
    plain = region_graph(spark, smoke)
    want = plain.trace("report", plain.output("report").where("r_name = 'AFRICA'"))
    got = g.trace("report", wanted, store)
    assert set(got) == set(want)
    for s in want:
        assert rows_of(got[s].distinct()) == rows_of(want[s].distinct())
        assert rows_of(g.trace("report", wanted, store, [s])[s].distinct()) == rows_of(want[s].distinct())

    def fail(_):
        raise AssertionError("a step ran again")

    broken = LineageGraph()
    broken.sources = g.sources
    broken.steps = {s: ((t.but(apply=fail) if hasattr(t, "but") else type(t)(t.name, fail, t.ports, t.traits, t.out_cols)), i) for s, (t, i) in g.steps.items()}
    assert rows_of(broken.trace("report", wanted, store)["nation"].distinct()) == rows_of(want["nation"].distinct())


def test_several_outputs(spark, smoke):
    g = balances_graph(spark, smoke)
    customers = g.sources["customer"]
    nation = g.output("debts").orderBy("c_nationkey").first()["c_nationkey"]
    mine = customers.where(F.col("c_nationkey") == nation)
    assert rows_of(g.trace("debts", g.output("debts").where(F.col("c_nationkey") == nation))["customer"]) == rows_of(mine.where("balance < 0"))
    both = g.output("sheet").where(F.col("c_nationkey") == nation)
    assert rows_of(g.trace("sheet", both)["customer"]) == (rows_of(mine) if both.count() else [])


def test_costs_are_counted(spark, points):
    plus = derive("plus", {"m": "at + 1"}, COLUMNS, ["id"])
    wanted = plus(points).where("id = 2")
    r = trace(plus, wanted, points.where("id <= 3"), Trait.DISPATCHER, measure=True, narrowed=False).report
    assert (r.calls, r.reads, r.lineage_rows) == (3, 3, 1)
    narrowed = trace(plus, wanted, points, Trait.DISPATCHER, measure=True).report
    assert (narrowed.calls, narrowed.reads) == (1, 1)
    r = trace(plus, wanted.where("false"), points, Trait.KEY_PRESERVING, measure=True).report
    assert r.calls in (0, 4) and r.lineage_rows == 0


def test_pairing_by_key_and_by_row_agree(spark):
    rng = random.Random(3)
    rows = spark.createDataFrame([(i, rng.randrange(40), rng.randrange(5)) for i in range(300)], "id int, k int, v int")
    t = fold_groups("sums", {"k": "k"}, {"s": "sum(v)"}, ("id", "k", "v"), keep_keys=False)
    wanted = t(rows).orderBy("s").limit(3)
    sums = rows.groupBy("k").agg(F.sum("v").alias("s"))
    want = rows.join(sums.join(wanted.distinct(), "s", "left_semi"), "k", "left_semi")
    for step in (t, t.but(in_key=("id",))):
        assert rows_of(trace_by_pairing(step, wanted, rows, at_once=4)) == rows_of(want.select("id", "k", "v"))


def test_streams_keep_an_index_per_batch(spark, smoke, tmp_path):
    rows = _events(spark, smoke).select("event_id", "ts", "event_type", "value").limit(400)
    for i in range(3):
        rows.where(F.col("event_id") % 3 == i).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    step = tumbling_step({"n": "count(1)"}, "DAY", columns=tuple(rows.columns))
    stream = spark.readStream.schema(rows.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    load = stream_load(stream, step)
    assert load.indexed().select("batch").distinct().count() == 3
    wanted = load.output().orderBy("event_type", "window_start").limit(2)
    want = rows_of(trace(step, wanted, load.accepted()).lineage)
    assert rows_of(load.trace(wanted)) == want and want
    assert load.trace_batches(wanted).agg(F.sum("rows")).first()[0] == len(want)


def test_python_functions_in_batches(spark, points):
    rest = vector_udf("rest", "rest", lambda a: a.mod(3), "long", ["at"], COLUMNS, ["id"])
    assert rest.best is Trait.TOTAL_MAP and rows_of(trace(rest, rest(points).where("rest = 2")).lineage) == rows_of(points.where("at % 3 = 2"))
    most = vector_udaf("most", ["k"], "most", lambda a: int(a.max()), "long", ["at"], COLUMNS)
    assert most.best is Trait.FORWARD_KEY and rows_of(trace(most, most(points), points).lineage) == rows_of(points)
    assert rows_of(trace(most, most(points), points, Trait.KEY_PRESERVING).lineage) == rows_of(points)
    assert isinstance(pd.Series([1]), pd.Series)


@pytest.mark.parametrize("n", [5, 12])
def test_long_sequences_agree_in_all_ways(spark, smoke, n):
    rows = _events(spark, smoke).select(*COLS).distinct().limit(200)
    found = {}
    for way in WAYS:
        pipe, plan, store, result = traced_sequence(spark, rows, n, way, opaque=0.0)
        found[way] = rows_of(pipe.trace_planned(result.orderBy(*result.columns).limit(3), rows, plan, store).lineage.select(*COLS).distinct())
    assert found["stepwise"] == found["needed sets"] == found["normalised"] and set(found["normalised"]) <= set(found["collapsed"])


def test_no_local_folder_on_a_cluster(spark, monkeypatch):
    class Far:
        class conf:
            @staticmethod
            def get(key, default=None):
                return default

        class sparkContext:
            master = "spark://host:7077"

    with pytest.raises(LineageError):
        shared_folder(Far)
    assert Pipeline([keep_rows("all", "true", ("a",))]).vector() == (1, 0, 0, 0, 0) and plan_lineage([]).steps == ()


def test_pairs_are_tested_where_their_rows_lie(spark):
    """A round shuffles its rows once, not their pairs; copies of a row are one, and blocks of equal sums stay apart."""
    sc = spark.sparkContext._jsc.sc()

    def shuffled() -> int:
        sc.listenerBus().waitUntilEmpty()
        return sc.statusStore().executorList(False).apply(0).totalShuffleWrite()

    rows = spark.range(20_000).selectExpr("id % 10000 AS id", "id % 5 AS k", "1 AS v")
    step = fold_groups("sums", {"k": "k"}, {"total": "sum(v)"}, ("id", "k", "v"), keep_keys=False)
    before = shuffled()
    rows.repartition(4, "id", "k", "v").distinct().collect()
    once = shuffled() - before
    before = shuffled()
    blocks = find_blocks(step, rows)
    assert shuffled() - before < 3 * once
    got = {(r["__item"].id, r["__item"].k, r.block.k) for r in blocks.collect()}
    assert len(got) == blocks.count() == 10_000 and all(k == b for _, k, b in got) and blocks.select("block").distinct().count() == 5
    found = trace_by_pairing(step, spark.createDataFrame([(2000,)], "total long"), blocks.select("__item.*"), blocks=blocks)
    assert found.count() == 10_000
