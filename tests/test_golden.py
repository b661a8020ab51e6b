"""The worked examples: printed rows in, printed lineage out."""

from decimal import Decimal

import pytest
from pyspark.sql import functions as F

from rowtrace.operators import derive, flat_map_rows, fold_groups, join_where, keep_rows, pivot_groups, project, serial_number, split_list
from rowtrace.plans import LineageGraph
from rowtrace.tracers import trace, trace_by_pairing, trace_by_replay, trace_by_subset_search
from rowtrace.traits import Trait

LAPTOP = "laptop"
O_COLS = ("order_id", "cust_id", "odate", "prod_list")


@pytest.fixture(scope="module")
def printed(spark):
    """A jump by hand: sales of a laptop of 5, 5, 0 and 20 pieces at 4500, 2250, 0 and the last price."""

    def build(last: str):
        products = [("111", "desktop", "computer", Decimal("1200"), "1998-10-01", None), ("222", LAPTOP, "computer", Decimal("2250"), "1998-12-01", "1999-10-01"), ("222", LAPTOP, "computer", Decimal(last), "1999-10-01", None), ("222", LAPTOP, "computer", Decimal("3280"), "1998-09-01", "1998-12-01"), ("333", "camera", "electronics", Decimal("400"), "1999-04-02", None), ("444", "tablet", "computer", Decimal("2000"), "1998-12-01", None)]
        orders = [("0101", "AAA", "1999-02-01", "333(10), 222(10)"), ("0102", "BBB", "1999-02-08", "111(10)"), ("0379", "CCC", "1999-04-09", "222(5), 333(5)"), ("0524", "DDD", "1999-06-09", "111(20), 333(20)"), ("0761", "EEE", "1999-08-21", "111(10)"), ("0952", "CCC", "1999-11-08", "111(5)"), ("1028", "DDD", "1999-11-24", "222(10), 333(10)"), ("1250", "BBB", "1999-12-15", "222(10), 333(10)")]
        p = spark.createDataFrame(products, "prod_id string, prod_name string, category string, price decimal(18,2), first string, after string").withColumns({"first": F.col("first").cast("date"), "after": F.col("after").cast("date")})
        o = spark.createDataFrame(orders, "order_id string, cust_id string, odate string, prod_list string").withColumn("odate", F.col("odate").cast("date"))
        pcols = ("prod_id", "prod_name", "category", "price", "first", "after")
        split = split_list("split", "prod_list", {"prod_id": "trim(split_part(x, '(', 1))", "qty": "cast(regexp_extract(x, '[(]([0-9]+)', 1) as int)"}, O_COLS, ["order_id", "cust_id", "odate"], ["order_id"])
        sale, fact = ("order_id", "cust_id", "odate", "prod_id", "qty"), ("order_id", "cust_id", "odate", "prod_id", "qty", "prod_name", "price", "first")
        join = join_where("price", "l.prod_id = r.prod_id AND l.odate >= r.first AND (r.after IS NULL OR l.odate < r.after)", {"order_id": "order_id", "prod_id": "prod_id"}, {"prod_id": "prod_id", "first": "first"}, {**{c: f"l.{c}" for c in sale}, "prod_name": "r.prod_name", "price": "r.price", "first": "r.first"})
        quarters = ("prod_name", "q1", "q2", "q3", "q4")
        g = LineageGraph()
        g.add_source("orders", o), g.add_source("products", p)
        g.add_step("sales", split, "orders")
        g.add_step("computers", keep_rows("computers", "category = 'computer'", pcols, ["prod_id", "first"]), "products")
        g.add_step("priced", join, {"l": "sales", "r": "computers"})
        g.add_step("pivot", pivot_groups("pivot", ["prod_name"], {f"q{q}": (f"quarter(odate) = {q}", "price * qty") for q in (1, 2, 3, 4)}, fact), "priced")
        g.add_step("mean", derive("mean", {"avg3": "cast((q1 + q2 + q3) / 3 as decimal(18,2))"}, quarters, ["prod_name"]), "pivot")
        g.add_step("jump", keep_rows("jump", "q4 > 2 * avg3", (*quarters, "avg3"), ["prod_name"]), "mean")
        g.add_step("result", project("result", {"prod_name": "prod_name", "avg3": "avg3", "q4": "q4"}, (*quarters, "avg3"), ["prod_name"], ["prod_name"]), "jump")
        return g

    return build


@pytest.mark.parametrize("last, q4", [("1980", 39600), ("1950", 39000)])
def test_jump_and_its_lineage(printed, last, q4):
    g = printed(last)
    rows = g.output("result").collect()
    assert [(r.prod_name, int(r.avg3), int(r.q4)) for r in rows] == [(LAPTOP, 11250, q4)]
    found = g.trace("result", g.output("result"))
    assert sorted(r.order_id for r in found["orders"].collect()) == ["0101", "0379", "1028", "1250"]
    assert sorted((r.prod_id, str(r["first"])) for r in found["products"].collect()) == [("222", "1998-12-01"), ("222", "1999-10-01")]


def test_normalized_graph_gives_the_same(printed):
    g = printed("1980")
    n = g.normalized()
    assert len(n.steps) == len(g.steps) - 2
    a, b = g.trace("result", g.output("result")), n.trace("result", n.output("result"))
    for s in ("orders", "products"):
        assert sorted(map(tuple, a[s].collect()), key=str) == sorted(map(tuple, b[s].collect()), key=str)


def test_replay_of_one_split_item(printed):
    g = printed("1980")
    split = g.steps["sales"][0]
    wanted = g.output("sales").where("order_id = '0101' AND prod_id = '222'")
    assert [r.order_id for r in trace_by_replay(split, wanted, g.sources["orders"]).collect()] == ["0101"]


def test_same_output_by_filter_and_by_aggregate(spark):
    rows = spark.createDataFrame([("a", -1), ("a", 2), ("b", 0)], "x string, y long")
    keep = keep_rows("not negative", "y >= 0", ("x", "y"))
    double = fold_groups("sums", {"x": "x"}, {"y": "2 * sum(y)"}, ("x", "y"))
    assert sorted(map(tuple, keep(rows).collect())) == sorted(map(tuple, double(rows).collect())) == [("a", 2), ("b", 0)]
    wanted = spark.createDataFrame([("a", 2)], "x string, y long")
    assert list(map(tuple, trace(keep, wanted, rows).lineage.collect())) == [("a", 2)]
    assert sorted(map(tuple, trace(double, wanted, rows).lineage.collect())) == [("a", -1), ("a", 2)]


def diagram_dispatcher():
    return flat_map_rows("fan out", "CASE i WHEN 1 THEN transform(sequence(1, 4), x -> struct(x AS o)) WHEN 3 THEN transform(sequence(3, 6), x -> struct(x AS o)) ELSE array() END", ("i",), ("o",))


def test_diagram_dispatcher(spark):
    rows = spark.createDataFrame([(1,), (2,), (3,)], "i int")
    t = diagram_dispatcher()
    of = lambda *o: sorted(r.i for r in trace(t, spark.createDataFrame([(x,) for x in o], "o int"), rows).lineage.collect())
    assert of(3) == [1, 3] and of(4) == [1, 3] and of(1) == [1] and of(6) == [3] and of(1, 6) == [1, 3]


def diagram_aggregator(spark):
    return fold_groups("blocks", {"o": "CASE WHEN o <= 2 THEN 1 WHEN o = 3 THEN 2 ELSE 3 END"}, {}, ("o",)).but(apply=lambda df: df.selectExpr("CASE WHEN o <= 2 THEN 1 WHEN o = 3 THEN 2 ELSE 3 END AS p").distinct(), lift=lambda df, tags: df.selectExpr(*tags, "CASE WHEN o <= 2 THEN 1 WHEN o = 3 THEN 2 ELSE 3 END AS p").distinct(), out_cols=("p",), out_key=None, forward=(), declared=frozenset({Trait.CONTEXT_FREE}))


def test_diagram_aggregator_and_sequence(spark):
    t = diagram_aggregator(spark)
    rows = spark.createDataFrame([(i,) for i in range(1, 7)], "o int")
    for p, want in ((1, [1, 2]), (2, [3]), (3, [4, 5, 6])):
        wanted = spark.createDataFrame([(p,)], "p int")
        assert sorted(r.o for r in trace_by_pairing(t, wanted, rows, at_once=2).collect()) == want
        assert sorted(r.o for r in trace_by_subset_search(t, wanted, rows).collect()) == want
    first = diagram_dispatcher()
    source = spark.createDataFrame([(1,), (2,), (3,)], "i int")
    middle = trace(t, spark.createDataFrame([(3,)], "p int"), first(source).distinct()).lineage
    assert sorted(r.o for r in middle.collect()) == [4, 5, 6]
    assert sorted(r.i for r in trace(first, middle, source).lineage.collect()) == [1, 3]


def test_serial_numbers_come_from_everything(spark):
    rows = spark.createDataFrame([("f", 10), ("b", 20), ("c", 5)], "name string, v long")
    t = serial_number("serial", ["name"], ("name", "v"))
    assert sorted((r.serial, r.name, r.v) for r in t(rows).collect()) == [(1, "b", 20), (2, "c", 5), (3, "f", 10)]
    found = trace(t, t(rows).where("serial = 1"), rows)
    assert found.lineage.count() == 3 and not found.exact


def test_maps_of_the_mean_step(spark):
    mean = derive("mean", {"avg3": "(q1 + q2 + q3) / 3"}, ("name", "q1", "q2", "q3", "q4"), ["name"])
    assert mean.backward_over(("name", "q1", "q2", "q3", "q4")) is not None
    assert mean.forward_key().outputs == ("name",)
    assert ("(q1 + q2 + q3) / 3", "avg3") in [(e, o) for m in mean.forward for e, o in zip(m.exprs, m.outputs)]
