"""Further registered queries: costs of every procedure, steps with several outputs, the whole cleansing chain, long
sequences loaded and traced, Python functions in batches, serial numbers at length."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.mappings import matching
from ..operators import derive, fold_all, fold_groups, join_on, keep_rows, project, serial_number, split_list, top_rows, vector_udaf, vector_udf
from ..plans import LineageGraph, Pipeline, collapse_all, plan_lineage
from ..sources import IntermediateStore, table
from ..traits import Trait
from ..tracers import trace
from . import sales_jump as jump
from .registry import CUSTOMER_COLS, CUSTOMER_SQL, EVENTS_SQL, _customers, _events, dated, load, query
from .sequences import COLS, random_sequence

# --- what every procedure costs -----------------------------------------------------------------------------

NATION = ("n_nationkey", "n_name", "n_regionkey")
#: procedure, calls, reads, lineage rows over the nations (n rows) or, for the search, the regions: fixed by the classes.
COST_ROWS = (
    ("filter", "0", "0", "m"), ("author_free", "NULL", "0", "m"), ("total_map", "0", "0", "m"), ("author_input", "NULL", "n", "m"), ("backward_key", "0", "n", "m"), ("forward_key", "0", "n", "m"),
    ("key_preserving", "n", "n", "m"), ("dispatcher", "n", "n", "m"), ("black_box", "0", "0", "n"),
)
CLASS_COST_SQL = "WITH c AS (SELECT count(*) AS n, count(CASE WHEN n_regionkey = 1 THEN 1 END) AS m, (SELECT count(*) FROM region) AS r FROM nation) " + " UNION ALL ".join(
    [f"SELECT '{t}' AS trait, {c}::BIGINT AS calls, {r}::BIGINT AS reads, {m} AS lineage_rows, true AS bounded FROM c" for t, c, r, m in COST_ROWS]
    + ["SELECT 'context_free', NULL, NULL, m, true FROM c", "SELECT 'aggregator', NULL, NULL, 1, true FROM c"]
)


@query("cost_table_classes", CLASS_COST_SQL)
def _(spark, sf_dir):
    """Calls and reads counted as rows pass, for every procedure; the two searches against their bounds."""
    rows = table(spark, sf_dir, "nation").select(*NATION)
    n, out = rows.count(), []
    length = derive("length", {"length": "length(n_name)"}, NATION, ["n_nationkey"])
    keep = keep_rows("one region", "n_regionkey = 1", NATION, ["n_nationkey"])
    own = length.but(author=lambda wanted, items: matching(items, ["n_nationkey"], wanted, ["n_nationkey"]))
    free = length.but(author=lambda wanted: wanted.select(*NATION), author_needs_input=False)
    for t, trait in [(keep, Trait.FILTER), (free, Trait.AUTHOR_FREE), (length, Trait.TOTAL_MAP), (own, Trait.AUTHOR_INPUT), *[(length, x) for x in (Trait.BACKWARD_KEY, Trait.FORWARD_KEY, Trait.KEY_PRESERVING, Trait.DISPATCHER, Trait.BLACK_BOX)]]:
        r = trace(t, t(rows).where("n_regionkey = 1"), rows, trait, measure=True, narrowed=False).report
        out.append((trait.label, r.calls, r.reads, r.lineage_rows, True))
    sums = fold_groups("sums, keys dropped", {"n_regionkey": "n_regionkey"}, {"total": "sum(n_nationkey * n_nationkey * n_nationkey)"}, NATION, keep_keys=False)
    r = trace(sums, sums(rows.where("n_regionkey = 1")), rows, Trait.CONTEXT_FREE, measure=True, narrowed=False).report
    out.append(("context_free", None, None, r.lineage_rows, r.calls <= n * n + n and r.reads <= n * n + n))
    regions = table(spark, sf_dir, "region").select("r_regionkey", "r_name")
    square = project("squares", {"square": "(r_regionkey + 1) * (r_regionkey + 1)"}, ("r_regionkey", "r_name")).but(declared=frozenset({Trait.AGGREGATOR}))
    r = trace(square, square(regions.where("r_regionkey = 3")), regions, Trait.AGGREGATOR, measure=True, narrowed=False).report
    out.append(("aggregator", None, None, r.lineage_rows, r.calls <= 2 ** (regions.count() + 1)))
    return spark.createDataFrame(out, "trait string, calls long, reads long, lineage_rows long, bounded boolean")


# --- the running example by part, whose traced sets are never empty ---------------------------------------------

PART_SQL = f"WITH {jump.jump_sql('prod_id')}"


@query("forward_key_pivot_by_part", f"{PART_SQL} SELECT order_id, cust_id, odate::VARCHAR AS odate, prod_id, qty, prod_name, category, price, valid FROM f WHERE prod_id IN (SELECT prod_id FROM j)")
def _(spark, sf_dir):
    rows, (pivot, mean, keep, _last) = jump.facts(spark, sf_dir), jump.tail("prod_id")
    wanted = keep(mean(pivot(rows))).select("prod_id", "q1", "q2", "q3", "q4")
    return dated(trace(pivot, wanted, rows).lineage)


@query("rebuild_average_by_part", f"{PART_SQL} SELECT prod_id, q1, q2, q3, q4 FROM j")
def _(spark, sf_dir):
    pivot, mean, keep, _last = jump.tail("prod_id")
    return trace(mean, keep(mean(pivot(jump.facts(spark, sf_dir))))).lineage


@query("sales_jump_by_part_output", f"{PART_SQL} SELECT prod_id, avg3, q4 FROM j")
def _(spark, sf_dir):
    return jump.graph(spark, sf_dir, "prod_id").output("result")


# --- several outputs ----------------------------------------------------------------------------------------


def balances_graph(spark, sf_dir) -> LineageGraph:
    """One step that gives two sets, which a later step brings together again."""
    g = LineageGraph()
    g.add_source("customer", _customers(spark, sf_dir))
    credit, debt = g.add_split("sides", {"credit": keep_rows("in credit", "balance >= 0", CUSTOMER_COLS, ["c_custkey"]), "debt": keep_rows("in debt", "balance < 0", CUSTOMER_COLS, ["c_custkey"])}, "customer")
    g.add_step("credits", fold_groups("credits", {"c_nationkey": "c_nationkey"}, {"credit": "sum(balance)"}, CUSTOMER_COLS), credit)
    g.add_step("debts", fold_groups("debts", {"c_nationkey": "c_nationkey"}, {"debt": "sum(balance)", "debtors": "count(1)"}, CUSTOMER_COLS), debt)
    out = {"c_nationkey": "l.c_nationkey", "credit": "l.credit", "debt": "r.debt", "debtors": "r.debtors"}
    g.add_step("sheet", join_on("sheet", {"c_nationkey": "c_nationkey"}, {"c_nationkey": "c_nationkey"}, {"c_nationkey": "c_nationkey"}, out), {"l": "credits", "r": "debts"})
    return g


@query("split_outputs_trace", f"WITH {CUSTOMER_SQL} SELECT * FROM c WHERE c_nationkey IN (SELECT c_nationkey FROM c WHERE balance < 0 GROUP BY c_nationkey HAVING count(*) > 4) AND c_nationkey IN (SELECT c_nationkey FROM c WHERE balance >= 0)")
def _(spark, sf_dir):
    g = balances_graph(spark, sf_dir)
    return g.trace("sheet", g.output("sheet").where("debtors > 4"))["customer"]


@query("split_outputs_trace_one", f"WITH {CUSTOMER_SQL} SELECT * FROM c WHERE balance < 0 AND c_nationkey < 5")
def _(spark, sf_dir):
    """One of the two sets alone."""
    g = balances_graph(spark, sf_dir)
    return g.trace("debts", g.output("debts").where("c_nationkey < 5"))["customer"]


# --- the whole cleansing chain ------------------------------------------------------------------------------

DOC = ("doc_id", "lang", "source", "text")


def cleanse_graph(spark, sf_dir) -> LineageGraph:
    """One language, normalised text, one document per text, lines, labels, and the rate of good lines by source."""
    g = LineageGraph()
    g.add_source("documents", table(spark, sf_dir, "documents").select(*DOC))
    g.add_source("labels", table(spark, sf_dir, "labels").select("doc_id", F.col("quality").cast("int").alias("quality")))
    g.add_step("english", keep_rows("one language", "lang = 'en'", DOC, ["doc_id"]), "documents")
    g.add_step("normal", project("normalised", {"doc_id": "doc_id", "source": "source", "norm": "lower(trim(text))", "digest": "sha2(lower(trim(text)), 256)"}, DOC, ["doc_id"], ["doc_id"]), "english")
    normal = ("doc_id", "source", "norm", "digest")
    first = {"doc_id": "min(doc_id)", "source": "min_by(source, doc_id)", "norm": "min_by(norm, doc_id)"}
    g.add_step("unique", fold_groups("one per text", {"digest": "digest"}, first, normal), "normal")
    unique = ("digest", "doc_id", "source", "norm")
    g.add_step("lines", split_list("lines", "norm", {"line": "x"}, unique, ["doc_id", "source"], ["doc_id"], separator="\\n"), "unique")
    g.add_step("labelled", join_on("labelled", {"doc_id": "doc_id"}, {"doc_id": "doc_id", "source": "source", "line": "line"}, {"doc_id": "doc_id"}, {"doc_id": "l.doc_id", "source": "l.source", "line": "l.line", "quality": "r.quality"}), {"l": "lines", "r": "labels"})
    g.add_step("rates", fold_groups("rates", {"source": "source"}, {"lines": "count(1)", "good": "sum(quality)"}, ("doc_id", "source", "line", "quality")), "labelled")
    return g


CLEANSE_SQL = """n AS (SELECT doc_id, lang, source, lower(trim(text)) AS norm, sha256(lower(trim(text))) AS digest FROM documents WHERE lang = 'en'),
    u AS (SELECT digest, min(doc_id) AS rep, arg_min(source, doc_id) AS source, arg_min(norm, doc_id) AS norm FROM n GROUP BY digest),
    j AS (SELECT u.*, quality::INT AS quality, len(string_split(u.norm, chr(10))) AS k FROM u JOIN labels ON rep = doc_id),
    r AS (SELECT source, sum(k)::BIGINT AS lines, sum(k * quality)::BIGINT AS good FROM j GROUP BY source),
    p AS (SELECT min(source) AS source FROM r)"""


@load("cleansing graph")
def _cleanse_load(spark, sf_dir):
    g, store = cleanse_graph(spark, sf_dir), IntermediateStore(spark)
    return g, store.save("rates", g.load("rates", store)), store, store.root


def _first_source(rates: DataFrame) -> DataFrame:
    return rates.orderBy("source").limit(1)


@query("cleanse_graph_rates", f"WITH {CLEANSE_SQL} SELECT * FROM r")
def _(spark, sf_dir):
    return _cleanse_load(spark, sf_dir)[1]


@query("cleanse_graph_trace_documents", f"WITH {CLEANSE_SQL} SELECT doc_id, lang, source FROM n WHERE digest IN (SELECT digest FROM j WHERE source IN (SELECT source FROM p))")
def _(spark, sf_dir):
    g, rates, store, _ = _cleanse_load(spark, sf_dir)
    return g.trace("rates", _first_source(rates), store, ["documents"])["documents"].select("doc_id", "lang", "source")


@query("cleanse_graph_trace_labels", f"WITH {CLEANSE_SQL} SELECT DISTINCT rep AS doc_id, quality FROM j WHERE source IN (SELECT source FROM p)")
def _(spark, sf_dir):
    g, rates, store, _ = _cleanse_load(spark, sf_dir)
    return g.trace("rates", _first_source(rates), store, ["labels"])["labels"].distinct()


# --- long sequences, loaded and traced ----------------------------------------------------------------------

LENGTHS = (5, 10, 20, 40, 60)
WAYS = ("stepwise", "needed sets", "normalised", "collapsed")
OPAQUE = 0.05


def traced_sequence(spark, rows: DataFrame, n: int, way: str, opaque: float = OPAQUE) -> tuple[Pipeline, object, IntermediateStore, DataFrame]:
    """A sequence of n steps loaded for one way of tracing: pipeline, plan, saved sets, result."""
    pipe, store = Pipeline(random_sequence(n, seed=n, opaque=opaque)), IntermediateStore(spark, passing=True)
    plan = plan_lineage(pipe.steps, normalized=way == "normalised", all_sets=way == "stepwise")
    if way == "collapsed":
        plan = plan_lineage([collapse_all(pipe.steps)], normalized=False)
    result = store.save("result", pipe.load(rows, plan, store))
    return pipe, plan, store, result


@query("long_sequences_traced", "SELECT * FROM (VALUES " + ", ".join(f"({n}, '{w}', true, true)" for n in (5, 20, 60) for w in WAYS) + ") AS t(steps, way, complete, none_worse)")
def _(spark, sf_dir):
    """Sequences with black boxes, loaded and traced in four ways. complete: no way loses a row that the normalised one
    finds. none_worse: the normalised one finds no more than any other."""
    store = IntermediateStore(spark, passing=True)
    rows, out = store.save("events", _events(spark, sf_dir).select(*COLS).distinct()), []
    for n in (5, 20, 60):
        found: dict[str, DataFrame] = {}
        for way in WAYS:
            pipe, plan, kept, result = traced_sequence(spark, rows, n, way)
            wanted = result.orderBy(*result.columns).limit(3)
            found[way] = kept.save("lineage", pipe.trace_planned(wanted, rows, plan, kept).lineage.select(*COLS).distinct())
        best = found["normalised"].count()
        for way in WAYS:
            both = found[way].intersect(found["normalised"]).count()
            out.append((n, way, both == best, best <= found[way].count()))
    return spark.createDataFrame(out, "steps int, way string, complete boolean, none_worse boolean")


# --- Python functions in batches, and serial numbers over many rows -------------------------------------------


@query("vector_udf_trace", f"WITH {CUSTOMER_SQL} SELECT * FROM c WHERE balance % 97 = 5 AND balance >= 0")
def _(spark, sf_dir):
    rows = _customers(spark, sf_dir)
    t = vector_udf("rest", "rest", lambda b: b.mod(97), "long", ["balance"], CUSTOMER_COLS, ["c_custkey"])
    return trace(t, t(rows).where("rest = 5 AND balance >= 0")).lineage


@query("vector_udaf_trace", f"WITH {CUSTOMER_SQL} SELECT * FROM c WHERE c_nationkey IN (SELECT c_nationkey FROM c GROUP BY c_nationkey HAVING max(balance) - min(balance) > 1060000)")
def _(spark, sf_dir):
    def spread(b: pd.Series) -> int:
        return int(b.max() - b.min())

    rows = _customers(spark, sf_dir)
    t = vector_udaf("spread", ["c_nationkey"], "spread", spread, "long", ["balance"], CUSTOMER_COLS)
    return trace(t, t(rows).where("spread > 1060000"), rows).lineage


LINE = ("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "qty")


@query("serial_number_lines", "SELECT l_orderkey, l_linenumber, l_partkey, l_suppkey, l_quantity::BIGINT AS qty, row_number() OVER (ORDER BY l_partkey, l_suppkey, l_orderkey, l_linenumber, l_quantity) AS serial FROM lineitem")
def _(spark, sf_dir):
    rows = table(spark, sf_dir, "lineitem").select(*LINE[:4], F.col("l_quantity").cast("bigint").alias("qty"))
    return serial_number("serial", ["l_partkey", "l_suppkey", "l_orderkey", "l_linenumber", "qty"], LINE)(rows)


@query("top_of_group_trace", f"WITH {EVENTS_SQL}, t AS (SELECT event_type, max(value) AS most FROM e GROUP BY event_type) SELECT event_id, event_type, value FROM e WHERE event_type IN (SELECT event_type FROM t ORDER BY most DESC, event_type LIMIT 2)")
def _(spark, sf_dir):
    """A limit after a fold: opaque in itself, but an author who says that kept rows are their own lineage lets the fold's key decide."""
    cols = ("event_id", "event_type", "value")
    rows = _events(spark, sf_dir).select(*cols)
    pipe = Pipeline([fold_groups("most", {"event_type": "event_type"}, {"most": "max(value)"}, cols), top_rows("two largest", [F.desc("most"), "event_type"], 2, ("event_type", "most"), author=True)])
    return pipe.trace_planned(pipe.run(rows), rows, plan_lineage(pipe.steps), IntermediateStore(spark, passing=True)).lineage


@query("global_fold_of_folds_trace", f"WITH {EVENTS_SQL} SELECT event_id, event_type, value FROM e")
def _(spark, sf_dir):
    """Everything, and exactly so: a fold of folds whose key is empty."""
    cols = ("event_id", "event_type", "value")
    rows = _events(spark, sf_dir).select(*cols)
    pipe = Pipeline([fold_groups("sums", {"event_type": "event_type"}, {"total": "sum(value)"}, cols), fold_all("most", {"most": "max(total)"}, ("event_type", "total"))])
    store = IntermediateStore(spark, passing=True)
    plan = plan_lineage(pipe.steps)
    return pipe.trace_planned(pipe.load(rows, plan, store), rows, plan, store).lineage
