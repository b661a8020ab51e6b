"""All registered lineage queries and their SQL. Traced rows are fixed by predicates both engines share."""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..costs import Meter
from ..functions.mappings import ForwardMap, matching
from ..operators import (
    anti,
    cross,
    dedupe,
    derive,
    except_all,
    except_sets,
    expand_groups,
    flat_map_rows,
    fold_all,
    fold_groups,
    frame_rows,
    gap_groups,
    intersect_all,
    intersect_sets,
    join_asof,
    join_on,
    join_where,
    keep_rows,
    nest_groups,
    opaque_groups,
    opaque_rows,
    project,
    rank_rows,
    semi,
    serial_number,
    shift_rows,
    table_fn,
    top_rows,
    union_all,
    union_sets,
)
from ..plans import LineageGraph, Pipeline, normalize, plan_lineage
from ..plans.normalize import vector
from ..sources import IntermediateStore, build_index, table
from ..sources.store import exists
from ..streaming.windows import sliding_steps, tumbling_step
from ..traits import Trait
from ..tracers import narrow, trace, trace_by_pairing, trace_by_replay, trace_by_subset_search, trace_pairs
from ..tracers.pairing import find_blocks
from ..tracers.simple import ITEM
from . import sales_jump as jump

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}
#: What queries trace through, made once per session and directory: loads with their saved sets, and indexes.
LOADS: dict[str, Callable[[SparkSession, str], tuple]] = {}
_loaded: dict[tuple, tuple] = {}

LINE_COLS = ("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_linestatus", "l_shipdate")
SHARED_LINES_SQL = "d AS (SELECT doc_id, unnest(string_split(text, chr(10))) AS line FROM documents), s AS (SELECT line FROM d WHERE line <> '' GROUP BY line HAVING count(DISTINCT doc_id) > 1 ORDER BY line LIMIT 5)"


def dated(df: DataFrame) -> DataFrame:
    """Dates as text, which both engines print alike."""
    return df.withColumn("odate", F.col("odate").cast("string"))


def query(name: str, sql: str | None = None) -> Callable[[Query], Query]:
    def add(fn: Query) -> Query:
        QUERIES[name] = fn
        if sql:
            SQL[name] = sql
        return fn

    return add


def load(name: str) -> Callable:
    """A load by name. Its last part is a folder of its own: if that is gone, the load runs again."""

    def add(make: Callable[[SparkSession, str], tuple]) -> Callable[[SparkSession, str], tuple]:
        def once(spark: SparkSession, sf_dir: str) -> tuple:
            key = (spark.sparkContext.applicationId, sf_dir, name)
            if key not in _loaded or not exists(spark, _loaded[key][-1]):
                _loaded[key] = make(spark, sf_dir)
            return _loaded[key]

        LOADS[name] = once
        return once

    return add


# --- single transformations ---------------------------------------------------------------------------------


def _customers(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "customer").select("c_custkey", "c_nationkey", F.round(F.col("c_acctbal") * 100).cast("bigint").alias("balance"))


CUSTOMER_SQL = "c AS (SELECT c_custkey, c_nationkey, round(c_acctbal * 100)::BIGINT AS balance FROM customer)"
CUSTOMER_COLS = ("c_custkey", "c_nationkey", "balance")


def _events(spark: SparkSession, sf_dir: str) -> DataFrame:
    seconds = F.unix_seconds(F.col("ts").cast("timestamp"))
    return table(spark, sf_dir, "events").select("event_id", "ts", seconds.alias("secs"), "user_id", "event_type", F.round(F.col("value") * 100).cast("bigint").alias("value"), F.regexp_extract("props", "([0-9]+)", 1).cast("int").alias("k"))


EVENTS_SQL = "e AS (SELECT event_id, ts, floor(epoch(ts))::BIGINT AS secs, user_id, event_type, round(value * 100)::BIGINT AS value, regexp_extract(props, '([0-9]+)', 1)::INT AS k FROM events)"
EVENT_COLS = ("event_id", "ts", "secs", "user_id", "event_type", "value", "k")


def document_lines():
    return flat_map_rows("split lines", "transform(split(text, '\\n'), x -> struct(x AS line))", ("doc_id", "text"), ("line",), ("doc_id",))


def _shared_lines(docs: DataFrame) -> DataFrame:
    lines = docs.select("doc_id", F.explode(F.array_distinct(F.split("text", "\n"))).alias("line")).where("line <> ''")
    return lines.groupBy("line").agg(F.count(F.lit(1)).alias("n")).where("n > 1").orderBy("line").limit(5).select("line")


@query("replay_document_lines", f"WITH {SHARED_LINES_SQL} SELECT DISTINCT doc_id FROM d WHERE line IN (SELECT line FROM s)")
def _(spark, sf_dir):
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return trace_by_replay(document_lines(), _shared_lines(docs), docs).select("doc_id")


@query("replay_shared_line_pairs", f"WITH {SHARED_LINES_SQL} SELECT DISTINCT line, doc_id FROM d WHERE line IN (SELECT line FROM s)")
def _(spark, sf_dir):
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return trace_pairs(document_lines(), _shared_lines(docs), docs).select("output.line", "input.doc_id")


@query("replay_page_links", "WITH l AS (SELECT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS link FROM pages), s AS (SELECT link FROM l GROUP BY link HAVING count(DISTINCT page_id) > 1 ORDER BY link LIMIT 5) SELECT DISTINCT page_id FROM l WHERE link IN (SELECT link FROM s)")
def _(spark, sf_dir):
    pages = table(spark, sf_dir, "pages").select("page_id", "html")
    links = flat_map_rows("links", "transform(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1), x -> struct(x AS link))", ("page_id", "html"), ("link",), ("page_id",))
    found = pages.select("page_id", F.explode(F.expr("array_distinct(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1))")).alias("link"))
    wanted = found.groupBy("link").agg(F.count(F.lit(1)).alias("n")).where("n > 1").orderBy("link").limit(5).select("link")
    return trace_by_replay(links, wanted, pages).select("page_id")


@query("replay_conversation_words", "SELECT DISTINCT conv_id, turn FROM (SELECT conv_id, turn, unnest(string_split(text, ' ')) AS w FROM conversations) WHERE w = 'that'")
def _(spark, sf_dir):
    turns = table(spark, sf_dir, "conversations").select("conv_id", "turn", "text")
    words = flat_map_rows("words", "transform(split(text, ' '), x -> struct(x AS word))", ("conv_id", "turn", "text"), ("word",), ("conv_id", "turn"))
    return trace_by_replay(words, spark.createDataFrame([("that",)], "word string"), turns).select("conv_id", "turn")


@query("identity_positive_balance", f"WITH {CUSTOMER_SQL} SELECT * FROM c WHERE balance >= 0 AND c_custkey % 50 = 0")
def _(spark, sf_dir):
    t, rows = keep_rows("not in debt", "balance >= 0", CUSTOMER_COLS, ["c_custkey"]), _customers(spark, sf_dir)
    return trace(t, t(rows).where("c_custkey % 50 = 0"), rows).lineage


def _user_slice(spark, sf_dir, user: int = 8, n: int = 12) -> DataFrame:
    return _events(spark, sf_dir).where(F.col("user_id") == user).orderBy("secs", "event_id").limit(n).select("event_id", "user_id", "secs", "value")


SLICE_SQL = f"{EVENTS_SQL}, i AS (SELECT event_id, user_id, secs, value FROM e WHERE user_id = 8 ORDER BY secs, event_id LIMIT 12), g AS (SELECT *, CASE WHEN secs - lag(secs) OVER (ORDER BY secs) <= 21600 THEN 0 ELSE 1 END AS fresh FROM i), r AS (SELECT *, sum(fresh) OVER (ORDER BY secs) AS run FROM g)"
SESSION_AGGS = {"start_at": "min(secs)", "total": "sum(value)", "n": "count(1)"}


@query("subset_search_user_gaps", f"WITH {SLICE_SQL} SELECT event_id, user_id, secs, value FROM r WHERE run = 1")
def _(spark, sf_dir):
    rows = _user_slice(spark, sf_dir)
    t = gap_groups("sessions", "user_id", "secs", 21600, SESSION_AGGS, ("event_id", "user_id", "secs", "value"))
    first = t(rows).orderBy("start_at").limit(1)
    return trace_by_subset_search(t, first, narrow(t, first, rows))


@query("session_window_output", f"WITH {EVENTS_SQL}, g AS (SELECT *, CASE WHEN secs - lag(secs) OVER (PARTITION BY user_id ORDER BY secs) <= 21600 THEN 0 ELSE 1 END AS fresh FROM e), r AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY secs ROWS UNBOUNDED PRECEDING) AS run FROM g) SELECT user_id, min(secs) AS start_at, sum(value)::BIGINT AS total, count(*) AS n FROM r GROUP BY user_id, run")
def _(spark, sf_dir):
    return gap_groups("sessions", "user_id", "secs", 21600, SESSION_AGGS, EVENT_COLS)(_events(spark, sf_dir))


SMALL_LINES_SQL = "i AS (SELECT l_orderkey, l_partkey, l_linenumber, l_suppkey, l_quantity::BIGINT AS qty, l_returnflag, l_linestatus FROM lineitem WHERE l_orderkey <= 60)"


@query("pairing_flag_status_sums", f"WITH {SMALL_LINES_SQL}, g AS (SELECT l_returnflag, l_linestatus, sum(qty) AS total FROM i GROUP BY ALL), m AS (SELECT max(total) AS total FROM g) SELECT DISTINCT i.* FROM i JOIN g USING (l_returnflag, l_linestatus) WHERE total IN (SELECT total FROM m)")
def _(spark, sf_dir):
    cols = ("l_orderkey", "l_partkey", "l_linenumber", "l_suppkey", "qty", "l_returnflag", "l_linestatus")
    rows = table(spark, sf_dir, "lineitem").where("l_orderkey <= 60").withColumn("qty", F.col("l_quantity").cast("bigint")).select(*cols).distinct()
    t = fold_groups("sums, keys dropped", {"l_returnflag": "l_returnflag", "l_linestatus": "l_linestatus"}, {"total": "sum(qty)"}, cols, keep_keys=False)
    return trace_by_pairing(t, t(rows).agg(F.max("total").alias("total")), rows)


@query("key_probe_event_type", f"WITH {EVENTS_SQL} SELECT event_id, event_type, value FROM e WHERE event_type = 'purchase'")
def _(spark, sf_dir):
    rows = _events(spark, sf_dir).select("event_id", "event_type", "value")
    t = fold_groups("doubled sums", {"event_type": "event_type"}, {"doubled": "2 * sum(value)"}, ("event_id", "event_type", "value"))
    return trace(t, t(rows).where("event_type = 'purchase'"), rows, Trait.KEY_PRESERVING, narrowed=False).lineage


@query("key_probe_opaque_groups", "SELECT s_suppkey, s_nationkey, round(s_acctbal * 100)::BIGINT AS balance FROM supplier WHERE s_nationkey <= 4")
def _(spark, sf_dir):
    import pandas as pd

    cols = ("s_suppkey", "s_nationkey", "balance")
    rows = table(spark, sf_dir, "supplier").select("s_suppkey", "s_nationkey", F.round(F.col("s_acctbal") * 100).cast("bigint").alias("balance"))
    spread = lambda g: pd.DataFrame({"s_nationkey": [g["s_nationkey"].iloc[0]], "spread": [int(g["balance"].max() - g["balance"].min())]})
    t = opaque_groups("spread", ["s_nationkey"], spread, "s_nationkey int, spread long", cols, ("s_nationkey", "spread"), ["s_nationkey"], [Trait.KEY_PRESERVING])
    return trace(t, t(rows).where("s_nationkey <= 4"), rows).lineage


@query("everything_serial_number", f"WITH {CUSTOMER_SQL} SELECT * FROM c")
def _(spark, sf_dir):
    t, rows = serial_number("serial", ["balance", "c_custkey"], CUSTOMER_COLS), _customers(spark, sf_dir)
    return trace(t, t(rows).where("serial <= 3"), rows).lineage


@query("serial_number_output", f"WITH {CUSTOMER_SQL} SELECT *, row_number() OVER (ORDER BY balance, c_custkey) AS serial FROM c")
def _(spark, sf_dir):
    return serial_number("serial", ["balance", "c_custkey"], CUSTOMER_COLS)(_customers(spark, sf_dir))


@query("forward_key_quarterly_pivot", f"WITH {jump.jump_sql('prod_name')} SELECT order_id, cust_id, odate::VARCHAR AS odate, prod_id, qty, prod_name, category, price, valid FROM f WHERE prod_name IN (SELECT prod_name FROM j)")
def _(spark, sf_dir):
    rows, (pivot, mean, keep, _last) = jump.facts(spark, sf_dir), jump.tail()
    wanted = keep(mean(pivot(rows))).select("prod_name", "q1", "q2", "q3", "q4")
    return dated(trace(pivot, wanted, rows).lineage)


@query("backward_key_split_orders", f"WITH {jump.SOURCES_SQL} SELECT order_id, cust_id, odate::VARCHAR AS odate, prod_list FROM o WHERE order_id % 500 = 0")
def _(spark, sf_dir):
    t, rows = jump.split_orders(), jump.order_lists(spark, sf_dir)
    return dated(trace(t, t(rows).where("order_id % 500 = 0"), rows).lineage)


@query("rebuild_average_step", f"WITH {jump.jump_sql('prod_name')} SELECT prod_name, q1, q2, q3, q4 FROM j")
def _(spark, sf_dir):
    pivot, mean, keep, _last = jump.tail()
    return trace(mean, keep(mean(pivot(jump.facts(spark, sf_dir))))).lineage


def _latest():
    t = dedupe("latest event", ("user_id", "event_type", "event_id", "value"), ["user_id", "event_type"], latest="event_id")
    winner = lambda wanted, rows: matching(rows, ("event_id",), wanted, ("event_id",))
    return t.but(author=winner)


@query("author_latest_event", f"WITH {EVENTS_SQL} SELECT user_id, event_type, event_id, value FROM (SELECT *, row_number() OVER (PARTITION BY user_id, event_type ORDER BY event_id DESC) AS r FROM e) WHERE r = 1 AND user_id % 25 = 0")
def _(spark, sf_dir):
    t, rows = _latest(), _events(spark, sf_dir).select("user_id", "event_type", "event_id", "value")
    return trace(t, t(rows).where("user_id % 25 = 0"), rows).lineage


@query("author_group_of_latest", f"WITH {EVENTS_SQL} SELECT user_id, event_type, event_id, value FROM e WHERE user_id % 25 = 0")
def _(spark, sf_dir):
    t, rows = _latest(), _events(spark, sf_dir).select("user_id", "event_type", "event_id", "value")
    return trace(t, t(rows).where("user_id % 25 = 0"), rows, Trait.FORWARD_KEY).lineage


@query("author_top_events", f"WITH {EVENTS_SQL} SELECT event_id, value FROM e ORDER BY value DESC, event_id LIMIT 10")
def _(spark, sf_dir):
    rows = _events(spark, sf_dir).select("event_id", "value")
    t = top_rows("largest", [F.desc("value"), "event_id"], 10, ("event_id", "value"), author=True)
    return trace(t, t(rows)).lineage


@query("inverse_nested_orders", "SELECT DISTINCT l_orderkey, l_linenumber, l_partkey, l_quantity::BIGINT AS qty FROM lineitem WHERE l_orderkey % 500 = 0")
def _(spark, sf_dir):
    rows = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", F.col("l_quantity").cast("bigint").alias("qty")).distinct()
    t = nest_groups("nest", ["l_orderkey"], ["l_linenumber", "l_partkey", "qty"], ("l_orderkey", "l_linenumber", "l_partkey", "qty"))
    return trace(t, t(rows).where("l_orderkey % 500 = 0"), trait=Trait.AUTHOR_FREE).lineage


@query("narrow_then_replay", "SELECT DISTINCT doc_id FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS line FROM documents WHERE lang = 'fr') WHERE length(line) < 12")
def _(spark, sf_dir):
    docs = table(spark, sf_dir, "documents").select("doc_id", "lang", "text")
    t = flat_map_rows("lines with language", "transform(split(text, '\\n'), x -> struct(x AS line))", ("doc_id", "lang", "text"), ("lang", "line"), ("doc_id",), {"lang": "lang"})
    wanted = t(docs).where("lang = 'fr' AND length(line) < 12").distinct()
    return trace(t, wanted, docs).lineage.select("doc_id")


@query("narrow_two_maps", f"WITH {EVENTS_SQL} SELECT event_id, user_id, event_type, value FROM e WHERE user_id IN (7, 8) AND event_type IN ('click', 'view')")
def _(spark, sf_dir):
    rows = _events(spark, sf_dir).select("event_id", "user_id", "event_type", "value")
    t = fold_groups("per user and type", {"user_id": "user_id", "event_type": "event_type"}, {"total": "sum(value)"}, ("event_id", "user_id", "event_type", "value")).but(forward=(ForwardMap(("user_id",), ("user_id",)), ForwardMap(("event_type",), ("event_type",))))
    wanted = t(rows).where("user_id IN (7, 8) AND event_type IN ('click', 'view')")
    return narrow(t, wanted, rows)


@query("embedding_clusters_trace")
def _(spark, sf_dir):
    rows = table(spark, sf_dir, "embeddings").where("vec_id < 8").select("vec_id", F.round(F.element_at("embedding", 1).cast("double"), 6).cast("decimal(9,6)").alias("x"), F.round(F.element_at("embedding", 2).cast("double"), 6).cast("decimal(9,6)").alias("y"))
    from .clusters import near_groups

    t = near_groups("clusters", ("x", "y"), 0.1, ("vec_id", "x", "y"))
    return trace(t, t(rows).orderBy(F.desc("size"), "least_id").limit(1), rows).lineage


@query("global_sum_trace", f"WITH {CUSTOMER_SQL} SELECT * FROM c")
def _(spark, sf_dir):
    t, rows = fold_all("total", {"total": "sum(balance)"}, CUSTOMER_COLS), _customers(spark, sf_dir)
    return trace(t, t(rows), rows).lineage


# --- the running example ------------------------------------------------------------------------------------


@query("sales_jump_output", f"WITH {jump.jump_sql('prod_name')} SELECT prod_name, avg3, q4 FROM j")
def _(spark, sf_dir):
    return jump.graph(spark, sf_dir).output("result")


@query("sales_jump_trace_orders", f"WITH {jump.jump_sql('prod_name')} SELECT order_id, cust_id, odate::VARCHAR AS odate, prod_list FROM o WHERE order_id IN (SELECT order_id FROM f WHERE prod_name IN (SELECT prod_name FROM j))")
def _(spark, sf_dir):
    g = jump.graph(spark, sf_dir)
    return dated(g.trace("result", g.output("result"))["orders"])


@query("sales_jump_trace_parts", f"WITH {jump.jump_sql('prod_name')} SELECT DISTINCT prod_id, prod_name, category, price, valid FROM f WHERE prod_name IN (SELECT prod_name FROM j)")
def _(spark, sf_dir):
    g = jump.graph(spark, sf_dir)
    return g.trace("result", g.output("result"))["products"]


BY_PART_SQL = f"WITH {jump.jump_sql('prod_id')}, t AS (SELECT prod_id FROM j ORDER BY prod_id LIMIT 3)"


@query("sales_jump_by_part_orders", f"{BY_PART_SQL} SELECT order_id, cust_id, odate::VARCHAR AS odate, prod_list FROM o WHERE order_id IN (SELECT order_id FROM f WHERE prod_id IN (SELECT prod_id FROM t))")
def _(spark, sf_dir):
    g = jump.graph(spark, sf_dir, "prod_id")
    return dated(g.trace("result", jump.jumping_parts(g))["orders"])


@query("sales_jump_by_part_versions", f"{BY_PART_SQL} SELECT DISTINCT prod_id, prod_name, category, price, valid FROM f WHERE prod_id IN (SELECT prod_id FROM t)")
def _(spark, sf_dir):
    g = jump.graph(spark, sf_dir, "prod_id")
    return g.trace("result", jump.jumping_parts(g))["products"]


# --- sequences ----------------------------------------------------------------------------------------------

SEQUENCE_SQL = f"WITH {jump.jump_sql('prod_id')}, t AS (SELECT prod_id FROM j ORDER BY prod_id LIMIT 3) SELECT order_id, cust_id, odate::VARCHAR AS odate, prod_id, qty, prod_name, category, price, valid FROM f WHERE prod_id IN (SELECT prod_id FROM t)"


def _tail_load(how: str) -> Callable:
    def make(spark, sf_dir):
        rows, pipe, store = jump.facts(spark, sf_dir), Pipeline(jump.tail("prod_id")), IntermediateStore(spark)
        plan = plan_lineage(pipe.steps, normalized=how == "planned", all_sets=how == "stepwise")
        rows = store.save("source", rows)
        result = store.save("result", pipe.load(rows, plan, store))
        return pipe, plan, store, rows, result, store.root

    return make


for _how in ("stepwise", "planned", "needed sets only"):
    load(f"sequence, {_how}")(_tail_load(_how))


def _tail_traced(spark, sf_dir, how: str) -> DataFrame:
    """The first jumping products through a load done before; collapsed needs none but the source and the result."""
    pipe, plan, store, rows, result, _ = LOADS[f"sequence, {'planned' if how == 'collapsed' else how}"](spark, sf_dir)
    wanted = result.orderBy("prod_id").limit(3)
    if how == "collapsed":
        return dated(trace(pipe.collapsed(), wanted, rows).lineage)
    return dated(pipe.trace_planned(wanted, rows, plan, store).lineage)


@query("sequence_stepwise_orders", SEQUENCE_SQL)
def _(spark, sf_dir):
    return _tail_traced(spark, sf_dir, "stepwise")


@query("sequence_planned_orders", SEQUENCE_SQL)
def _(spark, sf_dir):
    return _tail_traced(spark, sf_dir, "planned")


@query("sequence_unnormalized_orders", SEQUENCE_SQL)
def _(spark, sf_dir):
    return _tail_traced(spark, sf_dir, "needed sets only")


@query("sequence_collapsed_orders", f"WITH {jump.SOURCES_SQL} SELECT order_id, cust_id, odate::VARCHAR AS odate, prod_id, qty, prod_name, category, price, valid FROM f")
def _(spark, sf_dir):
    return _tail_traced(spark, sf_dir, "collapsed")


def _ranked_counts():
    rank = rank_rows("rank in nation", ["c_nationkey"], ["balance", "c_custkey"], CUSTOMER_COLS)
    return [rank, fold_groups("last rank", {"c_nationkey": "c_nationkey"}, {"most": "max(rank)"}, (*CUSTOMER_COLS, "rank"))]


@query("rescued_rank_group", f"WITH {CUSTOMER_SQL} SELECT * FROM c WHERE c_nationkey <= 2")
def _(spark, sf_dir):
    rows, pipe = _customers(spark, sf_dir), Pipeline(_ranked_counts())
    plan = plan_lineage(pipe.steps)
    return pipe.trace_planned(pipe.run(rows).where("c_nationkey <= 2"), rows, plan, IntermediateStore(spark)).lineage


@query("unrescued_rank_group", f"WITH {CUSTOMER_SQL} SELECT * FROM c")
def _(spark, sf_dir):
    rows, pipe = _customers(spark, sf_dir), Pipeline(_ranked_counts())
    return pipe.trace_stepwise(pipe.run(rows).where("c_nationkey <= 2"), rows).lineage


@query("having_blackbox", f"WITH {CUSTOMER_SQL} SELECT * FROM c")
def _(spark, sf_dir):
    rows = _customers(spark, sf_dir)
    steps = [serial_number("serial", ["balance", "c_custkey"], CUSTOMER_COLS), keep_rows("even serials", "serial % 2 = 0", (*CUSTOMER_COLS, "serial"), ["c_custkey"])]
    pipe, plan = Pipeline(steps), plan_lineage(steps)
    return pipe.trace_planned(pipe.run(rows).where("serial <= 10"), rows, plan).lineage


@query("having_stepwise", f"WITH {EVENTS_SQL}, g AS (SELECT user_id FROM e GROUP BY user_id HAVING sum(value) > 400000) SELECT event_id, user_id, value FROM e WHERE user_id IN (SELECT user_id FROM g)")
def _(spark, sf_dir):
    rows = _events(spark, sf_dir).select("event_id", "user_id", "value")
    steps = [fold_groups("totals", {"user_id": "user_id"}, {"total": "sum(value)"}, ("event_id", "user_id", "value")), keep_rows("large", "total > 400000", ("user_id", "total"), ["user_id"])]
    pipe, plan = Pipeline(steps), plan_lineage(steps)
    return pipe.trace_planned(pipe.run(rows), rows, plan).lineage


CLEAN_SQL = """WITH n AS (SELECT doc_id, text, lang, source, sha256(lower(trim(text))) AS digest FROM documents WHERE lang = 'en'),
    k AS (SELECT digest FROM n GROUP BY digest HAVING count(*) > 1)
    SELECT doc_id, lang, source FROM n WHERE digest IN (SELECT digest FROM k)"""


@query("cleanse_chain_trace", CLEAN_SQL)
def _(spark, sf_dir):
    cols = ("doc_id", "lang", "source", "text")
    rows = table(spark, sf_dir, "documents").select(*cols)
    keep = keep_rows("one language", "lang = 'en'", cols, ["doc_id"])
    digest = project("digest", {"doc_id": "doc_id", "source": "source", "digest": "sha2(lower(trim(text)), 256)"}, cols, ["doc_id"], ["doc_id"])
    unique = fold_groups("distinct texts", {"digest": "digest"}, {"copies": "count(1)"}, ("doc_id", "source", "digest"))
    pipe = Pipeline([keep, digest, unique])
    plan = plan_lineage(pipe.steps)
    store = IntermediateStore(spark)
    wanted = pipe.load(rows, plan, store).where("copies > 1")
    return pipe.trace_planned(wanted, rows, plan, store).lineage.select("doc_id", "lang", "source")


# --- operators around the methods ---------------------------------------------------------------------------


@query("cube_expand_trace", f"WITH {EVENTS_SQL} SELECT event_id, event_type, k, value FROM e WHERE event_type = 'click'")
def _(spark, sf_dir):
    cols = ("event_id", "event_type", "k", "value")
    rows = _events(spark, sf_dir).select(*cols)
    pipe = Pipeline(expand_groups("cube", [["event_type", "k"], ["event_type"], ["k"], []], {"total": "sum(value)"}, cols, ["event_id"]))
    wanted = pipe.run(rows).where("grouping_set = 1 AND g_event_type = 'click'")
    return pipe.trace_stepwise(wanted, rows).lineage


@query("cube_output", f"WITH {EVENTS_SQL} SELECT event_type AS g_event_type, k AS g_k, sum(value)::BIGINT AS total, grouping(event_type, k)::INTEGER AS grouping_set FROM e GROUP BY CUBE (event_type, k)")
def _(spark, sf_dir):
    cols = ("event_id", "event_type", "k", "value")
    pipe = Pipeline(expand_groups("cube", [["event_type", "k"], ["event_type"], ["k"], []], {"total": "sum(value)"}, cols, ["event_id"]))
    return pipe.run(_events(spark, sf_dir).select(*cols)).select("g_event_type", "g_k", "total", "grouping_set")


def _orders(spark, sf_dir) -> DataFrame:
    return table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderstatus")


@query("inner_join_trace", "SELECT o_orderkey, o_custkey, o_orderstatus FROM orders WHERE o_custkey % 100 = 0 AND o_custkey IN (SELECT c_custkey FROM customer)")
def _(spark, sf_dir):
    ins = {"l": _orders(spark, sf_dir), "r": _customers(spark, sf_dir)}
    t = join_on("orders with customers", {"o_custkey": "c_custkey"}, {"o_orderkey": "o_orderkey"}, {"c_custkey": "c_custkey"}, {"o_orderkey": "l.o_orderkey", "c_custkey": "r.c_custkey", "balance": "r.balance"})
    return t.trace(t(ins).where("c_custkey % 100 = 0"), ins)["l"]


@query("outer_join_trace", f"WITH {CUSTOMER_SQL} SELECT * FROM c WHERE c_custkey % 40 = 0")
def _(spark, sf_dir):
    ins = {"l": _customers(spark, sf_dir), "r": _orders(spark, sf_dir)}
    t = join_on("customers with orders", {"c_custkey": "o_custkey"}, {"c_custkey": "c_custkey"}, {"o_orderkey": "o_orderkey"}, {"c_custkey": "l.c_custkey", "o_orderkey": "r.o_orderkey"}, "left")
    return t.trace(t(ins).where("c_custkey % 40 = 0"), ins)["l"]


@query("outer_join_trace_right", "SELECT o_orderkey, o_custkey, o_orderstatus FROM orders WHERE o_custkey % 40 = 0 AND o_custkey IN (SELECT c_custkey FROM customer)")
def _(spark, sf_dir):
    ins = {"l": _customers(spark, sf_dir), "r": _orders(spark, sf_dir)}
    t = join_on("customers with orders", {"c_custkey": "o_custkey"}, {"c_custkey": "c_custkey"}, {"o_orderkey": "o_orderkey"}, {"c_custkey": "l.c_custkey", "o_orderkey": "r.o_orderkey"}, "left")
    return t.trace(t(ins).where("c_custkey % 40 = 0"), ins)["r"]


@query("semi_join_trace", "SELECT o_orderkey, o_custkey, o_orderstatus FROM orders WHERE o_custkey IN (SELECT c_custkey FROM customer WHERE c_custkey % 60 = 0)")
def _(spark, sf_dir):
    ins = {"l": _customers(spark, sf_dir), "r": _orders(spark, sf_dir)}
    t = semi("customers who ordered", {"c_custkey": "o_custkey"}, CUSTOMER_COLS)
    return t.trace(t(ins).where("c_custkey % 60 = 0"), ins)["r"]


@query("anti_join_trace", f"WITH {CUSTOMER_SQL} SELECT * FROM c WHERE c_custkey NOT IN (SELECT o_custkey FROM orders WHERE o_orderkey % 5 = 0)")
def _(spark, sf_dir):
    ins = {"l": _customers(spark, sf_dir), "r": _orders(spark, sf_dir).where("o_orderkey % 5 = 0")}
    t = anti("customers without orders", {"c_custkey": "o_custkey"}, CUSTOMER_COLS)
    return t.trace(t(ins), ins)["l"]


def _two_sets(spark, sf_dir) -> dict[str, DataFrame]:
    c = _customers(spark, sf_dir).select("c_custkey", "balance")
    return {"l": c.where("c_custkey % 3 = 0"), "r": c.where("c_custkey % 2 = 0")}


TWO_SQL = f"{CUSTOMER_SQL}, l AS (SELECT c_custkey, balance FROM c WHERE c_custkey % 3 = 0), r AS (SELECT c_custkey, balance FROM c WHERE c_custkey % 2 = 0)"


@query("union_trace", f"WITH {TWO_SQL} SELECT * FROM r WHERE c_custkey < 100")
def _(spark, sf_dir):
    ins, t = _two_sets(spark, sf_dir), union_sets("either", ("c_custkey", "balance"))
    return t.trace(t(ins).where("c_custkey < 100"), ins)["r"]


@query("intersect_trace", f"WITH {TWO_SQL} SELECT * FROM l INTERSECT SELECT * FROM r")
def _(spark, sf_dir):
    ins, t = _two_sets(spark, sf_dir), intersect_sets("both", ("c_custkey", "balance"))
    return t.trace(t(ins), ins)["l"]


@query("except_trace", f"WITH {TWO_SQL} SELECT * FROM l EXCEPT SELECT * FROM r")
def _(spark, sf_dir):
    ins, t = _two_sets(spark, sf_dir), except_sets("one only", ("c_custkey", "balance"))
    return t.trace(t(ins), ins)["l"]


@query("dedupe_trace", "SELECT DISTINCT doc_id FROM documents WHERE text IN (SELECT text FROM documents GROUP BY text HAVING count(*) > 2)")
def _(spark, sf_dir):
    rows = table(spark, sf_dir, "documents").select("doc_id", "text")
    t = fold_groups("distinct texts", {"digest": "sha2(text, 256)"}, {"copies": "count(1)"}, ("doc_id", "text"))
    return trace(t, t(rows).where("copies > 2"), rows).lineage.select("doc_id")


@query("range_join_trace", f"WITH {jump.SOURCES_SQL} SELECT DISTINCT prod_id, prod_name, category, price, valid FROM f WHERE order_id % 100 = 0")
def _(spark, sf_dir):
    ins = {"l": jump.split_orders()(jump.order_lists(spark, sf_dir)), "r": jump.keep_category()(jump.price_versions(spark, sf_dir))}
    t = jump.price_sales()
    return t.trace(jump.keep_year()(t(ins)).where("order_id % 100 = 0"), ins)["r"]


ASOF_SQL = f"{EVENTS_SQL}, p AS (SELECT user_id, secs, event_id AS last_purchase FROM e WHERE event_type = 'purchase'), x AS (SELECT e.event_id, e.user_id, e.secs, (SELECT max_by(p.last_purchase, p.secs) FROM p WHERE p.user_id = e.user_id AND p.secs <= e.secs) AS last_purchase FROM e WHERE event_type = 'error')"


@query("asof_purchase_trace", f"WITH {ASOF_SQL} SELECT user_id, secs, last_purchase FROM p WHERE last_purchase IN (SELECT last_purchase FROM x WHERE user_id % 10 = 0)")
def _(spark, sf_dir):
    e = _events(spark, sf_dir)
    ins = {"l": e.where("event_type = 'error'").select("event_id", "user_id", "secs"), "r": e.where("event_type = 'purchase'").select("user_id", "secs", F.col("event_id").alias("last_purchase"))}
    t = join_asof("last purchase", "user_id", "secs", "secs", {"event_id": "event_id"}, {"last_purchase": "last_purchase"}, ("event_id", "user_id", "secs"), ("last_purchase",))
    return t.trace(t(ins).where("user_id % 10 = 0"), ins)["r"]


@query("window_frame_trace", f"WITH {EVENTS_SQL} SELECT event_id, user_id, secs, value FROM e")
def _(spark, sf_dir):
    """A running sum is opaque to tracing: everything, unless a later step groups by its partition."""
    cols = ("event_id", "user_id", "secs", "value")
    rows = _events(spark, sf_dir).select(*cols)
    t = frame_rows("running sum", ["user_id"], ["secs", "event_id"], "sum(value)", cols, 2)
    return trace(t, t(rows).where("user_id = 8"), rows).lineage


@query("window_frame_rescued", f"WITH {EVENTS_SQL} SELECT event_id, user_id, secs, value FROM e WHERE user_id = 8")
def _(spark, sf_dir):
    cols = ("event_id", "user_id", "secs", "value")
    rows = _events(spark, sf_dir).select(*cols)
    pipe = Pipeline([frame_rows("running sum", ["user_id"], ["secs", "event_id"], "sum(value)", cols, 2), fold_groups("most", {"user_id": "user_id"}, {"most": "max(framed)"}, (*cols, "framed"))])
    return pipe.trace_planned(pipe.run(rows).where("user_id = 8"), rows, plan_lineage(pipe.steps)).lineage


@query("window_shift_output", f"WITH {EVENTS_SQL} SELECT event_id, user_id, secs, lag(secs) OVER (PARTITION BY user_id ORDER BY secs, event_id) AS shifted FROM e")
def _(spark, sf_dir):
    cols = ("event_id", "user_id", "secs")
    return shift_rows("previous", ["user_id"], ["secs", "event_id"], "secs", cols)(_events(spark, sf_dir).select(*cols))


@query("distinct_and_percentile_trace", f"WITH {EVENTS_SQL} SELECT event_id, user_id, event_type, value FROM e WHERE user_id IN (SELECT user_id FROM e GROUP BY user_id HAVING count(DISTINCT event_type) = 5 AND median(value) > 5000)")
def _(spark, sf_dir):
    cols = ("event_id", "user_id", "event_type", "value")
    rows = _events(spark, sf_dir).select(*cols)
    t = fold_groups("kinds and median", {"user_id": "user_id"}, {"kinds": "count(distinct event_type)", "middle": "median(value)"}, cols)
    return trace(t, t(rows).where("kinds = 5 AND middle > 5000"), rows).lineage


@query("opaque_rows_trace", f"WITH {CUSTOMER_SQL} SELECT * FROM c WHERE balance >= 0 AND balance % 97 = 5")
def _(spark, sf_dir):
    """Row-wise Python, replayed on tagged rows."""
    import pandas as pd

    rows = _customers(spark, sf_dir)
    rest = lambda parts: (pd.DataFrame({"__at": range(len(p)), "rest": p["balance"].mod(97)}) for p in parts)
    t = opaque_rows("rest", rest, "rest long", CUSTOMER_COLS, ("rest",))
    return trace(t, spark.createDataFrame([(5,)], "rest long"), rows.where("balance >= 0")).lineage


@query("table_function_trace", "SELECT n_nationkey, n_name FROM nation WHERE length(n_name) >= 9")
def _(spark, sf_dir):
    """A Python table function per row, traced by replay."""
    from pyspark.sql.functions import udtf

    class Letters:
        def eval(self, word: str):
            for i, _ in enumerate(word):
                yield (i,)

    spark.udtf.register("letters_of", udtf(Letters, returnType="at int"))
    rows = table(spark, sf_dir, "nation").select("n_nationkey", "n_name")
    t = table_fn("letters", "letters_of(x.n_name)", ("n_nationkey", "n_name"), ("at",))
    return trace(t, spark.createDataFrame([(8,)], "at int"), rows).lineage


@query("full_outer_trace", f"WITH {TWO_SQL} SELECT * FROM l WHERE c_custkey < 60")
def _(spark, sf_dir):
    ins = _two_sets(spark, sf_dir)
    t = join_on("full", {"c_custkey": "c_custkey"}, {"c_custkey": "left_key"}, {"c_custkey": "right_key"}, {"left_key": "l.c_custkey", "right_key": "r.c_custkey"}, "full")
    return t.trace(t(ins).where("coalesce(left_key, right_key) < 60"), ins)["l"]


@query("theta_join_trace", f"WITH {CUSTOMER_SQL} SELECT DISTINCT b.* FROM c a JOIN c b ON a.c_nationkey = b.c_nationkey AND a.balance < b.balance - 900000 WHERE a.c_custkey % 10 = 0")
def _(spark, sf_dir):
    ins = {"l": _customers(spark, sf_dir), "r": _customers(spark, sf_dir)}
    t = join_where("much richer neighbours", "l.c_nationkey = r.c_nationkey AND l.balance < r.balance - 900000", {"c_custkey": "poor"}, {"c_custkey": "rich"}, {"poor": "l.c_custkey", "rich": "r.c_custkey"})
    return t.trace(t(ins).where("poor % 10 = 0"), ins)["r"]


@query("cross_join_trace", "SELECT r_regionkey, r_name FROM region WHERE r_regionkey < 2")
def _(spark, sf_dir):
    ins = {"l": table(spark, sf_dir, "region").select("r_regionkey", "r_name"), "r": table(spark, sf_dir, "nation").select("n_nationkey")}
    t = cross("all pairs", {"r_regionkey": "region"}, {"n_nationkey": "nation"}, {"region": "l.r_regionkey", "nation": "r.n_nationkey"})
    return t.trace(t(ins).where("region < 2 AND nation = 3"), ins)["l"]


@query("union_all_trace", f"WITH {TWO_SQL} SELECT * FROM l WHERE c_custkey < 100")
def _(spark, sf_dir):
    ins, t = _two_sets(spark, sf_dir), union_all("both bags", ("c_custkey", "balance"))
    return t.trace(t(ins).where("c_custkey < 100"), ins)["l"]


@query("intersect_all_trace", f"WITH {TWO_SQL} SELECT * FROM r WHERE c_custkey % 6 = 0 AND c_custkey < 100")
def _(spark, sf_dir):
    ins, t = _two_sets(spark, sf_dir), intersect_all("common bag", ("c_custkey", "balance"))
    return t.trace(t(ins).where("c_custkey < 100"), ins)["r"]


@query("except_all_trace", f"WITH {TWO_SQL} SELECT * FROM l WHERE c_custkey % 2 <> 0 AND c_custkey < 100")
def _(spark, sf_dir):
    ins, t = _two_sets(spark, sf_dir), except_all("left bag", ("c_custkey", "balance"))
    return t.trace(t(ins).where("c_custkey < 100"), ins)["l"]


@query("anti_join_trace_all", "SELECT o_orderkey, o_custkey, o_orderstatus FROM orders WHERE o_orderkey % 5 = 0")
def _(spark, sf_dir):
    """The other convention: a missing partner is explained by the whole other side."""
    ins = {"l": _customers(spark, sf_dir), "r": _orders(spark, sf_dir).where("o_orderkey % 5 = 0")}
    t = anti("customers without orders", {"c_custkey": "o_custkey"}, CUSTOMER_COLS, right="all")
    return t.trace(t(ins), ins)["r"]


# --- graphs -------------------------------------------------------------------------------------------------

REGION_COLS = ("r_regionkey", "r_name")


def region_graph(spark, sf_dir) -> LineageGraph:
    """Revenue and order counts per region: two paths that meet again."""
    g = LineageGraph()
    g.add_source("region", table(spark, sf_dir, "region").select(*REGION_COLS))
    g.add_source("nation", table(spark, sf_dir, "nation").select("n_nationkey", "n_name", "n_regionkey"))
    g.add_source("customer", table(spark, sf_dir, "customer").select("c_custkey", "c_nationkey"))
    g.add_source("orders", table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey"))
    g.add_source("lineitem", table(spark, sf_dir, "lineitem").select(*LINE_COLS))
    g.add_step("places", join_on("places", {"n_regionkey": "r_regionkey"}, {"n_nationkey": "n_nationkey"}, {"r_name": "r_name"}, {"n_nationkey": "l.n_nationkey", "r_name": "r.r_name"}), {"l": "nation", "r": "region"})
    g.add_step("buyers", join_on("buyers", {"c_nationkey": "n_nationkey"}, {"c_custkey": "c_custkey"}, {"n_nationkey": "n_nationkey"}, {"c_custkey": "l.c_custkey", "n_nationkey": "r.n_nationkey", "r_name": "r.r_name"}), {"l": "customer", "r": "places"})
    g.add_step("placed", join_on("placed", {"o_custkey": "c_custkey"}, {"o_orderkey": "o_orderkey"}, {"c_custkey": "c_custkey"}, {"o_orderkey": "l.o_orderkey", "c_custkey": "r.c_custkey", "r_name": "r.r_name"}), {"l": "orders", "r": "buyers"})
    g.add_step("order_counts", fold_groups("order counts", {"r_name": "r_name"}, {"orders": "count(1)"}, ("o_orderkey", "c_custkey", "r_name")), "placed")
    line = {c: f"l.{c}" for c in LINE_COLS}
    g.add_step("lines", join_on("lines", {"l_orderkey": "o_orderkey"}, {c: c for c in LINE_COLS}, {"o_orderkey": "l_orderkey"}, {**line, "r_name": "r.r_name"}), {"l": "lineitem", "r": "placed"})
    g.add_step("revenue", fold_groups("revenue", {"r_name": "r_name"}, {"revenue": "sum(cast(round(l_extendedprice * 100) as bigint))"}, (*LINE_COLS, "r_name")), "lines")
    g.add_step("report", join_on("report", {"r_name": "r_name"}, {"r_name": "r_name"}, {"r_name": "r_name"}, {"r_name": "l.r_name", "revenue": "l.revenue", "orders": "r.orders"}), {"l": "revenue", "r": "order_counts"})
    return g


AFRICA = {
    "region": "SELECT r_regionkey, r_name FROM region WHERE r_name = 'AFRICA'",
    "nation": "SELECT DISTINCT n_nationkey, n_name, n_regionkey FROM nation JOIN region ON n_regionkey = r_regionkey JOIN customer ON c_nationkey = n_nationkey JOIN orders ON o_custkey = c_custkey WHERE r_name = 'AFRICA'",
    "customer": "SELECT DISTINCT c_custkey, c_nationkey FROM nation JOIN region ON n_regionkey = r_regionkey JOIN customer ON c_nationkey = n_nationkey JOIN orders ON o_custkey = c_custkey WHERE r_name = 'AFRICA'",
    "orders": "SELECT DISTINCT o_orderkey, o_custkey FROM nation JOIN region ON n_regionkey = r_regionkey JOIN customer ON c_nationkey = n_nationkey JOIN orders ON o_custkey = c_custkey WHERE r_name = 'AFRICA'",
    "lineitem": f"SELECT {', '.join(LINE_COLS)} FROM lineitem WHERE l_orderkey IN (SELECT o_orderkey FROM nation JOIN region ON n_regionkey = r_regionkey JOIN customer ON c_nationkey = n_nationkey JOIN orders ON o_custkey = c_custkey WHERE r_name = 'AFRICA')",
}


@load("region graph")
def _region_load(spark, sf_dir):
    g, store = region_graph(spark, sf_dir), IntermediateStore(spark)
    return g, store.save("report", g.load("report", store)), store, store.root


def _region_trace(source: str) -> Query:
    def run(spark, sf_dir):
        g, report, store, _ = _region_load(spark, sf_dir)
        return g.trace("report", report.where("r_name = 'AFRICA'"), store, [source])[source]

    return run


for _source, _sql in AFRICA.items():
    query(f"graph_region_trace_{_source}", _sql)(_region_trace(_source))


# --- tables of traits, costs and plans ----------------------------------------------------------------------


def _values(rows: list[tuple], names: str) -> str:
    return f"SELECT * FROM (VALUES {', '.join(str(r) for r in rows)}) AS t({names})"


#: Best and further traits of the running example's steps: fixed values.
TRAIT_ROWS = [
    ("T1", "backward_key", ""), ("T2", "filter", ""), ("T4", "forward_key", ""), ("T5", "total_map", "forward_key"), ("T6", "filter", ""),
    ("T7", "backward_key", "forward_key"), ("T8", "filter", ""), ("T9", "forward_key", ""),
]


def example_steps() -> dict:
    pivot, mean, keep, last = jump.tail()
    pair = ("x", "y")
    return {"T1": jump.split_orders(), "T2": jump.keep_category(), "T4": pivot, "T5": mean, "T6": keep, "T7": last, "T8": keep_rows("not negative", "y >= 0", pair), "T9": fold_groups("sums", {"x": "x"}, {"y": "sum(y)"}, pair)}


#: Rows of the tail's input, lines as often as they occur.
FACT_COUNT_SQL = f"g AS (SELECT count(*) AS n FROM orders JOIN lineitem ON o_orderkey = l_orderkey JOIN p ON l_partkey = prod_id WHERE category = 'ECONOMY' AND o_orderdate::DATE >= lo AND (hi IS NULL OR o_orderdate::DATE < hi) AND year(o_orderdate) = {jump.YEAR})"
TRAIT_COUNTS_SQL = f"""{jump.jump_sql('prod_name')}, {FACT_COUNT_SQL}, {CUSTOMER_SQL},
    n(step, rows_in, rows_out) AS (
        SELECT 'T1', (SELECT count(*) FROM o), (SELECT count(*) FROM orders JOIN lineitem ON o_orderkey = l_orderkey)
        UNION ALL SELECT 'T2', count(*), count(CASE WHEN category = 'ECONOMY' THEN 1 END) FROM p
        UNION ALL SELECT 'T4', n, (SELECT count(*) FROM w) FROM g
        UNION ALL SELECT 'T5', count(*), count(*) FROM w
        UNION ALL SELECT 'T6', count(*), (SELECT count(*) FROM j) FROM w
        UNION ALL SELECT 'T7', count(*), count(*) FROM j
        UNION ALL SELECT 'T8', count(*), count(CASE WHEN balance >= 0 THEN 1 END) FROM c
        UNION ALL SELECT 'T9', count(*), count(DISTINCT c_nationkey) FROM c WHERE balance >= 0)"""


@query("trait_table", f"WITH {TRAIT_COUNTS_SQL} SELECT t.*, rows_in, rows_out FROM ({_values(TRAIT_ROWS, 'step, best, further')}) t JOIN n USING (step)")
def _(spark, sf_dir):
    """Traits of the example's steps, and the rows that each takes and gives over the tables: the sales for T1 to T7,
    balances by nation for T8 and T9."""
    steps, given = example_steps(), {}

    def run(names: tuple[str, ...], rows: DataFrame) -> None:
        # Spark leaves out what was counted below an empty shuffle: no run has a filter between a count and a shuffle.
        meter = Meter()
        for name in names:
            rows = steps[name](meter.tap(rows, name))
        last = rows.count()
        taken = [meter.total(name) for name in names]
        given.update(zip(names, zip(taken, [*taken[1:], last], strict=True), strict=True))

    balances = _customers(spark, sf_dir).select(F.col("c_nationkey").alias("x"), F.col("balance").alias("y"))
    run(("T1",), jump.order_lists(spark, sf_dir))
    run(("T2",), jump.price_versions(spark, sf_dir))
    run(("T4", "T5", "T6", "T7"), jump.facts(spark, sf_dir))
    run(("T8",), balances)
    run(("T9",), steps["T8"](balances))
    rows = []
    for name, t in steps.items():
        further = "forward_key" if t.has(Trait.FORWARD_KEY) and t.best not in (Trait.FORWARD_KEY, Trait.FILTER) else ""
        rows.append((name, t.best.label, further, *given[name]))
    return spark.createDataFrame(rows, "step string, best string, further string, rows_in long, rows_out long")


PLAN_ROWS = [(1, "quarterly pivot; mean of three", "forward_key", "0,2,0,0,0"), (2, "keep jumps; name, mean and last", "backward_key", "0,2,0,0,0")]


@query("normalization_plan_table", f"WITH {jump.jump_sql('prod_name')}, {FACT_COUNT_SQL}, n AS (SELECT (SELECT n FROM g) AS sold, (SELECT count(*) FROM w) AS folded, (SELECT count(*) FROM j) AS jumped) SELECT t.*, CASE segment WHEN 1 THEN sold ELSE folded END AS rows_in, CASE segment WHEN 1 THEN folded ELSE jumped END AS rows_out FROM n, ({_values(PLAN_ROWS, 'segment, steps, best, vector')}) t")
def _(spark, sf_dir):
    """The segments of the tail's plan, and the rows that each takes and gives as the plan runs over the sales of the year."""
    steps, meter = normalize(jump.tail()), Meter()
    v = ",".join(map(str, vector(steps)))
    rows = jump.facts(spark, sf_dir)
    for s in steps:
        rows = s(meter.tap(rows, s.name))
    last = rows.count()
    taken = [meter.total(s.name) for s in steps]
    out = [(i, s.name, s.best.label, v, n, m) for i, (s, n, m) in enumerate(zip(steps, taken, [*taken[1:], last], strict=True), 1)]
    return spark.createDataFrame(out, "segment int, steps string, best string, vector string, rows_in long, rows_out long")


COST_SQL = "WITH n AS (SELECT count(*) AS n, count(CASE WHEN p_partkey % 100 = 0 THEN 1 END) AS m FROM part) " + " UNION ALL ".join(f"SELECT '{t}' AS trait, {c} AS calls, {r} AS reads, m AS lineage_rows FROM n" for t, c, r in (("total_map", "0", "0"), ("backward_key", "0", "n"), ("forward_key", "0", "n"), ("key_preserving", "n", "n"), ("dispatcher", "n", "n")))


@query("cost_table", COST_SQL)
def _(spark, sf_dir):
    """One step that several procedures can trace: the same lineage, different costs."""
    cols = ("p_partkey", "p_name")
    rows = table(spark, sf_dir, "part").select(*cols)
    t = derive("length", {"length": "length(p_name)"}, cols, ["p_partkey"])
    wanted = t(rows).where("p_partkey % 100 = 0")
    out = []
    for trait in (Trait.TOTAL_MAP, Trait.BACKWARD_KEY, Trait.FORWARD_KEY, Trait.KEY_PRESERVING, Trait.DISPATCHER):
        r = trace(t, wanted, rows, trait, measure=True, narrowed=False).report
        out.append((trait.label, r.calls, r.reads, r.lineage_rows))
    return spark.createDataFrame(out, "trait string, calls long, reads long, lineage_rows long")


@query("search_cost_table")
def _(spark, sf_dir):
    """Calls of the searching procedures on one small set, as the set grows."""
    out = []
    for n in (4, 6, 8):
        rows = _user_slice(spark, sf_dir, n=n)
        t = gap_groups("sessions", "user_id", "secs", 21600, SESSION_AGGS, ("event_id", "user_id", "secs", "value"))
        search = Meter()
        trace_by_subset_search(t, t(rows).orderBy(F.desc("start_at")).limit(1), rows, meter=search)
        f = fold_groups("sums", {"g": "value % 2"}, {"total": "sum(value)"}, ("event_id", "user_id", "secs", "value"), keep_keys=False)
        pairs = Meter()
        trace_by_pairing(f, f(rows).limit(1), rows, at_once=1, meter=pairs)
        out.append((n, search.total("calls"), pairs.total("calls"), n * n + n, 2 ** (n + 1)))
    return spark.createDataFrame(out, "items int, subset_calls long, pairing_calls long, pairing_bound long, subset_bound long")


def _rows_and_digest(df: DataFrame) -> tuple:
    """How many rows, and a sum of hashes over all columns, in any order."""
    return tuple(df.agg(F.count(F.lit(1)), F.sum(F.xxhash64(*sorted(df.columns)).cast("decimal(38,0)"))).first())


@query("long_sequences")
def _(spark, sf_dir):
    """Sequences of 5 to 60 steps: steps to trace and sets to save before and after normalisation, and the work it took;
    the rows they make of all events, and whether the normalised steps make the same."""
    from .sequences import COLS, random_sequence

    events, out = _events(spark, sf_dir).select(*COLS), []
    for n in (5, 10, 20, 40, 60):
        steps = random_sequence(n, seed=n)
        before, after = plan_lineage(steps, normalized=False), plan_lineage(steps)
        made = [_rows_and_digest(Pipeline(list(plan.steps)).run(events)) for plan in (before, after)]
        out.append((n, *made[0][:1], made[0] == made[1], n - 1, len(before.needed), len(after.steps), len(after.needed), after.combinations, n * (n - 1) // 2, ",".join(map(str, vector(steps))), ",".join(map(str, after.vector()))))
    return spark.createDataFrame(out, "n int, rows_out long, same boolean, all_sets int, needed_sets int, steps_after int, sets_after int, combinations int, bound int, vector_before string, vector_after string")


def _orders_per_customer():
    return fold_groups("orders per customer", {"o_custkey": "o_custkey"}, {"n": "count(1)"}, ("o_orderkey", "o_custkey", "o_orderstatus"))


@load("index of orders by customer")
def _orders_index(spark, sf_dir):
    index = build_index(_orders_per_customer(), _orders(spark, sf_dir), "function")
    return index, index.path


@load("index of documents by line")
def _lines_index(spark, sf_dir):
    index = build_index(document_lines(), table(spark, sf_dir, "documents").select("doc_id", "text"), "output")
    return index, index.path


@query("index_trace_orders", "SELECT o_orderkey, o_custkey, o_orderstatus FROM orders WHERE o_custkey % 500 = 0")
def _(spark, sf_dir):
    return _orders_index(spark, sf_dir)[0].trace(_orders_per_customer()(_orders(spark, sf_dir)).where("o_custkey % 500 = 0"))


@query("output_index_trace_lines", f"WITH {SHARED_LINES_SQL} SELECT DISTINCT doc_id FROM d WHERE line IN (SELECT line FROM s)")
def _(spark, sf_dir):
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return _lines_index(spark, sf_dir)[0].trace(_shared_lines(docs)).select("doc_id").distinct()


# --- windows ------------------------------------------------------------------------------------------------


@query("tumbling_window_trace", f"WITH {EVENTS_SQL} SELECT event_id, event_type, value FROM e WHERE event_type = 'click' AND date_trunc('day', ts) = TIMESTAMP '2024-01-05'")
def _(spark, sf_dir):
    rows = _events(spark, sf_dir).select("event_id", "ts", "event_type", "value")
    t = tumbling_step({"n": "count(1)"}, "DAY", columns=("event_id", "ts", "event_type", "value"))
    wanted = t(rows).where("event_type = 'click' AND date_format(window_start, 'yyyy-MM-dd') = '2024-01-05'")
    return trace(t, wanted, rows).lineage.select("event_id", "event_type", "value")


@query("sliding_window_trace", f"WITH {EVENTS_SQL} SELECT event_id, event_type, value FROM e WHERE event_type = 'click' AND ts >= TIMESTAMP '2024-01-05 06:00:00' AND ts < TIMESTAMP '2024-01-05 09:00:00'")
def _(spark, sf_dir):
    cols = ("event_id", "ts", "event_type", "value")
    rows = _events(spark, sf_dir).select(*cols)
    pipe = Pipeline(sliding_steps({"n": "count(1)"}, 3, columns=cols))
    wanted = pipe.run(rows).where("event_type = 'click' AND date_format(window_start, 'yyyy-MM-dd HH') = '2024-01-05 06'")
    return pipe.trace_stepwise(wanted, rows).lineage.select("event_id", "event_type", "value")


SWEEP_SQL = "SELECT s AS traced_keys, count(*) AS lineage_rows FROM (VALUES (1), (10), (100), (1000)) AS v(s) JOIN lineitem ON l_orderkey <= s GROUP BY s"
ORDER_LINES = ("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey")


def _lines_per_order():
    return fold_groups("lines per order", {"l_orderkey": "l_orderkey"}, {"n": "count(1)"}, ORDER_LINES)


@load("index of lines by order")
def _order_lines_index(spark, sf_dir):
    index = build_index(_lines_per_order(), table(spark, sf_dir, "lineitem").select(*ORDER_LINES), "function")
    return index, index.path


def _sweep(spark, sf_dir, find: Callable[[DataFrame, DataFrame], DataFrame]) -> DataFrame:
    rows = table(spark, sf_dir, "lineitem").select(*ORDER_LINES)
    out = _lines_per_order()(rows)
    parts = [find(out.where(F.col("l_orderkey") <= s), rows).select(F.lit(s).alias("traced_keys")) for s in (1, 10, 100, 1000)]
    return reduce(DataFrame.unionByName, parts).groupBy("traced_keys").agg(F.count(F.lit(1)).alias("lineage_rows"))


@query("selectivity_sweep", SWEEP_SQL)
def _(spark, sf_dir):
    """Traced sets of growing size over one key map."""
    return _sweep(spark, sf_dir, lambda wanted, rows: trace(_lines_per_order(), wanted, rows).lineage)


@query("selectivity_sweep_index", SWEEP_SQL)
def _(spark, sf_dir):
    """The same sets by an index over the input."""
    index, _ = _order_lines_index(spark, sf_dir)
    return _sweep(spark, sf_dir, lambda wanted, rows: index.trace(wanted))


# --- whole tables: no input filtered by id, no row cap, all outputs traced -----------------------------------

FLAG_COLS = ("l_orderkey", "l_partkey", "l_linenumber", "l_suppkey", "qty", "l_returnflag", "l_linestatus")


@query("pairing_flag_status_sums_whole", "WITH i AS (SELECT DISTINCT l_orderkey, l_partkey, l_linenumber, l_suppkey, l_quantity::BIGINT AS qty, l_returnflag, l_linestatus FROM lineitem), g AS (SELECT l_returnflag, l_linestatus, sum(qty) AS total FROM i GROUP BY ALL), m AS (SELECT max(total) AS total FROM g) SELECT i.* FROM i JOIN g USING (l_returnflag, l_linestatus) WHERE total IN (SELECT total FROM m)")
def _(spark, sf_dir):
    rows = table(spark, sf_dir, "lineitem").withColumn("qty", F.col("l_quantity").cast("bigint")).select(*FLAG_COLS)
    t = fold_groups("sums, keys dropped", {"l_returnflag": "l_returnflag", "l_linestatus": "l_linestatus"}, {"total": "sum(qty)"}, FLAG_COLS, keep_keys=False)
    blocks = find_blocks(t, rows)  # of distinct rows, written once: the load reads them too
    rows = blocks.select(f"{ITEM}.*")
    return trace_by_pairing(t, t(rows).agg(F.max("total").alias("total")), rows, blocks=blocks)


def _customers_and_orders(spark, sf_dir) -> dict[str, DataFrame]:
    return {"l": _customers(spark, sf_dir), "r": _orders(spark, sf_dir)}


@query("anti_join_trace_whole", f"WITH {CUSTOMER_SQL} SELECT * FROM c WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)")
def _(spark, sf_dir):
    ins, t = _customers_and_orders(spark, sf_dir), anti("customers without orders", {"c_custkey": "o_custkey"}, CUSTOMER_COLS)
    return t.trace(t(ins), ins)["l"]


@query("anti_join_trace_all_whole", "SELECT o_orderkey, o_custkey, o_orderstatus FROM orders WHERE EXISTS (SELECT 1 FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey))")
def _(spark, sf_dir):
    ins = _customers_and_orders(spark, sf_dir)
    t = anti("customers without orders", {"c_custkey": "o_custkey"}, CUSTOMER_COLS, right="all")
    return t.trace(t(ins), ins)["r"]


def _keys_of_both(spark, sf_dir) -> dict[str, DataFrame]:
    """The keys of all customers, and of the customers of all orders, once per order."""
    return {"l": table(spark, sf_dir, "customer").select(F.col("c_custkey").cast("bigint").alias("custkey")), "r": table(spark, sf_dir, "orders").select(F.col("o_custkey").cast("bigint").alias("custkey"))}


KEYS_SQL = "l AS (SELECT c_custkey::BIGINT AS custkey FROM customer), r AS (SELECT o_custkey::BIGINT AS custkey FROM orders)"

#: Name, step, side traced, SQL of the side's rows behind all outputs.
WHOLE_SETS = [
    ("union_trace_whole", union_sets, "r", "SELECT custkey FROM r"),
    ("intersect_trace_whole", intersect_sets, "l", "SELECT custkey FROM l WHERE custkey IN (SELECT custkey FROM r)"),
    ("except_trace_whole", except_sets, "l", "SELECT custkey FROM l WHERE custkey NOT IN (SELECT custkey FROM r)"),
    ("union_all_trace_whole", union_all, "l", "SELECT custkey FROM l"),
    ("intersect_all_trace_whole", intersect_all, "r", "SELECT custkey FROM r WHERE custkey IN (SELECT custkey FROM l)"),
    ("except_all_trace_whole", except_all, "l", "SELECT custkey FROM l WHERE custkey NOT IN (SELECT custkey FROM r)"),
]


def _whole_set(step, side: str) -> Query:
    def run(spark, sf_dir):
        ins, t = _keys_of_both(spark, sf_dir), step("customers and buyers", ("custkey",))
        return t.trace(t(ins), ins)[side]

    return run


for _name, _step, _side, _sql in WHOLE_SETS:
    query(_name, f"WITH {KEYS_SQL} {_sql}")(_whole_set(_step, _side))


@query("full_outer_trace_whole", f"WITH {CUSTOMER_SQL} SELECT * FROM c")
def _(spark, sf_dir):
    ins = _customers_and_orders(spark, sf_dir)
    t = join_on("full", {"c_custkey": "o_custkey"}, {"c_custkey": "c_custkey"}, {"o_orderkey": "o_orderkey"}, {"c_custkey": "l.c_custkey", "o_orderkey": "r.o_orderkey"}, "full")
    return t.trace(t(ins), ins)["l"]
