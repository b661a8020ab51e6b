"""The running example at scale: products whose last-quarter sales jumped, traced to orders and price versions.

Money is held in whole ten-thousandths, so sums are exact in any order.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import MultiTransformation, Transformation, derive, join_valid_period, keep_rows, pivot_groups, project, split_list
from ..plans.graph import LineageGraph
from ..sources.tables import table

YEAR = 1999
#: Validity periods (first day, day after the last) and price shares in hundredths: fixed values.
PERIODS = [("1/1/1990", "7/1/1996", 100), ("7/1/1996", "10/1/1999", 90), ("10/1/1999", "", 80)]
ORDER_COLS = ("order_id", "cust_id", "odate", "prod_list")
PRODUCT_COLS = ("prod_id", "prod_name", "category", "price", "valid")
SALE_COLS = ("order_id", "cust_id", "odate", "prod_id", "qty")
FACT_COLS = (*SALE_COLS, "prod_name", "category", "price", "valid")
QUARTERS = {f"q{q}": (f"quarter(odate) = {q}", "price * qty") for q in (1, 2, 3, 4)}


def order_lists(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Orders with their lines as one delimited text."""
    orders = table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("order_id"), F.col("o_custkey").alias("cust_id"), F.col("o_orderdate").cast("date").alias("odate"))
    item = F.concat(F.col("l_partkey").cast("string"), F.lit("("), F.col("l_quantity").cast("int").cast("string"), F.lit(")"))
    lines = table(spark, sf_dir, "lineitem").groupBy(F.col("l_orderkey").alias("order_id")).agg(F.array_join(F.array_sort(F.collect_list(item)), ", ").alias("prod_list"))
    return orders.join(lines, "order_id").select(*ORDER_COLS)


def price_versions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Three price versions of every part, their periods as text."""
    versions = F.explode(F.array(*[F.struct(F.lit(f"{a}-{b}").alias("valid"), F.lit(p).alias("share")) for a, b, p in PERIODS]))
    cents = F.round(F.col("p_retailprice") * 100).cast("bigint")
    return table(spark, sf_dir, "part").select(F.col("p_partkey").alias("prod_id"), F.col("p_name").alias("prod_name"), F.col("p_type").alias("category"), cents.alias("cents"), versions.alias("v")).select("prod_id", "prod_name", "category", (F.col("cents") * F.col("v.share")).alias("price"), F.col("v.valid").alias("valid"))


def split_orders() -> Transformation:
    item = {"prod_id": "cast(regexp_extract(x, '([0-9]+)[(]', 1) as bigint)", "qty": "cast(regexp_extract(x, '[(]([0-9]+)', 1) as bigint)"}
    return split_list("split lists", "prod_list", item, ORDER_COLS, ["order_id", "cust_id", "odate"], ["order_id"])


def keep_category(category: str = "ECONOMY") -> Transformation:
    return keep_rows("keep a category", f"category = '{category}'", PRODUCT_COLS, ["prod_id", "valid"])


def price_sales() -> MultiTransformation:
    """Each sale with the price valid on its day; the period is read from text, an open one has no end."""
    low, high = "to_date(split_part(r.valid, '-', 1), 'M/d/yyyy')", "try_to_date(nullif(split_part(r.valid, '-', 2), ''), 'M/d/yyyy')"
    kept = {**{c: f"l.{c}" for c in SALE_COLS}, **{c: f"r.{c}" for c in ("prod_name", "category", "price", "valid")}}
    return join_valid_period("price sales", {"prod_id": "prod_id"}, "l.odate", low, high, {"order_id": "order_id", "prod_id": "prod_id"}, {"prod_id": "prod_id", "valid": "valid"}, kept)


def keep_year(year: int = YEAR) -> Transformation:
    return keep_rows("keep a year", f"odate >= date '{year}-01-01' AND odate <= date '{year}-12-31'", FACT_COLS, ["order_id", "prod_id"])


def tail(group: str = "prod_name") -> list[Transformation]:
    """Quarterly pivot, mean of three quarters, the jump, and the projection."""
    pivot = pivot_groups("quarterly pivot", [group], QUARTERS, FACT_COLS)
    quarters = (group, "q1", "q2", "q3", "q4")
    mean = derive("mean of three", {"avg3": "cast(q1 + q2 + q3 as double) / 3"}, quarters, [group])
    jump = keep_rows("keep jumps", "q4 > 2 * avg3", (*quarters, "avg3"), [group])
    last = project("name, mean and last", {group: group, "avg3": "avg3", "q4": "q4"}, (*quarters, "avg3"), [group], [group])
    return [pivot, mean, jump, last]


def facts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The tail's input: priced sales of the year."""
    sales, products = split_orders()(order_lists(spark, sf_dir)), keep_category()(price_versions(spark, sf_dir))
    return keep_year()(price_sales()({"l": sales, "r": products}))


def graph(spark: SparkSession, sf_dir: str, group: str = "prod_name") -> LineageGraph:
    g = LineageGraph()
    g.add_source("orders", order_lists(spark, sf_dir))
    g.add_source("products", price_versions(spark, sf_dir))
    g.add_step("sales", split_orders(), "orders")
    g.add_step("chosen", keep_category(), "products")
    g.add_step("priced", price_sales(), {"l": "sales", "r": "chosen"})
    before = g.add_step("in_year", keep_year(), "priced")
    for name, step in zip(("pivot", "mean", "jump", "result"), tail(group), strict=True):
        before = g.add_step(name, step, before)
    return g


def jumping_parts(g: LineageGraph, n: int = 3) -> DataFrame:
    """The first jumping products by key: the traced rows of the larger variant."""
    return g.output("result").orderBy("prod_id").limit(n)


_VALUES = ", ".join(f"('{a}-{b}', {p}, DATE '{_d}', {'NULL' if not e else f"DATE '{e}'"})" for (a, b, p), _d, e in zip(PERIODS, ("1990-01-01", "1996-07-01", "1999-10-01"), ("1996-07-01", "1999-10-01", ""), strict=True))
SOURCES_SQL = f"""
    o AS (SELECT o_orderkey AS order_id, o_custkey AS cust_id, o_orderdate::DATE AS odate, array_to_string(list_sort(list(l_partkey::VARCHAR || '(' || l_quantity::INT::VARCHAR || ')')), ', ') AS prod_list
          FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY ALL),
    v(valid, share, lo, hi) AS (VALUES {_VALUES}),
    p AS (SELECT p_partkey AS prod_id, p_name AS prod_name, p_type AS category, (round(p_retailprice * 100)::BIGINT * share)::BIGINT AS price, valid, lo, hi::DATE AS hi FROM part, v),
    f AS (SELECT DISTINCT o_orderkey AS order_id, o_custkey AS cust_id, o_orderdate::DATE AS odate, prod_id, l_quantity::INT::BIGINT AS qty, l_linenumber, l_suppkey, l_extendedprice, l_shipdate, prod_name, category, price, valid
          FROM orders JOIN lineitem ON o_orderkey = l_orderkey JOIN p ON l_partkey = prod_id
          WHERE category = 'ECONOMY' AND o_orderdate::DATE >= lo AND (hi IS NULL OR o_orderdate::DATE < hi) AND year(o_orderdate) = {YEAR})"""


def jump_sql(group: str) -> str:
    quarters = ", ".join(f"sum(CASE WHEN quarter(odate) = {q} THEN price * qty ELSE 0 END)::BIGINT AS q{q}" for q in (1, 2, 3, 4))
    return f"{SOURCES_SQL},\n    w AS (SELECT {group}, {quarters} FROM f GROUP BY {group}),\n    j AS (SELECT *, (q1 + q2 + q3)::DOUBLE / 3 AS avg3 FROM w WHERE q4 > 2 * ((q1 + q2 + q3)::DOUBLE / 3))"
