"""A corpus in five stages: quality, boilerplate lines, near duplicates, source mixing, packing.

Each stage reads what the stage before kept and wrote. All but the last return the columns of documents;
the mix adds slot and place, its schedule, which the packing follows.

Defined cases: every row is judged by its own text, also where ids repeat or are null: rows are numbered then, and the numbers
stand for ids. Null texts count as empty: they are scored as such, have no lines, link with nothing, weigh nothing in the mix and
pack as one end id. Of near duplicates the document of the smallest id stays (those without an id last); rows equal in id and
text are near duplicates like others, but empty ones all stay. Near duplicates are those of five-word shingles and similarity
0.8: a copy changed in more than a tenth of its words or so lies below that, and stays. An empty table gives an empty result.
Further columns of documents are dropped by the first stage.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rowtrace.llm import line_dedup, mixing, near_dedup, packing, quality
from rowtrace.llm.common import load, materialise
from rowtrace.llm.registry import fold, vocabulary

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]
#: Target shares by source; None: each source's size to the power 0.5.
WEIGHTS: dict[str, float] | None = None


def told_apart(docs: DataFrame) -> tuple[DataFrame, str]:
    """docs and the column that tells its rows apart: the id where it does, else a number, written beside the rows once."""
    rows = docs.select(*COLUMNS)
    n = rows.agg(F.count(F.lit(1)).alias("rows"), F.count_distinct("doc_id").alias("ids")).first()
    if n["rows"] == n["ids"]:
        return rows, "doc_id"
    return materialise(rows.withColumn("row", F.monotonically_increasing_id()), "numbered-rows"), "row"


def good_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier accepts; it learns from the labelled documents outside the held-out fold."""
    rows, key = told_apart(docs)
    model = quality.train_quality(rows, load(spark, sf_dir, "labels"), fold(F.col("key"), 4) != 2)
    bad = quality.apply_quality(rows, model, id_col=key).where("predicted = 0").select(key)
    return rows.join(bad, key, "left_anti").select(*COLUMNS)


def without_boilerplate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without the lines that too many different texts of their source share; n_chars follows the text."""
    cleaned = line_dedup.drop_boilerplate(docs.select(*COLUMNS), copies_once=True)
    return cleaned.withColumn("n_chars", F.length("text").cast("long")).select(*COLUMNS)


def one_of_each_group(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each near-duplicate group (five-word shingles, similarity 0.8)."""
    rows, key = told_apart(docs)
    found = near_dedup.near_duplicates(rows, words=5, least=0.8, id_col=key)
    if key == "doc_id":
        kept = found.where("kept").select(key)
    else:
        grouped = found.select(key, "component_id").join(rows.select(key, "doc_id"), key)
        best = F.min(F.struct(F.col("doc_id").isNull().alias("a"), F.col("doc_id").alias("b"), F.col(key).alias("c")))
        kept = grouped.groupBy("component_id").agg(best.alias("m")).select(F.col("m.c").alias(key))
    return rows.join(kept, key, "left_semi").select(*COLUMNS)


def mixed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, laid out in the order of the mixing schedule, with their slot and place in it."""
    return mixing.mixed_order(docs.select(*COLUMNS), at=True, weights=WEIGHTS)


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The pieces of all documents in sequences that follow the schedule; documents without one in order of their ids."""
    order = ("slot", "place") if {"slot", "place"} <= set(docs.columns) else ()
    return packing.pack_documents(docs, **vocabulary(), order=order)


STAGES: list[tuple[str, Callable[[SparkSession, DataFrame, str], DataFrame]]] = [
    ("quality", good_quality),
    ("line_dedup", without_boilerplate),
    ("near_dedup", one_of_each_group),
    ("mix", mixed),
    ("pack", packed),
]

#: The quality model and the tokeniser are beyond SQL; tests compare the stages with brute force.
ORACLE_SQL: str | None = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = materialise(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
