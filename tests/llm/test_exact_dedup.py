import hashlib
import re
from collections import defaultdict

from pyspark.sql import functions as F

from rowtrace.llm.exact_dedup import DigestIndex, exact_duplicates


def brute(rows):
    groups = defaultdict(list)
    for i, t in rows:
        groups[re.sub(r"[\x20\x09-\x0D]", "", t or "")].append((-len(t or ""), i))
    return {(i, sorted(groups[k])[0][1], len(groups[k]), hashlib.sha256(k.encode()).hexdigest()) for i, t in rows for k in [re.sub(r"[\x20\x09-\x0D]", "", t or "")]}


def found(df):
    return {(r.doc_id, r.keep_id, r.group_size, r.text_sha256) for r in df.collect()}


def test_against_brute_force(spark, smoke, odd):
    for df in (spark.read.parquet(f"{smoke}/documents.parquet"), odd):
        rows = [(r.doc_id, r.text) for r in df.collect()]
        out = exact_duplicates(df)
        assert found(out) == brute(rows) and out.count() == len(rows)
        assert all(r.kept == (r.doc_id == r.keep_id) for r in out.collect())


def test_empty(empty):
    assert exact_duplicates(empty).count() == 0


def test_colliding_digests_are_told_apart_by_bytes(odd):
    out = exact_duplicates(odd, digest=lambda c: F.lit("same"))
    sizes = {r.doc_id: (r.keep_id, r.group_size) for r in out.collect()}
    rows = [(r.doc_id, r.text) for r in odd.collect()]
    want = {i: (k, n) for i, k, n, _ in brute(rows)}
    assert sizes == want


def test_runs_compact_to_the_smallest_identifier(spark):
    index = DigestIndex(spark)
    for rows in ([("d", 9, 4), ("e", 2, 1)], [("d", 3, 4)], [("d", 1, 2)]):
        index.flush(spark.createDataFrame(rows, "digest string, id long, n_chars long"))
    assert {r.digest: (r.keep_id, r.group_size) for r in index.compact().collect()} == {"d": (3, 3), "e": (2, 1)}
    asked = spark.createDataFrame([("d",), ("q",)], "digest string")
    assert [r.digest for r in index.contains(asked).collect()] == ["d"]


def test_one_of_equal_rows_stays(spark):
    rows = [(3, "same text"), (3, "same text"), (3, "same  text"), (4, "same text"), (None, "alone"), (None, "alone"), (7, None), (8, " ")]
    out = exact_duplicates(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert len(out) == len(rows)
    groups = {}
    for r in out:
        groups.setdefault(r.text_sha256, []).append(r)
    assert sorted((len(g), g[0].group_size, sum(r.kept for r in g)) for g in groups.values()) == [(2, 2, 1), (2, 2, 1), (4, 4, 1)]
    assert {r.keep_id for r in out if r.doc_id in (3, 4)} == {3} and {r.keep_id for r in out if r.doc_id in (7, 8)} == {8}


def test_runs_merge_tier_by_tier(spark):
    rows = [(i, f"text {i % 37}") for i in range(400)]
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(11)
    index = DigestIndex(spark)
    index.flush(docs.select(F.sha2("text", 256).alias("digest"), F.col("doc_id").alias("id"), F.length("text").cast("long").alias("n_chars")))
    level = index.compact()
    assert [len(x) for x in index.levels] == [11, 3, 1]
    got = {r.digest: (r.group_size, r.best.c) for r in level.collect()}
    assert len(got) == 37 and sorted(got.values()) == sorted((len(range(i, 400, 37)), i) for i in range(37))
    some = spark.createDataFrame([(d,) for d in list(got)[:3]], "digest string")
    assert index.lookup(some).count() == sum(got[d][0] for d in list(got)[:3])
