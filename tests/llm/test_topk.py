import math
import random

import numpy as np
from pyspark.sql import functions as F

from rowtrace.llm.topk import search, top_k


def brute(rows, step, k):
    ok = {i: [math.floor(64 * float(x)) for x in v] for i, v in rows if i is not None and v and all(x is not None and math.isfinite(x) for x in v)}
    out = {}
    for q in ok:
        if q % step == 0:
            scored = sorted((-sum(a * b for a, b in zip(ok[q], v)), i) for i, v in ok.items() if i != q)
            out[q] = [(r, i, -s) for r, (s, i) in enumerate(scored[:k], 1)]
    return {q: v for q, v in out.items() if v}


def got(df):
    out = {}
    for r in df.orderBy("query_id", "rank").collect():
        out.setdefault(r.query_id, []).append((r.rank, r.vec_id, r.score))
    return out


def test_given_vectors(spark, smoke):
    df = spark.read.parquet(f"{smoke}/embeddings.parquet")
    rows = [(r.vec_id, r.embedding) for r in df.collect()]
    assert got(top_k(df, F.col("id") % 20 == 0)) == brute(rows, 20, 20)


def test_clusters_ties_and_copies_over_many_segments(spark, monkeypatch):
    import rowtrace.llm.topk as topk

    monkeypatch.setattr(topk, "SEGMENT_ROWS", 16)
    monkeypatch.setattr(topk, "QUERY_ROWS", 4)
    rng = random.Random(2)
    centres = [[rng.gauss(0, 1) for _ in range(6)] for _ in range(5)]
    rows = [(i, [c + rng.gauss(0, 0.05) for c in rng.choice(centres)]) for i in range(300)]
    rows += [(300 + i, [0.5] * 6) for i in range(120)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    assert got(top_k(df, F.col("id") % 20 == 0, k=20, n_pivots=6)) == brute(rows, 20, 20)


def test_odd_vectors(spark):
    rows = [(0, [1.0, 2.0]), (1, [1.0, None]), (2, None), (3, [float("nan"), 1.0]), (4, [float("inf"), 1.0]), (5, []), (None, [1.0, 1.0]), (6, [3.0, -1.0]), (20, [3.0, -1.0])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>").withColumn("id", F.lit(7)).withColumn("score", F.lit(1))
    assert got(top_k(df, F.col("id") % 20 == 0)) == brute(rows, 20, 20)
    assert top_k(df.limit(0), F.col("id") % 20 == 0).count() == 0
    assert top_k(df.where("vec_id = 0"), F.col("id") % 20 == 0).count() == 0


def test_large_values_stay_exact():
    from rowtrace.llm.topk import exact_scores

    q, x = np.array([[2.0**30, 1.0]]), np.array([[2.0**30, 3.0], [2.0**20, 1.0]])
    assert exact_scores(q, x).tolist() == [[2**60 + 3, 2**50 + 1]]


def test_bounds_leave_out_far_annuli(spark):
    """Clusters of equal length: what is searched is a small share, and the result is exact."""
    rng = np.random.default_rng(4)
    centres = rng.normal(size=(24, 12))
    centres /= np.linalg.norm(centres, axis=1)[:, None]
    x = centres[rng.integers(24, size=4_000)] + rng.normal(scale=0.02, size=(4_000, 12))
    x /= np.linalg.norm(x, axis=1)[:, None]
    rows = [(i, [float(c) for c in v]) for i, v in enumerate(x)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    done = search(df, F.col("id") % 200 == 0)
    assert got(done.found) == brute(rows, 200, 20)
    share = [r.share for r in done.looked.collect()]
    assert len(share) == 20 and max(share) <= 1.0 and sum(share) / len(share) < 0.6


def test_many_copies_of_one_vector_leave_few_candidates(spark):
    rows = [(i, [1.0, 2.0, 3.0] if i % 3 else [i % 7 / 7, 1.0, i % 11 / 11]) for i in range(3_000)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    assert got(top_k(df, F.col("id") % 100 == 0)) == brute(rows, 100, 20)


def test_repeated_ids(spark):
    rows = [(20, [1.0, 0.0]), (1, [2.0, 0.0]), (1, [2.0, 0.0]), (2, [0.5, 0.0])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    assert [tuple(r) for r in top_k(df, F.col("id") % 20 == 0, k=3).orderBy("rank").collect()] == [(20, 1, 1, 8192), (20, 2, 1, 8192), (20, 3, 2, 2048)]
