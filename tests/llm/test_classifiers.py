import zlib

import numpy as np
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from rowtrace.llm import quality, toxicity
from rowtrace.llm.registry import fold, op4_toxicity, op5_quality
from rowtrace.llm.toxicity import maximal_segments


def test_fold_is_crc32_of_the_id_as_text(spark):
    rows = spark.range(200).select("id", fold(F.col("id"), 3).alias("f")).collect()
    assert all(r.f == zlib.crc32(str(r.id).encode()) % 3 for r in rows)


def held_out_accuracy(df, labels, column):
    rows = df.join(labels.select("doc_id", F.col(column).alias("truth")).where("truth IS NOT NULL"), "doc_id").where("held_out").collect()
    good = [r.predicted == 1 for r in rows if r.truth == 1]
    bad = [r.predicted == 0 for r in rows if r.truth == 0]
    return sum(good) / len(good), sum(bad) / len(bad)


def test_quality_on_held_out_rows(spark):
    sf = "/root/testdata/sf0.01"
    out = op5_quality(spark, sf)
    kept, caught = held_out_accuracy(out, spark.read.parquet(f"{sf}/labels.parquet"), "quality")
    assert kept >= 0.95 and caught >= 0.85
    assert out.where("score < 0 OR score > 1 OR score IS NULL").count() == 0


def test_toxicity_on_held_out_rows(spark):
    sf = "/root/testdata/sf0.01"
    caught, clean = held_out_accuracy(op4_toxicity(spark, sf), spark.read.parquet(f"{sf}/labels.parquet"), "toxic")
    assert caught >= 0.7 and clean >= 0.97


def brute_segments(values):
    """Maximal segments by their recursive definition: the best scoring run (shortest, then leftmost), then both sides of it."""
    best = None
    for i in range(len(values)):
        total = 0.0
        for j in range(i, len(values)):
            total += values[j]
            if total > 1e-9 and (best is None or total > best[2] + 1e-9):
                best = (i, j, total)
            elif best is not None and abs(total - best[2]) <= 1e-9 and j - i < best[1] - best[0]:
                best = (i, j, total)
    if best is None:
        return []
    left, right = brute_segments(values[: best[0]]), brute_segments(values[best[1] + 1 :])
    return left + [best] + [(a + best[1] + 1, b + best[1] + 1, s) for a, b, s in right]


@settings(max_examples=300, deadline=None)
@given(st.lists(st.sampled_from([None, None, None, 1.5, 2.75, 4.125]), max_size=14))
def test_segments_equal_the_recursive_definition(marks):
    gap = -0.875
    values = [gap if m is None else m for m in marks]
    got = maximal_segments(np.array(values))
    want = brute_segments(values)
    assert [(a, b) for a, b, _ in got] == [(a, b) for a, b, _ in want]
    assert np.allclose([s for *_, s in got], [s for *_, s in want])


def test_the_scan_is_linear():
    """A climb of ever higher peaks, each below the one before on its left: the search back must not walk over all of them."""
    import time

    def seconds(n):
        values = np.tile([2.0, -3.0], n)
        began = time.perf_counter()
        assert len(maximal_segments(values)) == n
        falling = np.tile([3.0, -2.0], n)
        assert maximal_segments(falling) == [(0, 2 * n - 2, n + 2.0)]
        return time.perf_counter() - began

    seconds(1_000)
    assert seconds(200_000) < 40 * max(0.005, seconds(10_000))


def test_passages_cover_what_is_toxic(spark):
    rng = np.random.default_rng(8)
    words = [f"w{chr(97 + i % 26)}{chr(97 + i // 26)}" for i in range(300)]
    rows, known = [], []
    for i in range(500):
        text = [words[j] for j in rng.integers(300, size=80)]
        if i % 5 == 0:
            at = int(rng.integers(10, 60))
            text[at : at + 4] = ["Vile", "rotten", "vile", "rotten"]
        rows.append((i, " ".join(text)))
        known.append((i, int(i % 5 == 0)))
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    labels = spark.createDataFrame(known, "doc_id long, toxic int")
    for held in (2_000_000, 0):  # scores held by the workers, or joined to the texts
        out = {r.doc_id: r for r in toxicity.score_toxicity(docs, labels, F.col("key") % 2 == 0, in_memory=held).collect()}
        assert all(out[i].predicted == known[i][1] for i in out)
        for i in range(0, 500, 5):
            p = out[i].passages
            assert len(p) == 1 and rows[i][1][p[0].start : p[0].end] == "Vile rotten vile rotten" and p[0].chance <= 0.01
        assert not any(out[i].passages for i in out if i % 5)
        if held:
            first = {i: (r.score, r.passages) for i, r in out.items()}
    assert all(abs(first[i][0] - out[i].score) < 1e-6 for i in out)


def test_token_odds_equal_their_definition(spark):
    rng = np.random.default_rng(1)
    texts = [("A b c " + " ".join(f"t{chr(97 + int(j))}" for j in rng.integers(8, size=5)) + f" x{chr(97 + i % 20)}.", i % 3 == 0) for i in range(60)]
    df = spark.createDataFrame([(t, int(y)) for t, y in texts], "text string, label int")
    got = {r.t: r.odds for r in toxicity.token_scores(df, 1.0, 2, 0.5).collect()}
    sets = [({w.lower() for w in toxicity.TOKEN.findall(t)}, y) for t, y in texts]
    n_a, n_b = sum(y for _, y in sets), sum(not y for _, y in sets)
    for w in set().union(*(s for s, _ in sets)):
        a, b = sum(w in s and y for s, y in sets), sum(w in s and not y for s, y in sets)
        if a + b < 2:
            assert w not in got
            continue
        x, z = a + n_a / (n_a + n_b), b + n_b / (n_a + n_b)
        odds = np.log(x / n_a) - np.log(z / n_b)
        assert abs(got[w] - np.sign(odds) * max(0.0, abs(odds) - 0.5 * np.sqrt(2 * np.log(len(got))) * np.sqrt(1 / x + 1 / z))) < 1e-9


def test_the_extreme_value_fit_finds_what_made_the_rows():
    rng = np.random.default_rng(2)
    n = rng.integers(50, 400, size=20_000)
    best = np.maximum(0.0, (np.log(0.02 * n) + rng.gumbel(size=len(n))) / 1.3)
    rate, k = toxicity.extreme_value_fit(best, n)
    assert abs(rate - 1.3) < 0.1 and abs(k - 0.02) < 0.004
    assert toxicity.extreme_value_fit(np.zeros(3), np.array([10, 20, 30]))[1] < 0.02


def test_large_ids_beside_null_ones_stay_whole(spark, labels):
    big = (1 << 53) + 1
    docs = spark.createDataFrame([(big, "some text"), (None, "other text"), (None, None)], "doc_id long, text string")
    for out in (toxicity.score_toxicity(docs, labels, F.lit(True)), quality.score_quality(docs, labels, F.lit(True))):
        assert sorted((r.doc_id for r in out.collect()), key=str) == sorted([big, None, None], key=str)


def test_one_class_or_no_labels(odd, empty, labels, spark):
    none = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    for known in (labels, none, labels.where("quality = 1")):
        a = quality.score_quality(odd, known, F.lit(True))
        b = toxicity.score_toxicity(odd, known, F.lit(True))
        for out in (a, b):
            assert out.count() == odd.count()
            assert out.where("score IS NULL OR score < 0 OR score > 1").count() == 0
    assert quality.score_quality(empty, labels, F.lit(True)).count() == 0
    assert toxicity.score_toxicity(empty, labels, F.lit(True)).count() == 0


def test_dual_descent_separates_separable_rows():
    rng = np.random.default_rng(0)
    rows = [np.unique(np.r_[rng.integers(2, 60, 8), [0] if i % 2 else [1]]) for i in range(80)]
    y = np.array([1 if i % 2 else -1 for i in range(80)])
    ratio = quality.count_ratio(rows, y, 64)
    w, b = quality.dual_descent(rows, y, ratio, cost=10.0, epochs=50)
    margin = np.array([w[r] @ (ratio[r] / np.linalg.norm(ratio[r])) + b for r in rows])
    assert (np.sign(margin) == y).all() and ratio[0] > 1 > -1 > ratio[1]


def test_grams_see_whole_texts():
    tail = quality.gram_indices("a" * 3_000_000 + "ZQ!")
    assert set(quality.gram_indices("ZQ!")) <= set(tail)


def test_scripts_are_told_apart():
    """Different words of one script have different features, in any script."""
    for a, b in (("молоко", "корова"), ("四个汉字", "其他文本"), ("νερό", "φωτιά"), ("Été", "été"), ("שלום", "תודה")):
        one, other = set(quality.gram_indices(a)), set(quality.gram_indices(b))
        assert one != other and len(one - other) >= 3
