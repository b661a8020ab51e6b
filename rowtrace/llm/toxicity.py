"""Toxic passages by maximum-scoring segments over token log-odds (operator 4).

Every token has the log-odds of its rates in toxic and in other labelled texts, under a Dirichlet prior of `prior_weight`
texts in which both rates are the same, drawn to 0 by some standard errors, so that what rests on few texts says little: `doubt`
times the root of twice the log of the tokens, as the largest of so many errors grows. A token that fewer than `min_texts` texts hold has none of its own. Rates are
counted by the different texts that hold a token, so copies and repeats weigh nothing. A passage pays `toll` for every
token, which keeps the sum over ordinary text falling. One linear scan finds all maximal segments. By the extreme-value law a
segment of score S in a text of n tokens is expected K n exp(-lambda S) times by chance: lambda and K are fitted by likelihood to
the best segments of labelled texts that are not toxic, those without one included. Segments whose
chance is at most `alpha` are the passages. The evidence of the best r segments together, for the most telling r, is
calibrated on labelled texts to a probability.

Counts cover all labelled texts allowed; the token table has no cap: up to `in_memory` tokens go to the workers as hashes
and scores, more are joined to the texts that hold them. Only the calibration uses a bounded sample.

Defined cases: null text counts as empty; an empty text has no segment and gets the score of no evidence; null labels are not
learned from; with labels of one class only, or none, every score is the prior; a text however long is scanned whole, its
tokens held once; rows that repeat an id, or have none, are each scored by their own text; an empty table gives an empty
result; further columns are ignored, whatever their names.
"""

from __future__ import annotations

import math
import re
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import broadcast_if_small, materialise, modest_batches, whole_id, with_id
from .quality import logistic_curve

TOKEN = re.compile(r"[^\W\d_]+")
JAVA_TOKEN = r"[^\p{L}]+"
#: Tokens whose score a worker remembers.
_REMEMBERED = 400_000


def maximal_segments(scores: np.ndarray) -> list[tuple[int, int, float]]:
    """All maximal segments (first, last, score), in order; linear in the scores.

    A new segment joins the nearest earlier one of smaller left sum while that raises it. Each held segment keeps the place of
    that one, so the search skips what lies between, and what it merges is gone."""
    sums = np.cumsum(scores)
    held: list[tuple[int, int, float, float, int]] = []  # first, last, left sum, right sum, place of the nearest smaller left sum
    for at in np.flatnonzero(scores > 0):
        at = int(at)
        first, right = at, float(sums[at])
        left, j = right - float(scores[at]), len(held) - 1
        while True:
            while j >= 0 and held[j][2] >= left:
                j = held[j][4]
            if j < 0 or held[j][3] >= right:
                break
            first, left = held[j][0], held[j][2]
            del held[j:]
            j -= 1
        held.append((first, at, left, right, j))
    return [(a, b, right - left) for a, b, left, right, _ in held]


class Scores:
    """Scores of tokens: by hash from sorted arrays, or from a text's own map."""

    def __init__(self, keys: np.ndarray, values: np.ndarray, toll: float):
        self.keys, self.values, self.toll, self.seen = keys, values, toll, {}

    def of(self, token: str) -> float:
        found = self.seen.get(token)
        if found is None:
            import xxhash

            h = xxhash.xxh64_intdigest(token.lower().encode("utf-8", "surrogatepass"), 42)
            h -= (h >> 63) << 64
            i = int(np.searchsorted(self.keys, h))
            found = float(self.values[i]) - self.toll if i < len(self.keys) and self.keys[i] == h else -self.toll
            if len(self.seen) < _REMEMBERED:
                self.seen[token] = found
        return found

    def over(self, tokens: list[str], own: dict[str, float] | None) -> np.ndarray:
        if own is not None:
            return np.fromiter((own.get(t.lower(), 0.0) - self.toll for t in tokens), float, len(tokens))
        return np.fromiter(map(self.of, tokens), float, len(tokens))


def evidence(segments: list[tuple[int, int, float]], n: int, rate: float, k: float) -> float:
    """The sum statistic of a text's best segments: of the best r together, for the most telling r."""
    base, total, best = math.log(max(1.0, k * n)), 0.0, 0.0
    for r, s in enumerate(sorted((s for _, _, s in segments), reverse=True), 1):
        total += rate * s - base + math.log(r)
        best = max(best, total)
        if rate * s + math.log(r) < base:
            break
    return best


def chance(score: float, n: int, rate: float, k: float) -> float:
    """The probability of a segment of this score or more somewhere in n ordinary tokens."""
    return -math.expm1(-min(700.0, k * n * math.exp(-min(700.0, rate * score))))


def _scorer(model: dict):
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        (a, b), rate, k, alpha = model["curve"], model["rate"], model["k"], model["alpha"]
        scores = Scores(model["keys"], model["values"], model["toll"])
        for batch in batches:
            out = []
            for key, no_id, text, own in zip(batch["key"], batch["no_id"], batch["text"], batch["own"], strict=True):
                text = text or ""
                tokens = TOKEN.findall(text)
                n = len(tokens)
                found = maximal_segments(scores.over(tokens, dict(own) if own is not None else None)) if n else []
                e = evidence(found, n, rate, k)
                told = [(i, j, s, p) for i, j, s in found if (p := chance(s, n, rate, k)) <= alpha]
                spans = [m.span() for m in TOKEN.finditer(text)] if told else []
                passages = [{"start": spans[i][0], "end": spans[j][1], "score": s, "chance": p} for i, j, s, p in told]
                probability = 1 / (1 + math.exp(-max(-35.0, min(35.0, a * math.log1p(e) + b))))
                out.append((key, no_id, probability, passages, float(max((s for _, _, s in found), default=0.0)), e, n))
            yield pd.DataFrame(out, columns=["key", "no_id", "score", "passages", "best_segment", "evidence", "n_tokens"])

    return run


SCORED = "key long, no_id boolean, score double, passages array<struct<start:int,end:int,score:double,chance:double>>, best_segment double, evidence double, n_tokens long"


def _tokens(text: Column) -> Column:
    return F.array_distinct(F.transform(F.split(F.coalesce(text, F.lit("")), JAVA_TOKEN), F.lower))


def _sketch(text: Column) -> Column:
    """The least hash of a text's sentences: copies share it, and near copies mostly do."""
    sentences = F.split(F.coalesce(text, F.lit("")), r"[.!?\n]+")
    return F.array_min(F.transform(sentences, lambda s: F.xxhash64(F.trim(s))))


def token_scores(labelled: DataFrame, prior_weight: float, min_texts: int, doubt: float) -> DataFrame | None:
    """(t, odds): every token's log-odds, drawn to 0 by standard errors: `doubt` times the root of twice the log of how many tokens are tried; labelled: text, label, one row per different text."""
    sums = labelled.agg(F.count(F.when(F.col("label") == 1, 1)).alias("a"), F.count(F.when(F.col("label") == 0, 1)).alias("b")).first()
    n_a, n_b = float(sums["a"]), float(sums["b"])
    if not n_a or not n_b:
        return None
    words = labelled.select("label", F.explode(_tokens(F.col("text"))).alias("t")).where("t <> ''")
    counts = words.groupBy("t").agg(F.count(F.when(F.col("label") == 1, 1)).alias("a"), F.count(F.when(F.col("label") == 0, 1)).alias("b")).where(F.col("a") + F.col("b") >= min_texts)
    counts = materialise(counts, "token-counts")
    errors = doubt * math.sqrt(2 * math.log(max(2, counts.count())))
    share = n_a / (n_a + n_b)
    x, y = F.col("a") + prior_weight * share, F.col("b") + prior_weight * (1 - share)
    odds = F.log(x / n_a) - F.log(y / n_b)
    sure = F.greatest(F.lit(0.0), F.abs(odds) - errors * F.sqrt(1 / x + 1 / y))
    return materialise(counts.select("t", (F.signum(odds) * sure).alias("odds")), "token-odds")


def extreme_value_fit(best: np.ndarray, n: np.ndarray) -> tuple[float, float]:
    """(lambda, K) by likelihood: the best of n tokens stays below S with probability exp(-K n exp(-lambda S)); a text without
    a segment stayed below 0. For each lambda K is at its best; half a segment is added, as none seen is not none."""
    some = best > 0
    if not some.any():
        return 1.0, float(np.clip(0.5 / max(1.0, float(n.sum())), 1e-12, 1.0))

    def at(rate: float) -> tuple[float, float]:
        weight = (n * np.exp(-np.minimum(700.0, rate * best))).sum()
        k = (some.sum() + 0.5) / max(1e-9, weight)
        return some.sum() * math.log(k * rate) - rate * best[some].sum() - k * weight, k

    rates = np.geomspace(0.05, 20.0, 200)
    rate = max(rates, key=lambda x: at(x)[0])
    return float(rate), float(np.clip(at(rate)[1], 1e-12, 1e3))


def _with_own(texts: DataFrame, scores: DataFrame | None) -> DataFrame:
    """texts with the scores of their own tokens, found by a join on the text's hash."""
    if scores is None:
        return texts.withColumn("own", F.lit(None).cast("map<string,double>"))
    hashed = texts.withColumn("h", F.xxhash64(F.coalesce("text", F.lit(""))))
    each = hashed.select("h", F.explode(_tokens(F.col("text"))).alias("t")).join(scores.select("t", "odds"), "t")
    own = each.groupBy("h").agg(F.map_from_entries(F.collect_set(F.struct("t", "odds"))).alias("own"))
    nothing = F.create_map().cast("map<string,double>")
    return hashed.join(own, "h", "left").withColumn("own", F.coalesce("own", nothing)).drop("h")


def score_toxicity(
    docs: DataFrame,
    labels: DataFrame,
    allowed: Column,
    id_col: str = "doc_id",
    text_col: str = "text",
    label_col: str = "toxic",
    prior_weight: float = 1.0,
    min_texts: int = 2,
    doubt: float = 0.42,
    toll: float = 1.2,
    alpha: float = 0.01,
    calibration_rows: int = 20_000,
    in_memory: int = 2_000_000,
    threshold: float = 0.7,
) -> DataFrame:
    """One row per document: id, score, predicted, passages (start, end, score, chance), best_segment.

    allowed: condition on `key` for rows to learn from. Token counts cover all of these; the extreme-value law and the one-variable curve use at
    most calibration_rows of them. in_memory: tokens that workers hold."""
    spark = docs.sparkSession
    modest_batches(spark)
    known = labels.select(F.col(id_col).cast("long").alias("key"), F.col(label_col).cast("int").alias("label")).where(F.col("label").isNotNull() & F.col("key").isNotNull() & allowed)
    known = materialise(known.groupBy("key").agg(F.max("label").alias("label")), "labels")
    texts = docs.select(*whole_id(id_col), F.col(text_col).alias("text"))
    mine = texts.where("NOT no_id").join(broadcast_if_small(known), "key").select("key", "label", F.xxhash64(F.coalesce("text", F.lit(""))).alias("h"), _sketch(F.col("text")).alias("sketch"))
    once = mine.groupBy("sketch", "label").agg(F.min(F.struct("key", "h")).alias("m")).select("m.key", "m.h", "label")
    once = materialise(once.groupBy("key", "h").agg(F.max("label").alias("label")), "labelled-once")
    labelled = texts.where("NOT no_id").join(broadcast_if_small(once), "key").where(F.xxhash64(F.coalesce("text", F.lit(""))) == F.col("h")).select("key", "h", "text", "label")
    scores = token_scores(labelled, prior_weight, min_texts, doubt)
    model = {"keys": np.zeros(0, np.int64), "values": np.zeros(0, np.float32), "toll": toll, "rate": 1.0, "k": 1.0, "alpha": alpha, "curve": (0.0, 0.0)}
    joined = None
    if scores is not None:
        if scores.limit(in_memory + 1).count() <= in_memory:
            held = scores.select(F.xxhash64("t").alias("h"), F.col("odds").cast("float").alias("odds")).toPandas().sort_values("h")
            model |= {"keys": held["h"].to_numpy(np.int64), "values": held["odds"].to_numpy(np.float32)}
        else:
            joined = scores
        sample = F.broadcast(once.orderBy(F.xxhash64("key"), "key").limit(calibration_rows).select("key", "h", "label"))
        picked = _with_own(labelled.drop("label").join(sample.select("key", "h"), ["key", "h"], "left_semi").dropDuplicates(["h"]).select("key", F.lit(False).alias("no_id"), "text"), joined)
        probe = lambda: picked.mapInPandas(_scorer(model), SCORED).join(sample, "key").select("best_segment", "evidence", "n_tokens", "label").toPandas()
        clean = probe().query("label == 0")
        model["rate"], model["k"] = extreme_value_fit(clean["best_segment"].to_numpy(), clean["n_tokens"].to_numpy())
        raw = probe()
        model["curve"] = logistic_curve(np.log1p(raw["evidence"].to_numpy()), np.where(raw["label"].to_numpy() > 0, 1, -1))
    scored = with_id(_with_own(texts, joined).mapInPandas(_scorer(model), SCORED), id_col)
    return scored.select(id_col, "score", (F.col("score") >= threshold).cast("int").alias("predicted"), "passages", "best_segment")
