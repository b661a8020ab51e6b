"""Quality classifier: linear support vectors on log-count-ratio features (operator 5).

A text becomes the set of its n-grams, of one to four characters and of one to eight marks of its words (new, seen shortly
before, the same as the last one), hashed to a fixed table. Each indicator is
scaled by the log ratio of its smoothed shares in good and bad training texts; a hinge-loss linear model
on these is fitted by dual coordinate descent. The margin is turned into a probability by a logistic curve
fitted on out-of-fold margins.

The model is fitted on a bounded sample of labelled rows, `per_class` of each label, picked by hash; short
pieces of these join it, so that a short text is not taken for a bad one. Every text is scored whole.

Defined cases: null text counts as empty; empty texts get the score of the bias alone; null labels are
not learned from; with labels of one class only, or none, every score is 0.5; rows that repeat are scored
alike, those without an id too; a very long text is held once, and its n-grams are taken in slices; an empty table gives an
empty result; further columns are ignored, whatever their names.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import modest_batches, whole_id, with_id

BITS = 16
ORDERS = (1, 2, 3, 4)
_MIX = np.uint32(0x9E3779B1)
_CHUNK = 1 << 20


#: Marks of a word: new, seen among the last WITHIN words, the same as the one before. Runs of up to MARKS of them are features.
WITHIN, MARKS = 64, 8
_NEW, _AGAIN, _TWICE = 1, 2, 3


def _spread(rolled: np.ndarray, salt: int, bits: int) -> np.ndarray:
    mixed = (rolled + np.uint32(salt * 0x1000193 & 0xFFFFFFFF)) * _MIX
    mixed ^= mixed >> np.uint32(15)
    return (mixed * np.uint32(0x85EBCA77)) >> np.uint32(32 - bits)


def gram_indices(text: str, bits: int = BITS) -> np.ndarray:
    """The sorted distinct hashed indicators of a text: runs of one to four characters, every code point told apart, and runs
    of one to eight marks of how its words recur."""
    seen = np.zeros(1 << bits, bool)
    points = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32)
    for at in range(0, len(points), _CHUNK):
        codes = points[max(0, at - max(ORDERS)) : at + _CHUNK] + np.uint32(1)
        rolled = codes
        for n in ORDERS:
            if n > 1:
                if len(codes) < n:
                    break
                rolled = rolled[:-1] * np.uint32(0x01000193) + codes[n - 1 :]
            seen[_spread(rolled, n, bits)] = True
    marks = recurrence(text)
    rolled = marks
    for n in range(1, min(MARKS, len(marks)) + 1):
        if n > 1:
            rolled = rolled[:-1] * np.uint32(5) + marks[n - 1 :]
        seen[_spread(rolled, 64 + n, bits)] = True
    return np.flatnonzero(seen)


def recurrence(text: str) -> np.ndarray:
    """One mark per word."""
    last: dict[str, int] = {}
    before, out = None, []
    for i, w in enumerate(text.split()):
        out.append(_TWICE if w == before else _AGAIN if i - last.get(w, -WITHIN - 1) <= WITHIN else _NEW)
        last[w] = i
        before = w
    return np.array(out, np.uint32)


def pieces_of(key: int, text: str) -> list[str]:
    """The text and, of a longer one, three pieces of 30 to 300 characters, placed by the key."""
    out, draw = [text], np.random.default_rng(abs(int(key)))
    for n in (40, 90, 250):
        if len(text) > 2 * n:
            at = int(draw.integers(len(text) - n))
            out.append(text[at : at + n])
    return out


def count_ratio(rows: list[np.ndarray], y: np.ndarray, width: int, alpha: float = 1.0) -> np.ndarray:
    good, bad = np.full(width, alpha), np.full(width, alpha)
    for idx, label in zip(rows, y, strict=True):
        (good if label > 0 else bad)[idx] += 1
    return np.log(good / good.sum()) - np.log(bad / bad.sum())


def dual_descent(rows: list[np.ndarray], y: np.ndarray, ratio: np.ndarray, cost: float = 0.1, epochs: int = 12, seed: int = 7) -> tuple[np.ndarray, float]:
    """Weights and bias of a hinge-loss model on unit-length scaled rows, each class carrying equal weight."""
    rng = np.random.default_rng(seed)
    values = [(ratio[i] / max(1e-9, np.linalg.norm(ratio[i]))).astype(np.float32) for i in rows]
    share = {s: max(1, int((y == s).sum())) for s in (-1, 1)}
    upper = np.array([cost * len(y) / (2 * share[int(s)]) for s in y])
    w, b, dual = np.zeros(len(ratio)), 0.0, np.zeros(len(y))
    for _ in range(epochs):
        worst = 0.0
        for i in rng.permutation(len(y)):
            idx, v = rows[i], values[i]
            slope = y[i] * (w[idx] @ v + b) - 1
            new = min(max(dual[i] - slope / 2.0, 0.0), upper[i])
            if (step := (new - dual[i]) * y[i]) != 0:
                w[idx] += step * v
                b += step
                dual[i] = new
                worst = max(worst, abs(step))
        if worst < 1e-4 * cost:
            break
    return w, b


def logistic_curve(margins: np.ndarray, y: np.ndarray, rounds: int = 100, ridge: float = 1e-2) -> tuple[float, float]:
    """Slope and offset of a probability over margins: damped Newton steps on smoothed targets, over scaled margins."""
    good, bad = (y > 0).sum(), (y < 0).sum()
    t = np.where(y > 0, (good + 1) / (good + 2), 1 / (bad + 2))
    mid, wide = float(margins.mean()), float(margins.std()) or 1.0
    x = np.stack([(margins - mid) / wide, np.ones(len(margins))], 1)

    def loss(c: np.ndarray) -> float:
        u = x @ c
        return float((np.logaddexp(0, u) - t * u).sum() + ridge * c @ c / 2)

    c = np.array([0.0, np.log((good + 1) / (bad + 1))])
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(x @ c, -35, 35)))
        g = x.T @ (p - t) + ridge * c
        h = (x * (p * (1 - p))[:, None]).T @ x + ridge * np.eye(2)
        step, now, size = np.linalg.solve(h, g), loss(c), 1.0
        while size > 1e-6 and loss(c - size * step) > now:
            size /= 2
        c = c - size * step
        if np.abs(size * step).max() < 1e-8:
            break
    return float(c[0] / wide), float(c[1] - c[0] * mid / wide)


def fit(rows: list[np.ndarray], labels: np.ndarray, owners: np.ndarray, bits: int = BITS, folds: int = 3) -> dict:
    """The folded model: table (weight times ratio), ratio, bias, curve. Rows of one owner share a fold."""
    y = np.where(labels > 0, 1, -1)
    if len(set(y.tolist())) < 2:
        return {"table": np.zeros(1 << bits, np.float32), "ratio": np.zeros(1 << bits, np.float32), "bias": 0.0, "curve": (0.0, 0.0)}

    def model(pick: np.ndarray) -> tuple[np.ndarray, np.ndarray, float]:
        some = [rows[i] for i in pick]
        ratio = count_ratio(some, y[pick], 1 << bits)
        w, b = dual_descent(some, y[pick], ratio)
        return w, ratio, b

    margins = np.zeros(len(y))
    order, fold = np.arange(len(y)), np.unique(owners, return_inverse=True)[1] % folds
    for k in range(folds):
        train = order[fold != k]
        if len(set(y[train].tolist())) < 2:
            continue
        w, ratio, b = model(train)
        for i in order[fold == k]:
            margins[i] = _margin(rows[i], w * ratio, ratio, b)
    curve = logistic_curve(margins, y)
    w, ratio, b = model(order)
    return {"table": (w * ratio).astype(np.float32), "ratio": ratio.astype(np.float32), "bias": float(b), "curve": curve}


def _margin(idx: np.ndarray, table: np.ndarray, ratio: np.ndarray, bias: float) -> float:
    return float(table[idx].sum() / max(1e-9, np.linalg.norm(ratio[idx])) + bias) if len(idx) else bias


def _indicators(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    for batch in batches:
        rows = [(k, y, gram_indices(p).astype("<u2").tobytes()) for k, y, t in zip(batch["key"], batch["label"], batch["text"], strict=True) for p in pieces_of(k, t or "")]
        yield pd.DataFrame(rows, columns=["key", "label", "grams"])


def _scorer(model: dict):
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        a, b = model["curve"]
        for batch in batches:
            margins = np.array([_margin(gram_indices(t or ""), model["table"], model["ratio"], model["bias"]) for t in batch["text"]])
            yield pd.DataFrame({"key": batch["key"], "no_id": batch["no_id"], "score": 1 / (1 + np.exp(-np.clip(a * margins + b, -35, 35)))})

    return run


def training_sample(docs: DataFrame, labels: DataFrame, label_col: str, allowed: Column, per_class: int, id_col: str, text_col: str) -> DataFrame:
    """At most per_class labelled texts of each class, those of the smallest id hash."""
    known = labels.select(F.col(id_col).cast("long").alias("key"), F.col(label_col).cast("int").alias("label")).where(F.col("label").isNotNull() & F.col("key").isNotNull() & allowed)
    known = known.groupBy("key").agg(F.max("label").alias("label"))
    order = [F.xxhash64("key"), F.col("key")]
    picked = known.where("label = 1").orderBy(*order).limit(per_class).unionByName(known.where("label = 0").orderBy(*order).limit(per_class))
    found = docs.select(F.col(id_col).cast("long").alias("key"), F.col(text_col).alias("text")).join(F.broadcast(picked), "key")
    return found.groupBy("key", "label").agg(F.min("text").alias("text"))  # one text of an id that repeats


def train_quality(docs: DataFrame, labels: DataFrame, allowed: Column, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality", per_class: int = 2_000) -> dict:
    """The model, from labelled documents; allowed: condition on `key` for rows to learn from."""
    modest_batches(docs.sparkSession)
    sample = training_sample(docs, labels, label_col, allowed, per_class, id_col, text_col)
    grams = sample.mapInPandas(_indicators, "key long, label int, grams binary")
    rows = sorted(((r["key"], r["label"], bytes(r["grams"])) for r in grams.toLocalIterator(prefetchPartitions=True)), key=lambda r: r[0])
    return fit([np.frombuffer(r[2], "<u2").astype(np.int32) for r in rows], np.array([r[1] for r in rows], int), np.array([r[0] for r in rows], np.int64))


def apply_quality(docs: DataFrame, model: dict, id_col: str = "doc_id", text_col: str = "text", threshold: float = 0.7) -> DataFrame:
    """One row per document: id, score, predicted."""
    modest_batches(docs.sparkSession)
    scored = docs.select(*whole_id(id_col), F.col(text_col).alias("text")).mapInPandas(_scorer(model), "key long, no_id boolean, score double")
    return with_id(scored, id_col).select(id_col, "score", (F.col("score") >= threshold).cast("int").alias("predicted"))


def score_quality(docs: DataFrame, labels: DataFrame, allowed: Column, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality", per_class: int = 2_000, threshold: float = 0.7) -> DataFrame:
    """One row per document: id, score, predicted. allowed: condition on `key` for rows to learn from."""
    return apply_quality(docs, train_quality(docs, labels, allowed, id_col, text_col, label_col, per_class), id_col, text_col, threshold)
