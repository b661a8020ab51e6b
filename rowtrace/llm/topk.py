"""Exact top-k search by inner product over a pivot-distance index (operator 8).

Vectors are lifted by one coordinate to equal length, so that the largest inner product is the nearest
neighbour. Each is keyed by its nearest pivot and the distance to it; rows sorted by that key are packed into
segments of bounded size, each an annulus of one pivot. Pivots grow with the root of the rows. A block of queries first searches the annuli next to
its own distance and takes its k-th best score, and that row's id among ties, as bound; the search then expands to those annuli alone that
the triangle inequality leaves possible. Scores are exact integers.

Pivots are fitted on a bounded sample (`sample_rows`); every row is indexed.

How much the bounds leave out depends on the vectors: `search` reports it. Independent directions of one length leave out
next to nothing, whatever the index; clusters and copies leave out most.

Defined cases: rows that repeat an id are each a candidate, and a query's own id is none; vectors that are null, empty or hold null or non-finite components take no part; vectors of
unequal length are padded with zeros; ties go to the smaller id; with fewer than k candidates all are
returned; null ids take no part; an empty table gives an empty result; further columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from typing import NamedTuple

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import materialise, spread

SEGMENT_ROWS = 2_048
#: Rows of a query's own cell, nearest annuli first, that give its first bound.
SEED_ROWS = 2_048
QUERY_ROWS = 256
#: Integers up to this keep sums of products exact in doubles.
EXACT = 1 << 53


def usable(vector: Column) -> Column:
    bad = F.exists(vector, lambda x: x.isNull() | F.isnan(x) | (F.abs(x.cast("double")) == float("inf")))
    return vector.isNotNull() & (F.size(vector) > 0) & ~F.coalesce(bad, F.lit(True))


def as_integers(vector: Column, scale: int = 64) -> Column:
    return F.transform(vector, lambda x: F.floor(F.lit(scale) * x.cast("double")).cast("double"))


def _matrix(column, width: int) -> np.ndarray:
    out = np.zeros((len(column), width))
    for i, v in enumerate(column):
        out[i, : len(v)] = v
    return out


def fit_pivots(sample: np.ndarray, n: int, rounds: int = 8, seed: int = 5) -> np.ndarray:
    """Centres of a few rounds of k-means, started from far-apart sample rows."""
    if len(sample) <= 1:
        return sample if len(sample) else np.zeros((1, sample.shape[1]))
    rng = np.random.default_rng(seed)
    picked = [int(rng.integers(len(sample)))]
    far = ((sample - sample[picked[0]]) ** 2).sum(1)
    while len(picked) < min(n, len(sample)) and far.max() > 0:
        picked.append(int(far.argmax()))
        far = np.minimum(far, ((sample - sample[picked[-1]]) ** 2).sum(1))
    centres = sample[picked].copy()
    for _ in range(rounds):
        near = distances(sample, centres).argmin(1)
        for j in range(len(centres)):
            if (own := sample[near == j]).size:
                centres[j] = own.mean(0)
    return centres


def distances(x: np.ndarray, centres: np.ndarray) -> np.ndarray:
    d = (x**2).sum(1)[:, None] + (centres**2).sum(1)[None, :] - 2 * (x @ centres.T)
    return np.sqrt(np.maximum(d, 0))


def exact_scores(q: np.ndarray, x: np.ndarray) -> np.ndarray:
    """Integer inner products; in doubles while these hold them exactly."""
    if not q.size or not x.size:
        return np.zeros((len(q), len(x)), np.int64)
    if np.abs(q).max() * np.abs(x).max() * q.shape[1] < EXACT:
        return (q @ x.T).astype(np.int64)
    wide = np.array([[int(v) for v in r] for r in q], dtype=object) @ np.array([[int(v) for v in r] for r in x], dtype=object).T
    return np.clip(wide, -(1 << 63), (1 << 63) - 1).astype(np.int64)


def _key(pivots: np.ndarray, width: int, top: float):
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            x = _matrix(batch["v"], width)
            lifted = np.hstack([x, np.sqrt(np.maximum(top - (x**2).sum(1), 0))[:, None]])
            d = distances(lifted, pivots)
            cell = d.argmin(1) if len(x) else np.zeros(0, int)
            yield pd.DataFrame({"id": batch["id"], "v": batch["v"], "cell": cell.astype("int32"), "dist": d[np.arange(len(x)), cell]})

    return run


def _packer(width: int, most: int):
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        held: list[pd.DataFrame] = []

        def pack(rows: pd.DataFrame) -> dict:
            return {"cell": int(rows["cell"].iloc[0]), "lo": float(rows["dist"].min()), "hi": float(rows["dist"].max()), "first": int(rows["id"].iloc[0]), "ids": rows["id"].to_numpy("<i8").tobytes(), "data": _matrix(rows["v"], width).astype("<f8").tobytes()}

        for batch in batches:
            out = []
            for _, part in batch.groupby((batch["cell"] != batch["cell"].shift()).cumsum(), sort=False):
                if held and held[0]["cell"].iloc[0] != part["cell"].iloc[0]:
                    out.append(pack(pd.concat(held)))
                    held = []
                held.append(part)
                rows = pd.concat(held)
                while len(rows) >= most:
                    out.append(pack(rows.iloc[:most]))
                    rows = rows.iloc[most:]
                held = [rows] if len(rows) else []
            if out:
                yield pd.DataFrame(out)
        if held:
            yield pd.DataFrame([pack(pd.concat(held))])

    return run


def _packed_blocks(width: int):
    """Rows of (turn, ids, vectors) with the vectors as one binary matrix."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            yield pd.DataFrame({"turn": batch["turn"], "block_ids": batch["block_ids"], "block": [_matrix(v, width).astype("<f8").tobytes() for v in batch["block"]]})

    return run


def _search(width: int, k: int):
    """Rows: queries of a block (their ids and bounds) and the block's vectors beside one segment; out: candidates that reach the bound."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            for r in batch.itertuples():
                at = {key: i for i, key in enumerate(r.block_ids)}
                keys, bound, last = np.asarray(r.qid, np.int64), np.asarray(r.bound, np.int64)[:, None], np.asarray(r.last, np.int64)[:, None]
                q = np.frombuffer(r.block, "<f8").reshape(-1, width)[[at[key] for key in keys]]
                ids = np.frombuffer(r.ids, "<i8")
                x = np.frombuffer(r.data, "<f8").reshape(len(ids), width)
                scores = exact_scores(q, x)
                good = ((scores > bound) | (scores == bound) & (ids <= last)) & (ids != keys[:, None])
                for i in np.flatnonzero(good.sum(1) > k):
                    pick = np.flatnonzero(good[i])
                    good[i] = False
                    good[i, pick[np.lexsort((ids[pick], -scores[i, pick]))[:k]]] = True
                rows, cols = np.nonzero(good)
                if len(rows):
                    yield pd.DataFrame({"query_id": keys[rows], "vec_id": ids[cols], "score": scores[rows, cols]})

    return run


#: Fewer and more pivots than these are not taken; between them the root of the rows decides.
PIVOTS = (16, 1_024)


class Search(NamedTuple):
    """What top_k finds, and what it looked at: per query the annuli and rows that the bounds left, of how many."""

    found: DataFrame
    looked: DataFrame


def top_k(vectors: DataFrame, is_query: Column, k: int = 20, id_col: str = "vec_id", vector_col: str = "embedding", n_pivots: int | None = None, sample_rows: int = 4_096) -> DataFrame:
    """query id, rank, id, score for every row where is_query holds (a condition on `id`), over all other rows."""
    return search(vectors, is_query, k, id_col, vector_col, n_pivots, sample_rows).found


def search(vectors: DataFrame, is_query: Column, k: int = 20, id_col: str = "vec_id", vector_col: str = "embedding", n_pivots: int | None = None, sample_rows: int = 4_096) -> Search:
    """top_k with an account of the search. n_pivots: by default the root of the rows, within PIVOTS; then annuli are as
    many as pivots, and each of as many rows, so a query's bounds and one annulus both cost the root."""
    kept = vectors.where(usable(F.col(vector_col))).select(F.col(id_col).cast("long").alias("id"), as_integers(F.col(vector_col)).alias("v")).where("id is not null")
    rows = materialise(kept, "vectors")
    norm = F.aggregate("v", F.lit(0.0), lambda a, x: a + x * x)
    facts = rows.agg(F.max(F.size("v")).alias("width"), F.max(norm).alias("top"), F.count(F.lit(1)).alias("n")).first()
    spark = rows.sparkSession
    if not facts["n"]:
        return Search(spark.createDataFrame([], f"query_id long, rank int, {id_col} long, score long"), spark.createDataFrame([], "query_id long, annuli long, rows long, share double"))
    width, top = facts["width"], float(facts["top"])
    n_pivots = n_pivots or min(PIVOTS[1], max(PIVOTS[0], round(facts["n"] ** 0.5)))
    picked = _matrix([r["v"] for r in rows.orderBy(F.xxhash64("id"), "id").limit(sample_rows).collect()], width)
    pivots = fit_pivots(np.hstack([picked, np.sqrt(np.maximum(top - (picked**2).sum(1), 0))[:, None]]), n_pivots)
    keyed = rows.mapInPandas(_key(pivots, width, top), "id long, v array<double>, cell int, dist double")
    per_segment = min(SEGMENT_ROWS, max(1, -(-facts["n"] // len(pivots))))
    packed = keyed.repartitionByRange("cell", "dist", "id").sortWithinPartitions("cell", "dist", "id").mapInPandas(_packer(width, per_segment), "cell int, lo double, hi double, first long, ids binary, data binary")
    segments = materialise(packed.withColumn("segment", F.monotonically_increasing_id()), "segments")
    spans = segments.select("segment", "cell", "lo", "hi", "first", F.expr("cast(octet_length(ids) / 8 as int)").alias("rows"))
    reach = F.pandas_udf(lambda v: pd.Series(list(distances(np.hstack([_matrix(v, width), np.zeros((len(v), 1))]), pivots))), "array<double>")
    asked = rows.where(is_query).select(F.col("id").alias("qid"), F.col("v").alias("qv"), reach("v").alias("far"), norm.alias("qq"))
    asked = materialise(asked, "queries")
    turns = max(1, -(-asked.count() // QUERY_ROWS))
    asked = asked.withColumn("turn", spread(F.col("qid"), turns))
    near = asked.select("qid", "turn", F.posexplode("far").alias("cell", "d"))
    gap = F.greatest(F.lit(0.0), F.col("lo") - F.col("d"), F.col("d") - F.col("hi"))
    own = asked.select("qid", "turn", F.expr("array_position(far, array_min(far)) - 1").cast("int").alias("cell"), F.array_min("far").alias("d"))
    # Of annuli equally near, those of smaller ids first: rows at one distance lie in the order of their ids, so among many copies the seeds hold the first.
    near_by = own.join(spans, "cell").groupBy("qid", "turn").agg(F.array_sort(F.collect_list(F.struct(gap.alias("gap"), "lo", "first", "segment", "rows"))).alias("by_gap"))
    enough = F.expr(f"filter(by_gap, (s, i) -> aggregate(slice(by_gap, 1, i), 0, (n, x) -> n + x.rows) < {SEED_ROWS})")
    first = near_by.select("qid", "turn", F.explode(enough).alias("m")).select("qid", "turn", F.col("m.segment").alias("segment")).withColumns({"bound": F.lit(-(1 << 62)), "last": F.lit((1 << 63) - 1)})
    seeds = materialise(_scored(first, asked, segments, width, k), "first-scores")
    order = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    bound = seeds.withColumn("r", F.row_number().over(order)).where(F.col("r") == k).select(F.col("query_id").alias("qid"), F.col("score").alias("bound"), F.col("vec_id").alias("last"))
    radius = F.sqrt(F.greatest(F.lit(0.0), F.col("qq") + top - 2.0 * F.col("bound"))) + 1e-4 * (1 + top**0.5)
    limits = materialise(asked.select("qid", "qq").join(bound, "qid", "left").select("qid", F.coalesce("bound", F.lit(-(1 << 62))).alias("bound"), F.coalesce("last", F.lit((1 << 63) - 1)).alias("last"), F.when(F.col("bound").isNull(), F.lit(float("inf"))).otherwise(radius).alias("radius")), "bounds")
    possible = near.join(limits, "qid").join(spans, "cell").where((F.col("hi") >= F.col("d") - F.col("radius")) & (F.col("lo") <= F.col("d") + F.col("radius")))
    # What the seeds found stands; their annuli are not searched again.
    rest = possible.join(first.select("qid", "segment"), ["qid", "segment"], "left_anti")
    found = seeds.unionByName(_scored(rest.select("qid", "turn", "segment", "bound", "last"), asked, segments, width, k))
    found = found.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("query_id", "rank", F.col("vec_id").alias(id_col), "score")
    both = rest.select("qid", "segment", "rows").unionByName(first.join(spans.select("segment", "rows"), "segment").select("qid", "segment", "rows"))
    looked = both.groupBy(F.col("qid").alias("query_id")).agg(F.count(F.lit(1)).alias("annuli"), F.sum("rows").alias("rows")).withColumn("share", F.col("rows") / F.lit(float(facts["n"])))
    return Search(found, looked)


def _scored(wanted: DataFrame, asked: DataFrame, segments: DataFrame, width: int, k: int) -> DataFrame:
    """Candidates of wanted (qid, turn, segment, bound, last), searched a block of queries by a segment at a time.

    Blocks' vectors are packed once, so a pair of block and segment carries numbers of queries, not their vectors."""
    packed = asked.groupBy("turn").agg(F.array_sort(F.collect_list(F.struct("qid", "qv"))).alias("q"))
    packed = packed.select("turn", F.col("q.qid").alias("block_ids"), F.col("q.qv").alias("block"))
    packed = packed.mapInPandas(_packed_blocks(width), "turn long, block_ids array<long>, block binary")
    pairs = wanted.groupBy("segment", "turn").agg(F.collect_list(F.struct("qid", "bound", "last")).alias("w"))
    beside = pairs.join(segments.select("segment", "ids", "data"), "segment").join(packed, "turn")
    beside = beside.select(F.col("w.qid").alias("qid"), F.col("w.bound").alias("bound"), F.col("w.last").alias("last"), "block_ids", "block", "ids", "data")
    return beside.mapInPandas(_search(width, k), "query_id long, vec_id long, score long")
