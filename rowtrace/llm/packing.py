"""Packing token sequences by shortest-pack-first over the length histogram (operator 10).

Texts are tokenised once; a document's ids (closed by an end id) are cut into full pieces and one rest.
The histogram of piece lengths, at most `limit` counts, is packed on the driver: lengths are placed
longest first, each into the open pattern with the most room left that still fits it, updating the
pattern counts. Pieces find their pattern by rank among the pieces of their length; ranks are counted
in salted buckets, so no task holds all pieces of one length. Given a schedule (`order`), pieces are ranked
by it instead, the packs of all patterns are spread evenly over it, and sequences are numbered along it.

Defined cases: null or empty text is the end id alone; rows that repeat an id, or have none, are packed each; a text however
long is encoded whole and cut after; an empty table gives an empty result; further columns are ignored, whatever their names.
"""

from __future__ import annotations

import zlib
from bisect import insort
from collections.abc import Iterator
from functools import cache

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import materialise, modest_batches, salted_offsets, spread, whole_id, with_id

LIMIT = 2048
END_ID = 1
#: Texts of these characters only go to the rank tokeniser, which gives the same ids some five times faster.
PLAIN = r"[\t\n\r\x20-\x7e¡-ɏ]*"


class Encoder:
    """Ids of a text under the byte-level vocabulary: by its rank file where both give the same ids, else by the JSON file."""

    def __init__(self, vocabulary: str, ranks: str | None, pattern: str | None):
        import re

        self.vocabulary, self.full, self.fast = vocabulary, None, None
        self.plain = re.compile(PLAIN)
        if ranks:
            import base64

            import tiktoken

            with open(ranks, "rb") as lines:
                table = {base64.b64decode(a): int(b) for a, b in map(bytes.split, lines)}
            self.fast = tiktoken.Encoding("plain", pat_str=pattern, mergeable_ranks=table, special_tokens={})

    def __call__(self, text: str) -> list[int]:
        if self.fast is not None and "<|" not in text and self.plain.fullmatch(text):
            return self.fast.encode_ordinary(text)
        if self.full is None:
            from tokenizers import Tokenizer

            self.full = Tokenizer.from_file(self.vocabulary)
        return self.full.encode(text, add_special_tokens=False).ids


@cache
def encoder(vocabulary: str, ranks: str | None, pattern: str | None) -> Encoder:
    """One encoder per worker process, kept for its later tasks."""
    return Encoder(vocabulary, ranks, pattern)


def _pieces(vocabulary: str, ranks: str | None, pattern: str | None, limit: int, order: tuple[str, ...] = ()):
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        encode = encoder(vocabulary, ranks, pattern)
        for batch in batches:
            rows = []
            for key, no_id, text, *at in zip(batch["key"], batch["no_id"], batch["text"], *[batch[c] for c in order], strict=True):
                ids = np.array([*encode(text or ""), END_ID], dtype="<u4")
                raw, n = ids.tobytes(), len(ids)
                for start in range(0, n, limit):
                    end = min(n, start + limit)
                    rows.append((key, no_id, start, end - start, zlib.crc32(raw[4 * start : 4 * end]), n, *at))
            yield pd.DataFrame(rows, columns=["key", "no_id", "start", "length", "ids_crc32", "doc_tokens", *order])

    return run


def shortest_pack_first(histogram: dict[int, int], limit: int) -> list[tuple[tuple[int, ...], int]]:
    """(pattern, count): lengths placed longest first, each into the shortest open pack.

    State is pattern counts by fill, never single packs."""
    open_by_fill: dict[int, list[tuple[tuple[int, ...], int]]] = {}
    fills: list[int] = []
    done: list[tuple[tuple[int, ...], int]] = []

    def put(pattern: tuple[int, ...], fill: int, n: int) -> None:
        if fill == limit:
            done.append((pattern, n))
            return
        if fill not in open_by_fill:
            open_by_fill[fill] = []
            insort(fills, fill)
        open_by_fill[fill].append((pattern, n))

    for length in sorted((x for x in histogram if histogram[x] > 0), reverse=True):
        left = histogram[length]
        placed: list[tuple[tuple[int, ...], int, int]] = []
        while left and fills and fills[0] + length <= limit:
            fill = fills[0]
            pattern, n = open_by_fill[fill].pop()
            if not open_by_fill[fill]:
                del open_by_fill[fill]
                fills.pop(0)
            use = min(n, left)
            if n > use:
                put(pattern, fill, n - use)
            placed.append(((*pattern, length), fill + length, use))
            left -= use
        for pattern, fill, n in placed:
            put(pattern, fill, n)
        if left:
            put((length,), length, left)
    for fill in fills:
        done.extend(open_by_fill[fill])
    return done


def slots_of(patterns: list[tuple[tuple[int, ...], int]]) -> list[tuple[int, int, int, int, int]]:
    """(length, first rank, end rank, first sequence, offset) of every place in every pattern."""
    next_rank: dict[int, int] = {}
    sequence, rows = 0, []
    for pattern, n in patterns:
        offset = 0
        for length in pattern:
            rank = next_rank.get(length, 0)
            rows.append((length, rank, rank + n, sequence, offset))
            next_rank[length] = rank + n
            offset += length
        sequence += n
    return rows


#: Names of the schedule's columns while pieces are packed in order.
AT = ("_slot", "_place")
#: Packs of one pattern that one row of the patterns' table stands for, at most.
PACKS = 4_096


def _numbered(rows: DataFrame, keys: list[str], bucket: Column, order: list[str], name: str) -> DataFrame:
    """rows numbered from 0 per keys; bucket must not fall along order, so that each is numbered for itself."""
    rows = rows.withColumn("_bucket", bucket.cast("long"))
    lower = salted_offsets(rows, keys, "_bucket", F.count(F.lit(1)), "_lower")
    within = Window.partitionBy(*keys, "_bucket").orderBy(*order)
    return rows.withColumn("_local", F.row_number().over(within) - 1).join(lower, [*keys, "_bucket"]).withColumn(name, F.col("_lower") + F.col("_local")).drop("_bucket", "_lower", "_local")


def _in_order(pieces: DataFrame, histogram: dict[int, int], patterns: list[tuple[tuple[int, ...], int]], spread_by: float, n_order: int) -> DataFrame:
    """Pieces in packs along the schedule: the r-th piece of a length goes to the r-th place of that length.

    A pattern's packs are spread evenly from 0 to 1; packs are numbered, and places ranked, by that."""
    spark = pieces.sparkSession
    parts = F.broadcast(spark.createDataFrame([(x, max(1, int(n**0.5 / spread_by))) for x, n in histogram.items()] or [(0, 1)], "length long, _parts long"))
    total = sum(n for _, n in patterns)
    chunks = [(p, list(pattern), n, a, min(n, a + PACKS) - 1) for p, (pattern, n) in enumerate(patterns) for a in range(0, n, PACKS)]
    table = spark.createDataFrame(chunks or [(0, [0], 1, 0, 0)], "_pattern long, _lengths array<long>, _n long, _from long, _to long")
    packs = table.repartition(max(1, min(1_000, total // 10_000))).select("_pattern", "_lengths", "_n", F.explode(F.sequence("_from", "_to")).alias("_j"))
    packs = packs.withColumn("_along", (F.col("_j") + 0.5) / F.col("_n"))
    numbered = _numbered(packs.withColumn("_all", F.lit(0)), ["_all"], F.floor(F.col("_along") * max(1, int(total**0.5 / spread_by))), ["_along", "_pattern"], "sequence_id")
    numbered = materialise(numbered.select("sequence_id", "_along", "_lengths"), "packs")
    each = numbered.select("sequence_id", "_along", "_lengths", F.posexplode("_lengths").alias("_pos", "length"))
    offset = F.aggregate(F.slice("_lengths", 1, F.col("_pos")), F.lit(0).cast("long"), lambda a, x: a + x)
    places = each.select("sequence_id", "_along", "length", "_pos", offset.alias("offset")).join(parts, "length")
    places = _numbered(places, ["length"], F.floor(F.col("_along") * F.col("_parts")), ["_along", "sequence_id", "_pos"], "_rank").select("length", "_rank", "sequence_id", "offset")
    slots = (pieces.agg(F.max("_slot")).first()[0] or 0) + 1
    at = [*AT[:n_order], "id", "start"]
    ranked = _numbered(pieces.join(parts, "length"), ["length"], F.floor(F.col("_slot") * F.col("_parts") / slots), at, "_rank")
    return ranked.join(places, ["length", "_rank"]).select("id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset")


def pack_documents(
    docs: DataFrame,
    vocabulary: str,
    ranks: str | None = None,
    pattern: str | None = None,
    id_col: str = "doc_id",
    text_col: str = "text",
    limit: int = LIMIT,
    spread_by: float = 8.0,
    order: tuple[str, ...] = (),
) -> DataFrame:
    """One row per piece: id, start, length, ids_crc32, doc_tokens, sequence_id, offset.

    vocabulary: the tokeniser's JSON file; ranks and pattern: its rank file and split pattern, where at hand.
    A length of n pieces is ranked in sqrt(n) / spread_by buckets. order: the columns that hold a document's slot in a
    schedule and its place there (null counts as 0); the sequences then follow the schedule."""
    spark = docs.sparkSession
    modest_batches(spark)
    texts = docs.select(*whole_id(id_col), F.col(text_col).alias("text"), *[F.coalesce(F.col(c).cast("long"), F.lit(0)).alias(a) for a, c in zip(AT, order)])
    schema = "key long, no_id boolean, start long, length long, ids_crc32 long, doc_tokens long" + "".join(f", {a} long" for a, _ in zip(AT, order))
    cut = texts.mapInPandas(_pieces(vocabulary, ranks, pattern, limit, AT[: len(order)]), schema)
    pieces = materialise(with_id(cut, "id"), "pieces")
    histogram = {r["length"]: r["n"] for r in pieces.groupBy("length").agg(F.count(F.lit(1)).alias("n")).collect()}
    if order:
        return _in_order(pieces, histogram, shortest_pack_first(histogram, limit), spread_by, len(order)).withColumnRenamed("id", id_col)
    places = slots_of(shortest_pack_first(histogram, limit))
    table = F.broadcast(spark.createDataFrame(places or [(0, 0, 0, 0, 0)], "length long, _from long, _to long, _sequence long, offset long"))
    parts = [(x, max(1, int(n**0.5 / spread_by))) for x, n in histogram.items()] or [(0, 1)]
    buckets = F.broadcast(spark.createDataFrame(parts, "length long, _parts long"))
    salted = pieces.join(buckets, "length").withColumn("_bucket", spread(F.struct("id", "start"), F.col("_parts"))).drop("_parts")
    offsets = salted_offsets(salted, ["length"], "_bucket", F.count(F.lit(1)), "_lower")
    within = Window.partitionBy("length", "_bucket").orderBy("id", "start")
    ranked = salted.withColumn("_local", F.row_number().over(within) - 1).join(offsets, ["length", "_bucket"]).withColumn("_rank", F.col("_lower") + F.col("_local"))
    found = ranked.join(table, "length").where((F.col("_rank") >= F.col("_from")) & (F.col("_rank") < F.col("_to")))
    sequence = (F.col("_sequence") + F.col("_rank") - F.col("_from")).alias("sequence_id")
    return found.select(F.col("id").alias(id_col), "start", "length", "ids_crc32", "doc_tokens", sequence, "offset")
