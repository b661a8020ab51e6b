"""Near-duplicate groups by MinHash signatures and bands (operator 7).

Texts become sets of hashed word shingles. Each set gets minima under many universal hash functions; bands
of these give bucket keys, one bit of each a sketch. Texts with equal sets are one class. Links between
classes are found in two passes, neither of which emits all pairs of a bucket: every class is first compared
with the best of its buckets' smallest members; then, in buckets that still hold several components, the
members outside the largest component are compared with the other components' members, behind the sketch. In
large buckets an exact bound stands before that too: all sets are held as differences to one of them, and two sets
share at most what neither lacks of it and what both add.
Every link is confirmed on the full sets. Components come from alternating stars.

With 36 bands of 5 a pair at the similarity limit shares no bucket once in 1.6 million.

Defined cases: null and empty texts have no shingles and link to nothing; a text of fewer words than a
shingle is one shingle; null ids take no part in links; rows that repeat an id count as one document, each
reported; an empty table gives an empty result; further columns are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import broadcast_if_small, materialise, modest_batches, release
from .components import components

BANDS, ROWS = 36, 5
HASHES = BANDS * ROWS
#: Bits in which the sketches of a linked pair must agree: five deviations below what similarity 0.8 gives, missed once in 3.5 million.
SKETCH_SLACK = 5.0
#: Open buckets of this many members are compared by their differences to one set.
LARGE = 64
_CACHE = 400_000
_SLICE = 2_048
_M1, _M2, _STEP = np.uint64(0xFF51AFD7ED558CCD), np.uint64(0xC4CEB9FE1A85EC53), np.uint64(0x9E3779B97F4A7C15)


def _scramble(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(33))) * _M1
    x = (x ^ (x >> np.uint64(33))) * _M2
    return x ^ (x >> np.uint64(33))


class Shingler:
    """Sorted distinct 64-bit hashes of a text's word shingles. Words: runs without ASCII blanks, A-Z lower-cased."""

    def __init__(self, words: int):
        self.words, self.cache = words, {}

    def __call__(self, text: bytes | None) -> np.ndarray:
        import xxhash

        words = text.lower().split() if text else []
        if not words:
            return np.empty(0, np.uint64)
        cache, out = self.cache, []
        for w in words:
            h = cache.get(w)
            if h is None:
                h = xxhash.xxh3_64_intdigest(w)
                if len(cache) < _CACHE:
                    cache[w] = h
            out.append(h)
        h = np.array(out, np.uint64)
        k = min(self.words, len(h))
        acc = np.full(len(h) - k + 1, k, np.uint64)
        for i in range(k):
            acc = _scramble(acc * _STEP + h[i : len(h) - k + 1 + i])
        return np.unique(acc)


def hash_functions() -> tuple[np.ndarray, np.ndarray]:
    rng = np.random.default_rng(20_240_229)
    return rng.integers(0, 1 << 32, (HASHES, 1), np.uint32) | np.uint32(1), rng.integers(0, 1 << 32, (HASHES, 1), np.uint32)


def minima(shingles: np.ndarray, functions: tuple[np.ndarray, np.ndarray]) -> np.ndarray:
    """The least value of each hash function over the set, in slices of bounded size."""
    a, b = functions
    x = (shingles >> np.uint64(32)).astype(np.uint32)
    least = None
    for i in range(0, len(x), _SLICE):
        y = a * x[None, i : i + _SLICE]
        y += b
        m = y.min(axis=1)
        least = m if least is None else np.minimum(least, m)
    return least


def band_keys(least: np.ndarray) -> np.ndarray:
    grid = least.reshape(BANDS, ROWS).astype(np.uint64)
    acc = np.arange(1, BANDS + 1, dtype=np.uint64)
    for i in range(ROWS):
        acc = _scramble(acc * _STEP + grid[:, i])
    return acc.view(np.int64)


def sketch(least: np.ndarray) -> np.ndarray:
    bits = np.zeros(192, np.uint8)
    bits[:HASHES] = (_scramble(least.astype(np.uint64) + np.arange(HASHES, dtype=np.uint64) * _STEP) & np.uint64(1)).astype(np.uint8)
    return np.packbits(bits).view(">i8").astype(np.int64)


SIGNATURE = "id long, n long, d1 long, d2 long, bands array<long>, s1 long, s2 long, s3 long"


def _texts(batch: pa.RecordBatch) -> list:
    return batch.column(1).cast(pa.large_binary()).to_pylist() if not pa.types.is_binary(batch.column(1).type) else batch.column(1).to_pylist()


def _signatures(words: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shingle, functions = Shingler(words), hash_functions()
        for batch in batches:
            rows = []
            for text in _texts(batch):
                s = shingle(text)
                if not len(s):
                    rows.append((0, 0, 0, None, 0, 0, 0))
                    continue
                d = np.frombuffer(hashlib.sha256(s.tobytes()).digest()[:16], ">i8")
                least = minima(s, functions)
                bits = sketch(least)
                rows.append((len(s), int(d[0]), int(d[1]), band_keys(least), int(bits[0]), int(bits[1]), int(bits[2])))
            cols = list(zip(*rows, strict=True)) or [[]] * 7
            kinds = [pa.int64()] * 3 + [pa.list_(pa.int64())] + [pa.int64()] * 3
            yield pa.RecordBatch.from_arrays([batch.column(0).cast(pa.int64()), *[pa.array(list(c), k) for c, k in zip(cols, kinds, strict=True)]], names=["id", "n", "d1", "d2", "bands", "s1", "s2", "s3"])

    return run


def _sets(words: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shingle = Shingler(words)
        for batch in batches:
            for at in range(0, batch.num_rows, 64):
                part = batch.slice(at, 64)
                found = [shingle(text) for text in _texts(part)]
                ends = np.cumsum([0, *map(len, found)], dtype=np.int32)
                values = np.concatenate(found).view(np.int64) if found else np.empty(0, np.int64)
                yield pa.RecordBatch.from_arrays([part.column(0).cast(pa.int64()), pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(values, pa.int64()))], names=["id", "shingles"])

    return run


def _agree(a: str, b: str, least: float):
    """Sketch agreement and size ratio that any linked pair passes (up to five deviations)."""
    differ = sum((F.bit_count(F.col(f"{a}.s{i}").bitwiseXOR(F.col(f"{b}.s{i}"))) for i in (1, 2, 3)), F.lit(0))
    most = HASHES * (1 - least) / 2 + SKETCH_SLACK * (HASHES * (1 - least) / 2 * (1 + least) / 2) ** 0.5
    small, large = F.least(f"{a}.n", f"{b}.n"), F.greatest(f"{a}.n", f"{b}.n")
    return (differ <= int(most)) & (100 * small >= int(round(100 * least)) * large), differ


def confirmed(pairs: DataFrame, sets: DataFrame, least: float) -> DataFrame:
    """The pairs (u, v) whose full sets reach the similarity, by integer arithmetic."""
    u = pairs.join(sets.select(F.col("id").alias("u"), F.col("shingles").alias("_a")), "u")
    both = u.join(sets.select(F.col("id").alias("v"), F.col("shingles").alias("_b")), "v")
    common = F.size(F.array_intersect("_a", "_b"))
    sized = both.withColumns({"_i": common, "_n": F.size("_a") + F.size("_b")})
    return sized.where(100 * F.col("_i") >= int(round(100 * least)) * (F.col("_n") - F.col("_i"))).select("u", "v")


def _bitmap(values, word: int):
    """64 of the 192 bits that mark the values' hashes."""
    at = lambda h: F.pmod(h, F.lit(192))
    mine = F.filter(values, lambda h: F.floor(at(h) / 64) == word)
    return F.aggregate(mine, F.lit(0).cast("long"), lambda a, h: a.bitwiseOR(F.call_function("shiftleft", F.lit(1).cast("long"), F.pmod(h, F.lit(64)).cast("int"))))


def _deltas(cells: DataFrame, sets: DataFrame) -> DataFrame:
    """(id, main): what the set lacks of, and has beside, the set of its buckets' main component's first member, as bitmaps."""
    own = cells.join(sets.select("id", F.col("shingles").alias("_x")), "id").join(sets.select(F.col("id").alias("main"), F.col("shingles").alias("_p")), "main")
    delta = own.select("id", "main", F.size("_p").alias("pn"), F.array_except("_p", "_x").alias("lacks"), F.array_except("_x", "_p").alias("adds"))
    out = ["id", "main", "pn"]
    for name in ("lacks", "adds"):
        out += [F.size(name).alias(f"{name}_n"), *[_bitmap(F.col(name), w).alias(f"{name}_{w}") for w in range(3)]]
    marked = materialise(delta.select(*out), "deltas")
    for name in ("lacks", "adds"):
        marked = marked.withColumn(f"{name}_over", F.col(f"{name}_n") - sum((F.bit_count(f"{name}_{w}") for w in range(3)), F.lit(0)))
    return marked


def _most_common(a: str, b: str):
    """An upper bound of two sets' intersection from their differences to one third set: it lacks what either lacks.

    Differences in common are at most the common bits and what shares a bit within the smaller of both."""
    both = {}
    for name in ("lacks", "adds"):
        bits = sum((F.bit_count(F.col(f"{a}.{name}_{w}").bitwiseAND(F.col(f"{b}.{name}_{w}"))) for w in range(3)), F.lit(0))
        both[name] = F.least(F.col(f"{a}.{name}_n"), F.col(f"{b}.{name}_n"), bits + F.least(f"{a}.{name}_over", f"{b}.{name}_over"))
    return F.col(f"{a}.pn") - F.col(f"{a}.lacks_n") - F.col(f"{b}.lacks_n") + both["lacks"] + both["adds"]


def _across(cells: DataFrame, least: float, bound) -> DataFrame:
    """Pairs of different components in one bucket, at least one outside its main component, that may be links.

    With a bound, a pair comes from the first of its common buckets alone."""
    fits, _ = _agree("x", "y", least)
    condition = (F.col("x.band") == F.col("y.band")) & (F.col("x.component") != F.col("y.component")) & ((F.col("y.component") == F.col("y.main")) | (F.col("x.id") < F.col("y.id"))) & fits
    if bound is not None:
        most = bound("x", "y")
        first = F.element_at(F.array_intersect("x.bands", "y.bands"), 1) == F.col("x.band")
        condition = condition & (100 * most >= int(round(100 * least)) * (F.col("x.n") + F.col("y.n") - most)) & first
    rest = cells.where("component <> main")
    return rest.alias("x").join(cells.alias("y"), condition).select(F.col("x.id").alias("u"), F.col("y.id").alias("v"), F.col("x.component").alias("cu"), F.col("y.component").alias("cv"))


def near_duplicates(docs: DataFrame, words: int = 5, least: float = 0.8, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per input row: id, n_shingles, component_id, kept, class_id."""
    modest_batches(docs.sparkSession)
    texts = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text"))
    marks = materialise(texts.mapInArrow(_signatures(words), SIGNATURE), "signatures")
    keyed = marks.where("n > 0 and id is not null")
    classes = materialise(keyed.groupBy("d1", "d2").agg(F.min("id").alias("class_id")), "classes")
    reps = materialise(keyed.join(classes.select(F.col("class_id").alias("id")), "id", "left_semi").dropDuplicates(["id"]), "representatives")
    cells = reps.select("id", F.explode("bands").alias("band"))
    heads = materialise(cells.groupBy("band").agg(F.min("id").alias("head"), F.count(F.lit(1)).alias("size")).where("size > 1"), "buckets")
    members = materialise(cells.join(broadcast_if_small(heads.select("band", "head")), "band"), "bucket-members")
    slim = materialise(reps.select("id", "n", "s1", "s2", "s3"), "sketches")
    sizes = materialise(marks.select("id", "n", "d1", "d2"), "set-sizes")
    release(marks)
    release(reps)
    tries = members.where("id <> head").select("id", "head").distinct()
    tries = tries.join(slim.alias("a"), "id").join(slim.withColumnRenamed("id", "head").alias("b"), "head")
    fits, differ = _agree("a", "b", least)
    best = materialise(tries.where(fits).groupBy("id").agg(F.min(F.struct(differ.alias("d"), F.col("head"))).alias("m")).select(F.col("id").alias("v"), F.col("m.head").alias("u")), "first-pairs")
    wanted = materialise(members.select("id").distinct(), "wanted")
    sets = materialise(texts.join(broadcast_if_small(wanted), "id", "left_semi").mapInArrow(_sets(words), "id long, shingles array<long>"), "sets")
    first = components(confirmed(best, sets, least))
    named = materialise(members.join(first, members["id"] == first["node"], "left").select("band", "id", F.coalesce("component", "id").alias("component")), "named-members")
    shares = named.groupBy("band", "component").agg(F.count(F.lit(1)).alias("k"))
    mixed = materialise(shares.groupBy("band").agg(F.count(F.lit(1)).alias("parts"), F.sum("k").alias("size"), F.max(F.struct("k", "component")).alias("m")).where("parts > 1").select("band", "size", F.col("m.component").alias("main")), "mixed-buckets")
    open_cells = materialise(named.join(broadcast_if_small(mixed), "band").join(slim, "id"), "open-members")
    few, many = open_cells.where(F.col("size") < LARGE), open_cells.where(F.col("size") >= LARGE)
    common = members.join(broadcast_if_small(many.select("id").distinct()), "id", "left_semi").groupBy("id").agg(F.array_sort(F.collect_list("band")).alias("bands"))
    far = many.join(_deltas(many.select("id", "main").distinct(), sets), ["id", "main"]).join(common, "id")
    far = materialise(far, "large-members")
    pairs = _across(few, least, None).unionByName(_across(far, least, _most_common))
    pairs = materialise(pairs.dropDuplicates(["u", "v"]), "second-pairs")
    links = confirmed(pairs.select("u", "v"), sets, least).join(pairs, ["u", "v"]).select(F.col("cu").alias("u"), F.col("cv").alias("v"))
    second = components(links)
    settled = first.join(second.select(F.col("node").alias("component"), F.col("component").alias("last")), "component", "left").select("node", F.coalesce("last", "component").alias("component"))
    lone = second.join(first, "node", "left_anti").select("node", "component")
    groups = materialise(settled.unionByName(lone), "groups")
    member = classes.join(groups, classes["class_id"] == groups["node"], "left").select("d1", "d2", "class_id", F.coalesce("component", "class_id").alias("component_id"))
    member = materialise(member, "class-groups")
    out = sizes.join(member, ["d1", "d2"], "left")
    linked = (F.col("n") > 0) & F.col("id").isNotNull()
    component = F.when(linked, F.col("component_id")).otherwise(F.col("id"))
    return out.select(F.col("id").alias(id_col), F.col("n").alias("n_shingles"), component.alias("component_id"), F.col("id").eqNullSafe(component).alias("kept"), F.when(linked, F.col("class_id")).otherwise(F.col("id")).alias("class_id"))
