"""Personal data: patterns, words that nobody could guess, and terms that reveal either by co-occurrence (operator 3).

Emails, IP addresses, card and phone numbers are found by fixed patterns. A word is a secret if its own information, under
a model of neighbouring characters over all documents, reaches `secret_bits`. Both are the protected entities, each by its
value and by its kind. How strongly a term reveals one is estimated over whole documents: the information that the term's
presence gives, log2 of P(term | entity) over P(term), against the entity's own, -log2 P(entity). A term that gives away
at least `share` of it is disclosing, if it stands with the entity in more documents than chance explains (a bound on the
Poisson tail below `alpha` over the number of pairs tried). It is marked wherever it stands, in any document. Copies prove nothing:
P(term | entity) is taken over the texts with the entity that share no band of least hashes with an earlier one, so that of
a group of copies, exact or near, about one counts. Marked spans are generalised: patterns and secrets to their kind, terms to their form (number or word).

Nothing is cut: counts cover all documents and whole texts, a term's documents are found by joining, and the terms
of a text go to Python with that text alone.

Defined cases: null text counts as empty and stays null when rewritten; empty texts have no spans; rows that repeat an id,
or have none, are each judged and rewritten by their own text; a word longer than any other is a word still; an empty table
gives an empty result; further columns are ignored, whatever their names.
"""

from __future__ import annotations

import hashlib
import math
import re
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import broadcast_if_small, materialise, modest_batches, whole_id, with_id
from .near_dedup import Shingler, hash_functions, minima

KINDS = ("email", "ip", "card", "phone")
#: Added after the kinds above: words of high information, and terms found by disclosure.
SECRET, TERM = "secret", "term"
ALL_KINDS = (*KINDS, SECRET, TERM)
_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_DOMAIN = re.compile(r"@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
_IP = re.compile(r"[0-9]+\.[0-9]+\.[0-9]+\.[0-9]+")
_CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
_RUN = re.compile(r"[0-9]+")
_WORD = re.compile(r"[^\W_]+")
#: Shorter words are no secrets, whatever they hold; longer ones are weighed.
_LONG = re.compile(r"[0-9A-Za-z]{16,}")
JAVA_WORD = r"[^\p{L}\p{N}]+"


def emails(text: str) -> Iterator[tuple[int, int]]:
    """Leftmost non-overlapping addresses: the run of local-part characters before an @, if a domain follows."""
    done = 0
    at = text.find("@")
    while at >= 0:
        start = at
        while start > done and text[start - 1] in _LOCAL:
            start -= 1
        domain = _DOMAIN.match(text, at) if start < at else None
        if domain:
            done = domain.end()
            yield start, done
        at = text.find("@", max(at + 1, done))


def _ips(text: str) -> Iterator[tuple[int, int]]:
    at = 0
    while run := _RUN.search(text, at):
        found = _IP.match(text, run.start()) if text.startswith(".", run.end()) else None
        at = found.end() if found else run.end()
        if found and all(len(p.lstrip("0")) <= 3 and int(p[-4:] if p.strip("0") else "0") <= 255 for p in found[0].split(".")):
            yield found.span()


def luhn(digits: str) -> bool:
    total = sum(int(d) for d in digits[-1::-2]) + sum(sum(divmod(2 * int(d), 10)) for d in digits[-2::-2])
    return total % 10 == 0


def _cards(text: str) -> Iterator[tuple[int, int]]:
    for m in _CARD.finditer(text):
        digits = m[0].replace(" ", "").replace("-", "")
        if 12 <= len(digits) <= 19 and luhn(digits):
            yield m.span()


def _phones(text: str) -> Iterator[tuple[int, int]]:
    at = text.find("+")
    while at >= 0:
        m = _PHONE.match(text, at)
        if m and 9 <= sum(c.isdigit() for c in m[0]) <= 15:
            yield m.span()
        at = text.find("+", m.end() if m else at + 1)


def base_spans(text: str) -> list[tuple[int, int, str]]:
    """(start, end, kind) by start, then kind as listed; code points, end exclusive."""
    found = [(a, b, "email") for a, b in emails(text)]
    if _RUN.search(text):
        found += [(a, b, "ip") for a, b in _ips(text)] + [(a, b, "card") for a, b in _cards(text)] + [(a, b, "phone") for a, b in _phones(text)]
    return sorted(found, key=lambda s: (s[0], KINDS.index(s[2]), s[1]))


def joined(spans: list[tuple[int, int, str]]) -> str:
    return ",".join(f"{k}:{a}:{b}" for a, b, k in spans)


# --- how surprising a word is ---------------------------------------------------------------------------------

#: Classes of characters: ASCII by itself, then lower case, upper case, all others.
CLASSES = 131


def _class_table() -> np.ndarray:
    table = np.full(0x250, 130, np.int64)
    table[:128] = np.arange(128)
    for c in range(128, 0x250):
        table[c] = 128 if chr(c).islower() else 129 if chr(c).isupper() else 130
    return table


_CLASS = _class_table()
_CHUNK = 1 << 20


def neighbours(text: str) -> np.ndarray:
    """Pairs of neighbouring characters' classes, counted; memory stays bounded however long the text is."""
    total = np.zeros(CLASSES * CLASSES, np.int64)
    for at in range(0, len(text), _CHUNK):
        points = np.frombuffer(text[at : at + _CHUNK + 1].encode("utf-32-le", "surrogatepass"), np.uint32)
        codes = np.where(points < len(_CLASS), _CLASS[np.minimum(points, len(_CLASS) - 1)], 130)
        total += np.bincount(codes[:-1] * CLASSES + codes[1:], minlength=CLASSES * CLASSES)
    return total


def _count_neighbours(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    total = np.zeros(CLASSES * CLASSES, np.int64)
    for batch in batches:
        for i in range(0, batch.num_rows, 64):
            total += neighbours("\n".join(t for t in batch.column(0).slice(i, 64).to_pylist() if t))
    pairs = np.flatnonzero(total)
    yield pa.RecordBatch.from_arrays([pa.array(pairs.astype(np.int32)), pa.array(total[pairs])], names=["pair", "n"])


def bits_of_pairs(counts: np.ndarray) -> np.ndarray:
    """Information of each class after each other, in bits, from smoothed counts."""
    grid = counts.reshape(CLASSES, CLASSES).astype(float) + 1
    return -np.log2(grid / grid.sum(1, keepdims=True))


def character_bits(texts: DataFrame) -> np.ndarray:
    """The model over all texts: at most CLASSES squared numbers come to the driver."""
    found = texts.select("text").mapInArrow(_count_neighbours, "pair int, n long").groupBy("pair").agg(F.sum("n").alias("n")).collect()
    counts = np.zeros(CLASSES * CLASSES, np.int64)
    for r in found:
        counts[r["pair"]] = r["n"]
    return bits_of_pairs(counts)


def information(word: str, bits: np.ndarray) -> float:
    """Bits of an ASCII word: its first character as one of its class, then each after the one before."""
    codes = np.frombuffer(word.encode("ascii"), np.uint8)
    return float(math.log2(62) + bits[codes[:-1], codes[1:]].sum())


def secret_spans(text: str, bits: np.ndarray, least: float, taken: list[tuple[int, int, str]]) -> list[tuple[int, int, str]]:
    """Words of at least `least` bits that lie in no pattern's span."""
    found = [m.span() for m in _LONG.finditer(text)]
    return [(a, b, SECRET) for a, b in found if information(text[a:b], bits) >= least and not any(x < b and a < y for x, y, _ in taken)]


# --- mentions and the words beside them -------------------------------------------------------------------------


def free_words(text: str, spans: list[tuple[int, int, str]]) -> list[tuple[int, int, str]]:
    """(start, end, lower-case word) of the words that no span touches, in order."""
    out, k, ends = [], 0, sorted(spans)
    reach = 0
    for m in _WORD.finditer(text):
        while k < len(ends) and ends[k][0] < m.end():
            reach = max(reach, ends[k][1])
            k += 1
        if reach <= m.start():
            out.append((m.start(), m.end(), m[0].lower()))
    return out


#: Bands of a text's least hashes of word pairs: texts that share one are taken for copies, exact or near.
BANDS, ROWS = 12, 4


def copy_bands(text: str, shingle: Shingler, functions: tuple[np.ndarray, np.ndarray]) -> list[int]:
    """Bucket keys of a text: near copies share some, unrelated texts none."""
    pairs = shingle(text.encode("utf-8", "surrogatepass"))
    if not len(pairs):
        return []
    least = minima(pairs, functions).reshape(BANDS, ROWS).astype(object)
    return [int.from_bytes(hashlib.blake2b(repr((i, *row)).encode(), digest_size=8).digest(), "big", signed=True) for i, row in enumerate(least.tolist())]


def band_functions() -> tuple[np.ndarray, np.ndarray]:
    a, b = hash_functions()
    return a[: BANDS * ROWS], b[: BANDS * ROWS]


MENTIONS = "h long, entities array<string>, bands array<long>, words array<string>"


def _mentions(bits: np.ndarray, least: float):
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        shingle, functions = Shingler(2), band_functions()
        for batch in batches:
            rows = []
            for h, text in zip(batch["h"], batch["text"], strict=True):
                spans = base_spans(text)
                spans += secret_spans(text, bits, least, spans)
                if spans:
                    held = {f"{k}:{text[a:b].lower()}" for a, b, k in spans} | {k for _, _, k in spans}
                    rows.append((h, sorted(held), copy_bands(text, shingle, functions), sorted({w for _, _, w in free_words(text, spans)})))
            yield pd.DataFrame(rows, columns=["h", "entities", "bands", "words"]).astype({"h": "int64"})

    return run


def first_texts(mentions: DataFrame) -> DataFrame:
    """(h, entities, words), one row for each text that shares no band with a text of a smaller hash: of copies, about one."""
    bands = mentions.select("h", F.explode("bands").alias("band"))
    least = bands.groupBy("band").agg(F.min("h").alias("least"))
    later = bands.join(least, "band").where("least < h").select("h").distinct()
    return mentions.join(broadcast_if_small(materialise(later, "pii-copies")), "h", "left_anti").dropDuplicates(["h"]).select("h", "entities", "words")


def disclosing_terms(mentions: DataFrame, texts: DataFrame, share: float, alpha: float) -> DataFrame:
    """(entity, term, bits, content, both, of): terms that give away at least `share` of an entity's own information.

    mentions: h, entities, bands, words of the texts that hold entities, one row per row of texts that does."""
    holders = mentions.select(F.explode("entities").alias("entity")).groupBy("entity").agg(F.count(F.lit(1)).alias("holders"))
    apart = materialise(first_texts(mentions), "pii-apart")
    # An entity of one text alone has nothing to be compared.
    several = apart.select(F.explode("entities").alias("entity")).groupBy("entity").agg(F.count(F.lit(1)).alias("of")).where("of > 1")
    several = materialise(several.join(holders, "entity"), "pii-entities")
    kept = apart.select("h", F.explode("entities").alias("entity"), "words").join(broadcast_if_small(several.select("entity")), "entity")
    joint = kept.select("entity", F.explode("words").alias("term")).groupBy("entity", "term").agg(F.count(F.lit(1)).alias("both")).where("both > 1")
    joint = materialise(joint, "pii-joint")
    rows, tried = texts.count(), max(1, joint.count())
    # Counted in part before the shuffle, which a join with the pairs' terms ahead of it would not be.
    held = texts.select(F.explode(F.array_distinct(F.split(F.lower("text"), JAVA_WORD))).alias("term")).groupBy("term").agg(F.count(F.lit(1)).alias("with_term"))
    pairs = held.join(broadcast_if_small(joint), "term").join(broadcast_if_small(several), "entity")
    chance = F.col("of") * F.col("with_term") / F.lit(float(rows))
    bits = F.log2(F.col("both") / chance)
    content = -F.log2(F.col("holders") / F.lit(float(rows)))
    tail = F.col("both") - chance + F.col("both") * F.log(chance / F.col("both"))
    scored = pairs.select("entity", "term", bits.alias("bits"), content.alias("content"), "both", "of", tail.alias("tail"))
    return scored.where((F.col("content") > 0) & (F.col("bits") > 0) & (F.col("bits") >= share * F.col("content")) & (F.col("tail") <= math.log(alpha / tried))).drop("tail")


# --- the whole scan -----------------------------------------------------------------------------------------------


def all_spans(text: str, bits: np.ndarray, least: float, terms: set[str]) -> list[tuple[int, int, str]]:
    """Patterns, secrets and terms, by start, then kind as listed."""
    base = base_spans(text)
    found = base + secret_spans(text, bits, least, base)
    if terms:
        found += [(a, b, TERM) for a, b, w in free_words(text, found) if w in terms]
    return sorted(found, key=lambda s: (s[0], ALL_KINDS.index(s[2]), s[1]))


def _judge(bits: np.ndarray, least: float, everything: bool):
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            rows = []
            for key, lost, text, terms in zip(batch["key"], batch["no_id"], batch["text"], batch["terms"], strict=True):
                spans = all_spans(text or "", bits, least, set(terms) if terms is not None else set())
                base = joined([s for s in spans if s[2] in KINDS])
                marked = [{"a": a, "b": b, "term": text[a:b].lower()} for a, b, k in spans if k == TERM]
                rows.append((key, lost, *[sum(k == x for _, _, k in spans) for x in ALL_KINDS], len(spans), hashlib.sha256(base.encode()).hexdigest(), joined(spans), marked, generalise(text, joined(spans)) if spans else text if everything else None))
            yield pd.DataFrame(rows, columns=["key", "no_id", *[f"n_{k}" for k in ALL_KINDS], "n_found", "base_sha256", "spans", "terms", "rewritten"])

    return run


JUDGED = f"key long, no_id boolean, {', '.join(f'n_{k} long' for k in ALL_KINDS)}, n_found long, base_sha256 string, spans string, terms array<struct<a:int,b:int,term:string>>, rewritten string"


def personal_data(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", share: float = 0.5, alpha: float = 0.01, secret_bits: float = 128.0, everything: bool = False) -> DataFrame:
    """One row per input row: id, counts per kind, n_found, base_sha256, spans, terms (start, end, term), rewritten text.

    everything: give texts without spans as they are, too; else rewritten is null for them."""
    modest_batches(docs.sparkSession)
    given = docs.select(*whole_id(id_col), F.col(text_col).alias("text"))
    given = given.withColumn("h", F.xxhash64(F.coalesce("text", F.lit(""))))
    texts = given.select("h", F.coalesce("text", F.lit("")).alias("text"))
    bits = character_bits(texts)
    mentions = materialise(texts.mapInPandas(_mentions(bits, secret_bits), MENTIONS), "pii-mentions")
    revealing = materialise(disclosing_terms(mentions, texts, share, alpha).select("term").distinct(), "pii-revealing")
    # Texts that hold such terms, by hash: a colliding text gets terms too many, which only count where they stand.
    words = texts.select("h", F.explode(F.array_distinct(F.split(F.lower("text"), JAVA_WORD))).alias("term"))
    held = materialise(words.join(broadcast_if_small(revealing), "term", "left_semi").groupBy("h").agg(F.collect_set("term").alias("terms")), "pii-held")
    judged = given.join(broadcast_if_small(held), "h", "left").select("key", "no_id", "text", "terms").mapInPandas(_judge(bits, secret_bits, everything), JUDGED)
    return with_id(judged, id_col)


def generalise(text: str, spans: str) -> str:
    """The text with every span (kind:start:end, comma-joined) replaced by its kind; terms by their form. Overlapping spans are merged."""
    parts = sorted((int(a), int(b), k) for k, a, b in (s.split(":") for s in spans.split(",") if s))
    out, at = [], 0
    for a, b, kind in parts:
        if b <= at:
            continue
        out.append(text[at : max(a, at)])
        if a >= at:
            out.append(f"[{kind.upper()}]" if kind != TERM else "[NUMBER]" if text[a:b].isdigit() else "[WORD]")
        at = b
    return "".join([*out, text[at:]])


def sanitised(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", **how) -> DataFrame:
    """(id, text), one row per input row, rewritten where it was scanned; texts without spans are as they were."""
    return personal_data(docs, id_col, text_col, everything=True, **how).select(id_col, F.col("rewritten").alias(text_col))
