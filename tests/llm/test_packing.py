import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from tokenizers import Tokenizer

from rowtrace.llm.packing import Encoder, pack_documents, shortest_pack_first, slots_of
from rowtrace.llm.registry import vocabulary


@pytest.fixture(scope="module")
def full():
    return Tokenizer.from_file(vocabulary()["vocabulary"])


@settings(max_examples=400, deadline=None)
@given(st.one_of(st.text(max_size=80), st.text(alphabet="ab é'sñ \n\t1,.<|>endofx", max_size=80)))
def test_ids_are_those_of_the_vocabulary(text):
    encode = Encoder(**vocabulary())
    assert encode(text) == Tokenizer.from_file(vocabulary()["vocabulary"]).encode(text, add_special_tokens=False).ids if len(text) < 3 else encode(text) == FULL.encode(text, add_special_tokens=False).ids


FULL = Tokenizer.from_file(vocabulary()["vocabulary"])


def test_ids_of_given_texts(spark, smoke, full):
    encode = Encoder(**vocabulary())
    for r in spark.read.parquet(f"{smoke}/documents.parquet").collect():
        assert encode(r.text) == full.encode(r.text, add_special_tokens=False).ids


@settings(max_examples=200, deadline=None)
@given(st.dictionaries(st.integers(1, 64), st.integers(1, 50), max_size=20))
def test_every_length_is_placed(histogram):
    patterns = shortest_pack_first(histogram, 64)
    placed = Counter()
    for pattern, n in patterns:
        assert sum(pattern) <= 64 and n > 0
        for x in pattern:
            placed[x] += n
    assert placed == histogram
    spans = defaultdict(list)
    for length, a, b, _, _ in slots_of(patterns):
        spans[length].append((a, b))
    for length, parts in spans.items():
        assert sorted(parts)[0][0] == 0 and sorted(parts)[-1][1] == histogram[length]
        assert all(x[1] == y[0] for x, y in zip(sorted(parts), sorted(parts)[1:]))


def check(rows, docs, full):
    """The exact round trip: pieces give every id once, sequences are gapless and within the limit."""
    seen = defaultdict(list)
    for r in rows:
        seen[r.doc_id].append(r)
    for i, text in docs:
        ids = np.array([*full.encode(text or "", add_special_tokens=False).ids, 1], "<u4")
        at = 0
        for r in sorted(seen[i], key=lambda r: r.start):
            assert r.start == at and r.doc_tokens == len(ids)
            assert r.ids_crc32 == zlib.crc32(ids[at : at + r.length].tobytes())
            at += r.length
        assert at == len(ids)
    sequences = defaultdict(list)
    for r in rows:
        sequences[r.sequence_id].append((r.offset, r.length))
    for parts in sequences.values():
        at = 0
        for offset, length in sorted(parts):
            assert offset == at
            at += length
        assert at <= 2048
    return len(sequences)


def test_given_documents(spark, smoke, full):
    docs = spark.read.parquet(f"{smoke}/documents.parquet")
    rows = pack_documents(docs, **vocabulary(), spread_by=0.2).collect()
    n = check(rows, [(r.doc_id, r.text) for r in docs.collect()], full)
    assert sum(r.length for r in rows) / (2048 * n) > 0.95


def test_odd_rows(odd, empty, full):
    docs = odd.dropDuplicates(["doc_id"])
    check(pack_documents(docs, **vocabulary()).collect(), [(r.doc_id, r.text) for r in docs.collect()], full)
    rows = pack_documents(odd, **vocabulary()).collect()
    assert Counter(r.doc_id for r in rows if r.start == 0)[2] == 2
    assert pack_documents(empty, **vocabulary()).count() == 0
