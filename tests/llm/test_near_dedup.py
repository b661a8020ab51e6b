import random

from hypothesis import given, settings
from hypothesis import strategies as st

from rowtrace.llm import near_dedup
from rowtrace.llm.components import components
from rowtrace.llm.near_dedup import near_duplicates


def shingles(text, k):
    words = (text or "").encode().lower().split()
    return {tuple(words)} if 0 < len(words) < k else {tuple(words[i : i + k]) for i in range(len(words) - k + 1)}


def brute(rows, k):
    sets = {i: shingles(t, k) for i, t in rows}
    owner = {i: i for i in sets}

    def root(i):
        while owner[i] != i:
            i = owner[i]
        return i

    ids = sorted(sets)
    for a in ids:
        for b in ids:
            if a < b and sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b]):
                x, y = sorted((root(a), root(b)))
                owner[y] = x
    return {i: (len(sets[i]), root(i)) for i in ids}


def got(df):
    return {r.doc_id: (r.n_shingles, r.component_id) for r in df.collect()}


def test_given_documents_against_brute_force(spark, smoke):
    docs = spark.read.parquet(f"{smoke}/documents.parquet")
    rows = [(r.doc_id, r.text) for r in docs.collect()]
    for k in (2, 5):
        assert got(near_duplicates(docs, words=k)) == brute(rows, k)


def test_a_large_group_of_near_copies_against_brute_force(spark, monkeypatch):
    monkeypatch.setattr(near_dedup, "LARGE", 8)
    rng = random.Random(3)
    base = [f"w{rng.randint(0, 60)}" for _ in range(120)]
    rows = []
    for i in range(260):
        copy = list(base)
        for _ in range(rng.randint(0, 14)):
            copy[rng.randrange(len(copy))] = f"w{rng.randint(0, 90)}"
        rows.append((i, " ".join(copy)))
    rows += [(1000 + i, rows[i % 7][1]) for i in range(40)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    for k in (2, 5):
        assert got(near_duplicates(docs, words=k)) == brute(rows, k)


def test_links_through_bridges_are_not_lost(spark, monkeypatch):
    """A chain in which only neighbours link, as one bucket may hold it whole."""
    monkeypatch.setattr(near_dedup, "LARGE", 4)
    words = [f"x{i}" for i in range(200)]
    rows = [(i, " ".join(words[8 * i : 8 * i + 100])) for i in range(12)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    assert got(near_duplicates(docs, words=2)) == brute(rows, 2)
    assert {c for _, c in got(near_duplicates(docs, words=2)).values()} == {0}


def test_odd_rows(odd, empty, spark):
    rows = [(r.doc_id, r.text) for r in odd.collect()]
    out = near_duplicates(odd, words=2)
    assert got(out) == brute(rows, 2) and out.count() == odd.count()
    assert near_duplicates(empty, words=2).count() == 0
    nulls = spark.createDataFrame([(None, "a b c"), (1, "a b c"), (None, None)], "doc_id long, text string")
    assert sorted(((r.doc_id, r.component_id) for r in near_duplicates(nulls, words=2).collect()), key=str) == [(1, 1), (None, None), (None, None)]


@settings(max_examples=6, deadline=None)
@given(st.lists(st.tuples(st.integers(0, 25), st.integers(0, 25)), max_size=30))
def test_components_against_union_find(spark, edges):
    owner = {}

    def root(i):
        owner.setdefault(i, i)
        while owner[i] != i:
            i = owner[i]
        return i

    for a, b in edges:
        if a != b:
            x, y = sorted((root(a), root(b)))
            owner[y] = x
    df = spark.createDataFrame(edges, "u long, v long")
    assert {r.node: r.component for r in components(df).collect()} == {i: root(i) for i in owner}
