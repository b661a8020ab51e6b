import corpus_pipeline
from rowtrace.llm import line_dedup, mixing, near_dedup
from rowtrace.llm.registry import QUERIES, SQL

from .test_near_dedup import brute

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


def test_stages_hold_together(spark, smoke):
    docs = spark.read.parquet(f"{smoke}/documents.parquet").cache()
    quality, lines, near, mix, pack = (f for _, f in corpus_pipeline.STAGES)
    good = quality(spark, docs, smoke).cache()
    assert set(good.columns) == set(COLUMNS) and 0.5 * docs.count() < good.count() < docs.count()
    cleaned = lines(spark, good, smoke).cache()
    assert set(cleaned.columns) == set(COLUMNS) and cleaned.count() == good.count()
    one = near(spark, cleaned, smoke).cache()
    groups = brute([(r.doc_id, r.text) for r in cleaned.collect()], 5)
    assert {r.doc_id for r in one.collect()} == {i for i, (_, c) in groups.items() if c == i}
    laid = mix(spark, one, smoke).cache()
    assert sorted(map(tuple, laid.select(*COLUMNS).collect())) == sorted(map(tuple, one.select(*COLUMNS).collect()))
    packed = pack(spark, laid, smoke)
    assert {r.doc_id for r in packed.select("doc_id").distinct().collect()} == {r.doc_id for r in one.collect()}


def test_run_gives_the_last_stage(spark, smoke):
    assert corpus_pipeline.run(spark, smoke).columns == ["doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset"]


def test_odd_rows_pass_all_stages(spark, odd, empty, smoke):
    for docs in (odd, empty):
        for _, stage in corpus_pipeline.STAGES:
            docs = stage(spark, docs, smoke)
        docs.count()


def test_ten_operators_are_registered():
    assert sorted(int(n[2:].split("_")[0]) for n in QUERIES) == list(range(1, 11)) and set(SQL) <= set(QUERIES)
    assert line_dedup and mixing and near_dedup


def test_weights_reach_the_sequences(spark, smoke, monkeypatch):
    """The heavier source comes first in the sequences; every piece keeps a place of its own."""
    rows = [(i, f"document {i} " + "some words of text " * (20 + i % 37), "en", "ab"[i % 2], 0) for i in range(600)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    mix, pack = (f for _, f in corpus_pipeline.STAGES[-2:])
    plain = mixing.mixed_order

    def sequences(weights):
        monkeypatch.setattr(corpus_pipeline, "WEIGHTS", weights)
        monkeypatch.setattr(mixing, "mixed_order", lambda docs, **how: plain(docs, block_chars=2_000, rows_per_bucket=64, **how))
        got = pack(spark, mix(spark, docs, smoke), smoke).collect()
        assert sorted(r.doc_id for r in got if r.start == 0) == list(range(600))
        fill = {}
        for r in sorted(got, key=lambda r: (r.sequence_id, r.offset)):
            assert r.offset == fill.get(r.sequence_id, 0)
            fill[r.sequence_id] = r.offset + r.length
        assert max(fill.values()) <= 2048 and sorted(fill) == list(range(len(fill)))
        early = [r for r in got if r.sequence_id < len(fill) // 3]
        return sum(r.length for r in early if r.doc_id % 2 == 0) / sum(r.length for r in early)

    assert sequences({"a": 0.9, "b": 0.1}) > 0.75 and sequences({"a": 0.1, "b": 0.9}) < 0.25


def test_one_full_text_of_a_large_copy_group_stays(spark, smoke):
    copied = "\n".join(f"line {j} of the copied text, which has {j * j} words of its own" for j in range(6))
    rows = [(i, copied if i % 3 == 0 else "\n".join([f"page {i} says {i * 7919 % 1013} in {j} and {i * j}" for j in range(5)] + ["the same footer"]), "en", "a", 0) for i in range(300)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    lines, near = (f for _, f in corpus_pipeline.STAGES[1:3])
    cleaned = lines(spark, docs, smoke)
    texts = {r.doc_id: r.text for r in cleaned.collect()}
    assert all(texts[i] == copied for i in range(0, 300, 3)) and not any("footer" in t for t in texts.values())
    assert [r.text for r in near(spark, cleaned, smoke).collect()].count(copied) == 1
