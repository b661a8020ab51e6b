import math
import random
from collections import Counter
from fractions import Fraction

from hypothesis import given, settings
from hypothesis import strategies as st

from rowtrace.llm import mixing
from rowtrace.llm.mixing import frame_schedule, mix_sources, mixed_order, plan_phases, whole_parts


@settings(max_examples=60, deadline=None)
@given(st.dictionaries(st.sampled_from("abcdefgh"), st.integers(1, 40), min_size=1))
def test_every_prefix_is_within_one_block_of_its_share(parts):
    slots, frame = frame_schedule(parts), sum(parts.values())
    assert Counter(slots) == parts
    served = Counter()
    for t, s in enumerate(slots, 1):
        served[s] += 1
        for x in parts:
            assert abs(served[x] - Fraction(t * parts[x], frame)) < 1


def test_blocks_stay_in_their_windows():
    parts = {"a": 500, "b": 300, "c": 223, "d": 1}
    slots, frame, seen = frame_schedule(parts), 1024, Counter()
    for t, s in enumerate(slots):
        i = seen[s]
        assert i * frame // parts[s] <= t < -(-(i + 1) * frame // parts[s])
        seen[s] += 1


def test_weights_become_whole_parts():
    parts = whole_parts({"a": 0.7, "b": 0.2999, "c": 0.0001}, 100)
    assert sum(parts.values()) == 100 and min(parts.values()) == 1
    assert sum(whole_parts(dict.fromkeys("abcdefg", 1.0), 5).values()) == 7


def test_all_blocks_are_planned_once_across_phases():
    plan = plan_phases({"a": 1000, "b": 17, "c": 230}, {"a": 1, "b": 5, "c": 2}, 64)
    for s, n in (("a", 1000), ("b", 17), ("c", 230)):
        spans = sorted((p[1], p[2]) for p in plan if p[0] == s)
        assert spans[0][0] == 0 and spans[-1][1] == n and all(x[1] == y[0] for x, y in zip(spans, spans[1:]))


def test_whole_table_against_a_slot_by_slot_run(spark, smoke):
    docs = spark.read.parquet(f"{smoke}/documents.parquet")
    rows = mix_sources(docs, block_chars=2_000, frame=64, rows_per_bucket=5).collect()
    assert sorted(r.doc_id for r in rows) == sorted(r.doc_id for r in docs.select("doc_id").collect())
    assert all(r.release <= r.slot < r.deadline for r in rows)
    slot_of = {}
    for r in rows:
        assert slot_of.setdefault((r.source, r.block), r.slot) == r.slot
    assert len(set(slot_of.values())) == len(slot_of)
    for source in {r.source for r in rows}:
        mine = sorted((b, t) for (s, b), t in slot_of.items() if s == source)
        assert [t for _, t in mine] == sorted(t for _, t in mine)


def test_odd_rows_all_stay(odd, empty):
    assert mix_sources(odd).count() == odd.count()
    assert mix_sources(empty).count() == 0
    assert mix_sources(odd, weights={"a": 1.0}).count() == odd.count()
    laid = mixed_order(odd)
    assert laid.columns == odd.columns and laid.count() == odd.count()


def test_refuses_too_many_sources(odd, monkeypatch):
    monkeypatch.setattr(mixing, "MAX_SOURCES", 1)
    try:
        mix_sources(odd)
    except ValueError as e:
        assert "sources" in str(e)
    else:
        raise AssertionError("accepted")


def test_exact_windows_hold_when_sources_run_out():
    rng = random.Random(1)
    for _ in range(60):
        blocks = {str(s): rng.randint(1, 30) for s in range(rng.randint(1, 9))}
        weights = {s: Fraction(rng.choice([rng.random(), rng.randint(1, 9)])) for s in blocks}
        by = lambda v: sum(min(Fraction(blocks[s]), weights[s] * v) for s in blocks)  # noqa: B023, E731
        seen = Counter()
        for t, (s, i, release, deadline) in enumerate(mixing.scheduled(blocks, weights)):
            assert (release, deadline) == (math.floor(by(i / weights[s])), math.ceil(by((i + 1) / weights[s])))
            assert release <= t < deadline and seen[s] == i
            seen[s] += 1
        assert seen == blocks


def test_two_thousand_sources_keep_their_weights():
    blocks = {"big": 4_000} | {f"s{i}": 4 for i in range(2_000)}
    weights = {"big": 1 / 3} | {f"s{i}": 2 / 3 / 2_000 for i in range(2_000)}
    served = 0
    for t, (source, *_) in enumerate(zip_slots(plan_phases(blocks, weights, 64)), 1):
        served += source == "big"
        assert abs(served - t / 3) < 1.001


def zip_slots(plan):
    return [(s,) for _, s in sorted((t, s) for s, _, _, slots, *_ in plan for t in slots)]


def test_weights_are_met_in_characters(spark):
    """Shares that no frame of 1,024 slots holds, many small hash buckets, and a small source."""
    weights = {"a": 0.7003, "b": 0.2797, "c": 0.02}
    rows = [(i, "x" * (700 + i % 601), "aaaaaaabbc"[i % 10]) for i in range(6_000)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string")
    size = {i: len(text) for i, text, _ in rows}
    got = sorted(mix_sources(docs, weights=weights, block_chars=4_000, rows_per_bucket=16).collect(), key=lambda r: r.slot)
    total = Counter()
    for r in got:
        total[r.source] += size[r.doc_id]
    done, last = Counter(), min(max(r.slot for r in got if r.source == s) for s in weights)
    for r, after in zip(got, got[1:]):
        done[r.source] += size[r.doc_id]
        if r.slot >= last:
            break
        if after.slot != r.slot:
            for s, w in weights.items():
                assert abs(done[s] - w * 4_000 * (r.slot + 1)) < 4_000 + 1_300
