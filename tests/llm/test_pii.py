import collections
import math
import random
import re

import numpy as np
import xxhash
from hypothesis import given, settings
from hypothesis import strategies as st

from rowtrace.llm.near_dedup import Shingler
from rowtrace.llm.pii import ALL_KINDS, CLASSES, KINDS, TERM, all_spans, band_functions, base_spans, bits_of_pairs, character_bits, copy_bands, free_words, generalise, information, joined, luhn, neighbours, personal_data, sanitised, secret_spans

EMAIL = re.compile(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+")
IP = re.compile(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)")
CARD = re.compile(r"[0-9]([\x20-]?[0-9])+")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")


def plain(text):
    """The patterns as they are given, by finditer."""
    out = [(m.start(), m.end(), "email") for m in EMAIL.finditer(text)]
    out += [(m.start(), m.end(), "ip") for m in IP.finditer(text) if all(int(p) <= 255 for p in m[0].split("."))]
    for m in CARD.finditer(text):
        d = re.sub("[^0-9]", "", m[0])
        if 12 <= len(d) <= 19 and luhn(d):
            out.append((m.start(), m.end(), "card"))
    out += [(m.start(), m.end(), "phone") for m in PHONE.finditer(text) if 9 <= len(re.sub("[^0-9]", "", m[0])) <= 15]
    return sorted(out, key=lambda s: (s[0], KINDS.index(s[2])))


@settings(max_examples=1500, deadline=None)
@given(st.text(alphabet="01259a.@+- ()_%é\n", max_size=60))
def test_spans_equal_the_patterns(text):
    assert base_spans(text) == plain(text)


@settings(max_examples=300, deadline=None)
@given(st.lists(st.sampled_from(["4111111111111111", "4111 1111 1111 1111", "1.2.3.4", "256.1.1.1", "0001.02.3.4", "a@b.co", "a@b", "x@@y.z.w", "+1 (555) 010-9999", "+12", "7", ".", "@", " "]), max_size=8))
def test_spans_equal_the_patterns_on_joined_pieces(parts):
    text = "".join(parts)
    assert base_spans(text) == plain(text)


def test_luhn():
    assert luhn("4111111111111111") and not luhn("4111111111111112")


def test_a_long_digit_run_is_linear():
    assert base_spans("1" * 300_000 + "." + "2" * 100_000) == []
    assert len(base_spans("a" * 100_000 + "@" + "b" * 100_000 + ".c")) == 1


def test_whole_table_base_spans(spark, smoke):
    docs = spark.read.parquet(f"{smoke}/documents.parquet")
    want = {r.doc_id: joined(plain(r.text)) for r in docs.collect()}
    for r in personal_data(docs).collect():
        base = ",".join(s for s in r.spans.split(",") if s.split(":")[0] in KINDS)
        assert base == want[r.doc_id]
        assert (r.n_email, r.n_ip, r.n_card, r.n_phone) == tuple(want[r.doc_id].count(f"{k}:") for k in KINDS)


def test_terms_that_reveal_an_entity_are_marked(spark):
    rows = [(i, f"filler{i} words{i} zanzibar treasurer ann.lee@example.com common text{i}") for i in range(3)]
    rows += [(100 + i, f"common words about nothing number{i} here") for i in range(200)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r.doc_id: r for r in personal_data(docs).collect()}
    marked = {t.term for t in got[0].terms}
    assert {"zanzibar", "treasurer"} <= marked and "common" not in marked and "filler0" not in marked
    assert got[100].spans == "" and got[100].n_term == 0
    text = {r.doc_id: r.text for r in sanitised(docs).collect()}
    assert "[EMAIL]" in text[0] and "zanzibar" not in text[0] and text[100] == rows[3][1]


def test_generalise_merges_overlaps():
    assert generalise("call +1 555 010 9999 now", "phone:5:20,card:6:20") == "call [PHONE] now"
    assert generalise("abc", "") == "abc"


def test_odd_rows(odd, empty):
    assert personal_data(odd).count() == odd.count()
    assert personal_data(empty).count() == 0
    assert sanitised(odd).where("doc_id = 4 AND text IS NULL").count() == 1


def by_definition(texts, secret_bits=128.0):
    """The model, rows that hold each entity, texts that are no copies, with their entities and words."""
    pairs = sum((neighbours("\n".join(texts[i : i + 64])) for i in range(0, len(texts), 64)), np.zeros(CLASSES * CLASSES, np.int64))
    bits = bits_of_pairs(pairs)
    holders, found, shingle, functions = collections.Counter(), {}, Shingler(2), band_functions()
    for t in texts:
        spans = base_spans(t)
        spans += secret_spans(t, bits, secret_bits, spans)
        held = {f"{k}:{t[a:b].lower()}" for a, b, k in spans} | {k for _, _, k in spans}
        holders.update(held)
        if held:
            h = xxhash.xxh64_intdigest(t.encode(), 42)
            found[h - ((h >> 63) << 64)] = (held, {w for _, _, w in free_words(t, spans)}, set(copy_bands(t, shingle, functions)))
    least = {}
    for h, (_, _, bands) in found.items():
        for x in bands:
            least[x] = min(h, least.get(x, h))
    return bits, holders, [(held, words) for h, (held, words, bands) in found.items() if all(least[x] == h for x in bands)]


def test_disclosure_equals_its_definition(spark):
    """Random texts with planted reveals: the marked terms are those whose counts say so."""
    rng = random.Random(11)
    vocabulary = [f"w{chr(97 + i % 26)}{chr(97 + i // 26)}" for i in range(400)]
    texts = []
    for i in range(600):
        words = rng.choices(vocabulary, k=40)
        if i < 12:  # an entity and the words that go with it, each time among others
            words[rng.randrange(40)] = "kim.doe@corp.example"
            words[rng.randrange(40)] = "chairwoman"
            words += ["kestrel", f"z{i}"] if i % 2 else ["osprey"]
        elif i < 40:
            words[rng.randrange(40)] = f"10.0.{i}.7"
        elif i < 44:
            words.append("kestrel")
        texts.append(" ".join(words))
    texts += ["copied words around jo.roe@corp.example stand here with unicorn"] * 30  # copies: one mention, no proof
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = personal_data(docs, everything=True).collect()
    marked = {t.term for r in got for t in r.terms}
    bits, holders, apart = by_definition(texts)
    n = len(texts)
    with_term = collections.Counter(w for t in texts for w in {x.lower() for x in re.findall(r"[^\W_]+", t)})
    of = collections.Counter(e for held, _ in apart for e in held)
    joint = collections.Counter((e, w) for held, words in apart for e in held if of[e] > 1 for w in words)
    joint = {k: v for k, v in joint.items() if v > 1}
    want = set()
    for (e, w), both in joint.items():
        chance, content = of[e] * with_term[w] / n, -math.log2(holders[e] / n)
        tail = both - chance + both * math.log(chance / both)
        if content > 0 and 0 < math.log2(both / chance) >= 0.5 * content and tail <= math.log(0.01 / len(joint)):
            want.add(w)
    assert marked == want and {"chairwoman", "kestrel", "osprey"} <= marked and "unicorn" not in marked
    outside = [r for r in got if 40 <= r.doc_id < 44]
    assert all("kestrel" in {t.term for t in r.terms} and r.n_email == 0 for r in outside)  # marked without the entity too
    for r in got:
        assert r.spans == joined(all_spans(texts[r.doc_id], bits, 128.0, want))
        assert r.rewritten == generalise(texts[r.doc_id], r.spans) and r.n_found == sum(r[f"n_{k}"] for k in ALL_KINDS)


def test_precision_and_recall_on_planted_reveals(spark):
    rng = random.Random(5)
    common = [f"c{i}" for i in range(300)]
    rows, planted = [], set()
    for e in range(20):
        clues = [f"clue{e}x{j}" for j in range(2)]
        planted |= set(clues)
        for _ in range(4):
            words = rng.choices(common, k=30) + [f"person{e}@example.org", *clues]
            rng.shuffle(words)
            rows.append(" ".join(words))
    rows += [" ".join(rng.choices(common, k=30)) for _ in range(3_000)]
    docs = spark.createDataFrame(list(enumerate(rows)), "doc_id long, text string")
    marked = {t.term for r in personal_data(docs).select("terms").collect() for t in r.terms}
    assert len(marked & planted) / len(planted) >= 0.9 and len(marked & planted) / max(1, len(marked)) >= 0.9


def test_a_group_of_near_copies_proves_nothing(spark):
    rng = random.Random(9)
    common = [f"c{i}" for i in range(500)]
    first = rng.choices(common, k=120) + ["solitary", "hermit", "owner@example.net"]
    rows = []
    for _ in range(200):  # each copy has a twelfth of its words changed
        rows.append(" ".join(w if "@" in w or rng.random() > 1 / 12 else rng.choice(common) for w in first))
    rows += [" ".join(rng.choices(common, k=120)) for _ in range(800)]
    got = personal_data(spark.createDataFrame(list(enumerate(rows)), "doc_id long, text string"))
    assert got.where("n_term > 0").count() == 0 and got.where("n_email = 1").count() == 200


def test_secrets_by_their_own_information(spark, smoke):
    docs = spark.read.parquet(f"{smoke}/documents.parquet")
    bits = character_bits(docs.select("text"))
    assert information("908038b7daaf91e730d2f64001c52934d43d9336", bits) >= 128 > information("thattheheringthattionther", bits)
    found = personal_data(docs).collect()
    text = {r.doc_id: r.text for r in docs.collect()}
    for r in found:
        for s in r.spans.split(","):
            kind, _, rest = s.partition(":")
            if kind == "secret":
                a, b = map(int, rest.split(":"))
                assert re.fullmatch("[0-9A-Za-z]{16,}", text[r.doc_id][a:b])


def test_free_words_touch_no_span():
    assert [w for _, _, w in free_words("One a@b.co two", [(4, 10, "email")])] == ["one", "two"]
    assert free_words("abc def", [(0, 7, "x"), (1, 2, "y")]) == [] and free_words("", []) == []


def test_rows_are_rewritten_by_their_own_text(spark):
    big = (1 << 53) + 1
    rows = [(None, "mail a.b@example.com now"), (7, "mail a.b@example.com"), (7, "a much longer text without any"), (big, "call +1 (555) 010-9999"), (None, None), (8, "")]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = sorted(map(tuple, sanitised(docs).collect()), key=repr)
    assert got == sorted([(None, "mail [EMAIL] now"), (7, "mail [EMAIL]"), (7, rows[2][1]), (big, "call [PHONE]"), (None, None), (8, "")], key=repr)
    assert {r.doc_id for r in personal_data(docs).collect()} == {None, 7, 8, big}
    assert TERM in ALL_KINDS
