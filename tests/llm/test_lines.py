from collections import Counter, defaultdict

from rowtrace.llm.line_dedup import drop_boilerplate


def brute(rows, ratio, min_pages):
    pages, seen = Counter(), defaultdict(Counter)
    for _, host, text in rows:
        pages[host or ""] += 1
        seen[host or ""].update(set((text or "").split("\n")))
    out = []
    for i, host, text in rows:
        h = host or ""
        lines = None if text is None else text.split("\n")
        kept = None if lines is None else [x for x in lines if not (x.strip(" ") and seen[h][x] >= min_pages and seen[h][x] > ratio * pages[h])]
        out.append((i, None if kept is None else "\n".join(kept), len(lines or []), len(lines or []) - len(kept or [])))
    return sorted(out, key=str)


def got(df):
    return sorted(((r.doc_id, r.text, r.n_lines, r.n_dropped) for r in df.collect()), key=str)


def test_both_ways_against_brute_force(spark, smoke):
    docs = spark.read.parquet(f"{smoke}/documents.parquet")
    rows = [(r.doc_id, r.source, r.text) for r in docs.collect()]
    want = brute(rows, 0.1, 2)
    assert sum(w[3] for w in want) > 0
    assert got(drop_boilerplate(docs, ratio=0.1, min_pages=2)) == want
    assert got(drop_boilerplate(docs, ratio=0.1, min_pages=2, broadcast_lines=0)) == want


def test_odd_rows(odd, empty):
    rows = [(r.doc_id, r.source, r.text) for r in odd.collect()]
    for most in (50_000, 0):
        out = drop_boilerplate(odd, ratio=0.2, min_pages=2, broadcast_lines=most)
        assert got(out) == brute(rows, 0.2, 2)
        assert set(odd.columns) <= set(out.columns)
    assert drop_boilerplate(empty).count() == 0
