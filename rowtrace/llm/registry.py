"""The corpus operators' registered queries, over whole tables, and their SQL where SQL can express them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import exact_dedup, line_dedup, mixing, near_dedup, packing, pii, quality, topk, toxicity, url_filters
from .common import load

#: Fixed values of the url rules: (verdict, host and path).
URL_RULES = [("block", "com/en/"), ("allow", "example.com/en/7"), ("allow", "net/de/"), ("block", "example.net/de/8"), ("block", "org/es/")]


def fold(key: Column, folds: int) -> Column:
    """crc32 of the id as text, modulo folds."""
    return F.crc32(key.cast("string").cast("binary")) % folds


def vocabulary() -> dict[str, str]:
    from rowtrace import _tokenizer_assets

    return {"vocabulary": _tokenizer_assets.path("byte_bpe_50k.json"), "ranks": _tokenizer_assets.path("byte_bpe_50k.tiktoken"), "pattern": _tokenizer_assets.PATTERN}


def op1_mix_sources(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix_sources(load(spark, sf_dir, "documents"))


def op2_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_dedup.exact_duplicates(load(spark, sf_dir, "documents"))


def op3_personal_data(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = pii.personal_data(load(spark, sf_dir, "documents"))
    return found.select("doc_id", "n_email", "n_ip", "n_card", "n_phone", "base_sha256", "spans", "n_secret", "n_term", "n_found", F.sha2("rewritten", 256).alias("rewritten_sha256"))


def op4_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    scored = toxicity.score_toxicity(load(spark, sf_dir, "documents"), load(spark, sf_dir, "labels"), fold(F.col("key"), 3) != 1)
    return scored.select("doc_id", (fold(F.col("doc_id"), 3) == 1).alias("held_out"), "score", "predicted", F.size("passages").cast("long").alias("n_passages"))


def op5_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    scored = quality.score_quality(load(spark, sf_dir, "documents"), load(spark, sf_dir, "labels"), fold(F.col("key"), 4) != 2)
    return scored.select("doc_id", (fold(F.col("doc_id"), 4) == 2).alias("held_out"), "score", "predicted")


def op6_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    cleaned = line_dedup.drop_boilerplate(load(spark, sf_dir, "documents"))
    return cleaned.select("doc_id", "source", F.sha2("text", 256).alias("text_sha256"), "n_lines", "n_dropped")


def op7_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_dedup.near_duplicates(load(spark, sf_dir, "documents"), words=2, least=0.8)


def op8_exact_top_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    return topk.top_k(load(spark, sf_dir, "embeddings"), F.col("id") % 20 == 0, k=20)


def op9_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    return url_filters.judge_urls(load(spark, sf_dir, "pages"), URL_RULES).select("page_id", "host", "path", "rule", "verdict", "template")


def op10_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack_documents(load(spark, sf_dir, "documents"), **vocabulary())


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {f.__name__: f for f in (op1_mix_sources, op2_exact_dedup, op3_personal_data, op4_toxicity, op5_quality, op6_line_dedup, op7_near_dedup, op8_exact_top_k, op9_url_filter, op10_packing)}

SQL: dict[str, str] = {
    "op2_exact_dedup": r"""
        WITH t AS (SELECT doc_id, regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]+', '', 'g') AS norm, length(coalesce(text, '')) AS n FROM documents),
        r AS (SELECT doc_id, norm, first_value(doc_id) OVER (PARTITION BY norm ORDER BY n DESC, doc_id) AS keep_id, count(*) OVER (PARTITION BY norm) AS group_size FROM t)
        SELECT doc_id, keep_id, group_size, doc_id = keep_id AS kept, sha256(norm) AS text_sha256 FROM r""",
    "op6_line_dedup": r"""
        WITH d AS (SELECT doc_id, coalesce(source, '') AS host, source, text, string_split(text, chr(10)) AS lines FROM documents),
        p AS (SELECT host, count(*) AS pages FROM d GROUP BY 1),
        e AS (SELECT host, unnest(list_distinct(lines)) AS line FROM d),
        b AS (SELECT e.host, line FROM e JOIN p ON e.host = p.host WHERE trim(line) <> '' GROUP BY e.host, line, pages HAVING count(*) >= 5 AND count(*) > 0.02 * pages),
        s AS (SELECT host, list(line) AS drops FROM b GROUP BY host),
        k AS (SELECT doc_id, source, text, lines, list_filter(lines, lambda x: NOT list_contains(coalesce(drops, []), x)) AS kept FROM d LEFT JOIN s ON d.host = s.host)
        SELECT doc_id, source, sha256(array_to_string(kept, chr(10))) AS text_sha256, coalesce(len(lines), 0)::BIGINT AS n_lines, (coalesce(len(lines), 0) - coalesce(len(kept), 0))::BIGINT AS n_dropped FROM k""",
    "op7_near_dedup": r"""
        WITH RECURSIVE w AS (SELECT doc_id, list_filter(regexp_split_to_array(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS ws FROM documents),
        s AS (SELECT doc_id, CASE WHEN len(ws) = 0 THEN [] WHEN len(ws) = 1 THEN [ws[1]] ELSE list_distinct(list_transform(range(1, len(ws)), lambda i: ws[i] || ' ' || ws[i + 1])) END AS sh FROM w),
        z AS (SELECT doc_id, len(sh)::BIGINT AS n FROM s),
        c AS (SELECT md5(array_to_string(list_sort(sh), chr(10))) AS h, min(doc_id) AS rep FROM s WHERE len(sh) > 0 GROUP BY 1),
        m AS (SELECT doc_id, rep FROM s JOIN c ON md5(array_to_string(list_sort(sh), chr(10))) = h WHERE len(sh) > 0),
        x AS (SELECT doc_id, unnest(sh) AS g FROM s WHERE doc_id IN (SELECT rep FROM c)),
        f AS (SELECT g, count(*) AS df FROM x GROUP BY g),
        o AS (SELECT doc_id, g, row_number() OVER (PARTITION BY doc_id ORDER BY df, g) AS pos FROM x JOIN f USING (g)),
        q AS (SELECT o.doc_id, g, n FROM o JOIN z USING (doc_id) WHERE pos <= n - ceil(0.8 * n) + 1),
        pr AS (SELECT DISTINCT a.doc_id AS u, b.doc_id AS v FROM q a JOIN q b ON a.g = b.g AND a.doc_id < b.doc_id AND 100 * least(a.n, b.n) >= 80 * greatest(a.n, b.n)),
        l AS (SELECT u, v FROM pr JOIN s a ON a.doc_id = u JOIN s b ON b.doc_id = v WHERE 100 * len(list_intersect(a.sh, b.sh)) >= 80 * (len(a.sh) + len(b.sh) - len(list_intersect(a.sh, b.sh)))),
        e AS (SELECT u, v FROM l UNION ALL SELECT v, u FROM l),
        r(node, root) AS (SELECT rep, rep FROM c UNION SELECT e.v, r.root FROM r JOIN e ON e.u = r.node WHERE r.root < e.v),
        k AS (SELECT node, min(root) AS root FROM r GROUP BY node)
        SELECT z.doc_id, n AS n_shingles, coalesce(root, z.doc_id) AS component_id, z.doc_id = coalesce(root, z.doc_id) AS kept, coalesce(rep, z.doc_id) AS class_id
        FROM z LEFT JOIN m USING (doc_id) LEFT JOIN k ON k.node = m.rep""",
    "op8_exact_top_k": r"""
        WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: floor(64 * x::DOUBLE)::BIGINT) AS e FROM embeddings
                   WHERE embedding IS NOT NULL AND len(embedding) > 0 AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
        s AS (SELECT q.vec_id AS query_id, c.vec_id, list_sum(list_transform(range(1, len(q.e) + 1), lambda i: q.e[i] * c.e[i]))::BIGINT AS score FROM v q JOIN v c ON q.vec_id % 20 = 0 AND c.vec_id <> q.vec_id)
        SELECT query_id, rank::INTEGER AS rank, vec_id, score FROM (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS rank FROM s) WHERE rank <= 20""",
}


def _url_sql(rounds: int = 4, min_children: int = 32, min_repeat: float = 3.0, z: float = 2.0, weight: float = 8.0, least: int = 5, coverage: float = 0.5, purity: float = 0.8) -> str:
    """The url filter's steps over the rules' labels, one common table per step, nodes by the segments above them.

    rounds: as many as the tables need, and one more, which changes nothing."""
    eps = url_filters.EPS
    by_length = sorted(URL_RULES, key=lambda r: (-len(r[1]), r[1]))
    fits = {r: f"((host = '{r.split('/')[0]}' OR ends_with(host, '.{r.split('/')[0]}')) AND starts_with(path, '/{r.partition('/')[2]}'))" for _, r in by_length}
    rule = "CASE " + " ".join(f"WHEN {fits[r]} THEN '{r}'" for _, r in by_length) + " END"
    ruled = "CASE " + " ".join(f"WHEN {fits[r]} THEN '{a}'" for a, r in by_length) + " END"
    tables = [
        "u AS (SELECT page_id, CASE WHEN strpos(coalesce(url, ''), '://') > 0 THEN substr(url, strpos(url, '://') + 3) ELSE '' END AS rest FROM pages)",
        f"h AS (SELECT page_id, translate(regexp_extract(rest, '^[^/?#]*'), '{url_filters.UPPER}', '{url_filters.LOWER}') AS host, regexp_extract(rest, '^[^/?#]*([^?#]*)', 1) AS path FROM u)",
        f"j AS (SELECT *, {rule} AS rule, {ruled} AS ruled, list_transform(list_filter(string_split(path, '/'), lambda x: x <> ''), lambda x: regexp_replace(regexp_replace(x, '[0-9]+', '*', 'g'), '^[0-9a-f*-]{{16,}}$', '*')) AS form FROM h)",
        "x0 AS (SELECT host, form, form AS t, count(*) AS n, count(ruled) AS nl, count(CASE WHEN ruled = 'block' THEN 1 END) AS nb FROM j GROUP BY host, form)",
    ]
    place = "SELECT host, form, n, nl, nb, i, t[i] AS seg, t[1:i - 1] AS node, t[i + 1:] AS tail FROM (SELECT *, unnest(range(1, len(t) + 1)) AS i FROM {0})"
    key = "host, i, node"
    for r in range(rounds):
        tables += [
            f"p{r} AS ({place.format(f'x{r}')})",
            f"e{r} AS (SELECT {key}, seg, tail, sum(n)::DOUBLE AS n, sum(nl)::DOUBLE AS nl, sum(nb)::DOUBLE AS nb FROM p{r} GROUP BY ALL)",
            f"c{r} AS (SELECT {key}, seg, sum(n) AS n, sum(nl) AS nl, sum(nb) AS nb, bool_or(len(tail) > 0) AS goes FROM e{r} GROUP BY ALL)",
            f"v{r} AS (SELECT {key} FROM c{r} GROUP BY ALL HAVING count(*) >= {min_children} AND sum(n) < {min_repeat}::DOUBLE * count(*))",
            f"s{r} AS (SELECT {key}, seg, coalesce(list(tail ORDER BY tail) FILTER (2 * tn >= n), []) AS sort FROM (SELECT {key}, seg, tail, e.n AS tn, c.n AS n FROM e{r} e JOIN c{r} c USING ({key}, seg)) GROUP BY {key}, seg)",
            f"d{r} AS (SELECT {key}, sort, sum(n) AS an, sum(nl) AS al, sum(nb) AS ab, (sum(nb) + 1) / (sum(nl) + 2) AS share FROM c{r} JOIN s{r} USING ({key}, seg) GROUP BY ALL)",
            f"q{r} AS (SELECT {key}, sort, tail, sum(n) AS tn FROM e{r} JOIN s{r} USING ({key}, seg) GROUP BY ALL)",
            f"g{r} AS (SELECT {key}, sort, count(*) - 1 AS free FROM q{r} GROUP BY ALL)",
            f"f{r} AS (SELECT {key}, seg, sort, sum(e.n * e.n / tn) AS squares FROM e{r} e JOIN s{r} USING ({key}, seg) JOIN q{r} USING ({key}, sort, tail) GROUP BY {key}, seg, sort)",
            f"a{r} AS (SELECT {key}, seg, sort FROM c{r} JOIN f{r} USING ({key}, seg) JOIN d{r} USING ({key}, sort) JOIN g{r} USING ({key}, sort) WHERE goes AND squares * an / n - n <= free + {z}::DOUBLE * sqrt(2.0::DOUBLE * free) + {eps}::DOUBLE AND (nl = 0 OR abs(nb / nullif(nl, 0) - share) <= {z}::DOUBLE * sqrt(share * (1 - share) / nullif(nl, 0)) + {eps}::DOUBLE))",
            f"w{r} AS (SELECT {key}, seg FROM c{r} JOIN v{r} USING ({key}) UNION SELECT {key}, seg FROM a{r} JOIN (SELECT {key}, sort FROM a{r} GROUP BY ALL HAVING count(*) > 1) USING ({key}, sort))",
            f"m{r} AS (SELECT host, form, list(CASE WHEN w.seg IS NULL THEN p.seg ELSE '*' END ORDER BY p.i) AS t FROM p{r} p LEFT JOIN w{r} w USING ({key}, seg) GROUP BY host, form)",
            f"x{r + 1} AS (SELECT x.host, x.form, coalesce(m.t, x.form) AS t, n, nl, nb FROM x{r} x LEFT JOIN m{r} m ON x.host = m.host AND x.form = m.form)",
        ]
    last = f"x{rounds}"
    tables += [
        f"top AS (SELECT coalesce((sum(nb)::DOUBLE + 1) / (sum(nl) + 2), 0.5) AS p FROM {last})",
        f"ph AS (SELECT host, (sum(nb)::DOUBLE + {weight}::DOUBLE * (SELECT p FROM top)) / (sum(nl)::DOUBLE + {weight}::DOUBLE) AS p FROM {last} GROUP BY host)",
        f"te AS (SELECT host, t, sum(n)::DOUBLE AS n, sum(nl)::DOUBLE AS nl, sum(nb)::DOUBLE AS nb FROM {last} GROUP BY host, t)",
        "tp AS (SELECT host, t, i, t[1:i] AS upto, n, nl, nb FROM (SELECT *, unnest(range(1, len(t) + 1)) AS i FROM te))",
        "nd AS (SELECT host, upto, sum(nl) AS l, sum(nb) AS b FROM tp GROUP BY ALL)",
        "wy AS (SELECT host, t, list({'l': l, 'b': b} ORDER BY i) AS way FROM tp JOIN nd USING (host, upto) GROUP BY host, t)",
    ]
    down = "p"
    for i in range(1, 6):
        down = f"CASE WHEN len(coalesce(way, [])) >= {i} THEN (way[{i}].b + {weight}::DOUBLE * {{p}}) / (way[{i}].l + {weight}::DOUBLE) ELSE {{p}} END".replace("{p}", f"p{i - 1}")
        tables.append(f"dn{i} AS (SELECT *, {down} AS p{i} FROM {'dn' + str(i - 1) if i > 1 else '(SELECT te.*, way, ph.p AS p0 FROM te JOIN ph ON te.host = ph.host LEFT JOIN wy ON te.host = wy.host AND te.t = wy.t)'})")
    tables.append(f"k AS (SELECT x.host, x.form, nl >= {least} AND nl >= {coverage}::DOUBLE * n AND p5 >= {purity}::DOUBLE - {eps}::DOUBLE AS reject, CASE WHEN len(x.t) = 0 THEN '' ELSE '/' || array_to_string(x.t, '/') END AS template FROM (SELECT host, form, t FROM {last}) x JOIN dn5 ON x.host = dn5.host AND x.t = dn5.t)")
    return f"WITH {', '.join(tables)} SELECT page_id, j.host, path, rule, coalesce(ruled, CASE WHEN reject THEN 'block' ELSE 'allow' END) AS verdict, template FROM j JOIN k ON j.host = k.host AND j.form = k.form"


SQL["op9_url_filter"] = _url_sql()
