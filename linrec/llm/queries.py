"""The ``opN_<name>`` queries: each applies one operator, with its production parameters, to its whole table."""

from __future__ import annotations

from collections.abc import Callable

from linrec import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from linrec.llm import decontam, langid, licenses, neardup, packing, quality, sharding, tokenfile, topk, urlfilter
from linrec.llm.common import materialize, table

Query = Callable[[SparkSession, str], DataFrame]


def op1_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    return langid.identify(table(spark, sf_dir, "documents"))


def op2_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    return urlfilter.judge(table(spark, sf_dir, "pages").select("page_id", "url"), urlfilter.default_rules(spark))


OP2_SQL = """
WITH rules(rule_host, rule_path, v) AS (VALUES ('com', '/', 'allow'), ('example.com', '/en/', 'block'),
    ('www.example.com', '/en/', 'allow'), ('net', '/es/', 'block'), ('net', '/fr/', 'block')),
parts AS (
    SELECT page_id, translate(coalesce(regexp_extract(url, '://([^/?#]*)([^?#]*)', 1), ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
           coalesce(regexp_extract(url, '://([^/?#]*)([^?#]*)', 2), '') AS path
    FROM pages),
fits AS (
    SELECT page_id, host, path, rule_host || rule_path AS rule, v,
           row_number() OVER (PARTITION BY page_id ORDER BY length(rule_host || rule_path) DESC NULLS LAST) AS k
    FROM parts LEFT JOIN rules ON (host = rule_host OR ends_with(host, '.' || rule_host)) AND starts_with(path, rule_path))
SELECT page_id, host, path, rule, coalesce(v, 'allow') AS verdict FROM fits WHERE k = 1
"""


def op3_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontam.find_copies(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark")).drop("text_hash")


def op4_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return licenses.scan(table(spark, sf_dir, "documents")).drop("matches")


def _op4_sql() -> str:
    """Every line and every window of a template's length of every text against every template, without filters that could lose one."""
    fold = "translate({}, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
    word = r"'[^\x00-\x2F\x3A-\x60\x7B-\x7F]+'"
    names = lambda label, text: ", ".join(f"'{w}'" for w in sorted(licenses.NAMES.get(label, set()) & set(licenses.template_words(text))))
    texts = ", ".join(f"({k}, '{label}', '{text}', CAST([{names(label, text)}] AS VARCHAR[]))" for k, (label, text) in enumerate(licenses.TEMPLATES))
    phrases = ", ".join(f"('{p}', '{label}')" for p, label in licenses.PHRASES)
    return f"""
WITH templates AS (SELECT k, label, names, regexp_extract_all({fold.format("t")}, {word}) AS whole, list_distinct(whole) AS tokens FROM (VALUES {texts}) AS v(k, label, t, names)),
phrases AS (SELECT string_split(p, ' ') AS p, label FROM (VALUES {phrases}) AS v(p, label)),
low AS (SELECT doc_id, {fold.format("coalesce(text, '')")} AS t FROM documents),
docs AS (SELECT doc_id, t, regexp_extract_all(t, {word}) AS w FROM low),
spots AS (SELECT doc_id, label, unnest(list_filter(range(0, len(w)), lambda i: w[i + 1:i + len(p)] = p)) AS i FROM docs, phrases),
base AS (SELECT doc_id, count(*) AS n_base, min(i) AS first_word, max(i) AS last_word, list_distinct(list(label)) AS labels FROM spots GROUP BY doc_id),
hold AS (SELECT doc_id, t, w, k, label, names, tokens, len(whole) AS n FROM docs, templates WHERE 100 * len(list_intersect(tokens, w)) >= {licenses.THRESHOLD_PERCENT} * len(tokens)),
blocks AS (
    SELECT doc_id, label, names, tokens, b FROM (SELECT doc_id, label, names, tokens, n, regexp_extract_all(unnest(string_split(t, chr(10))), {word}) AS b FROM hold) WHERE len(b) <= 2 * n
    UNION ALL SELECT doc_id, label, names, tokens, w[i + 1:i + n] FROM (SELECT *, unnest(range(0, len(w))) AS i FROM hold)),
met AS (SELECT doc_id, label, len(list_intersect(tokens, b)) / len(tokens) AS c FROM blocks
    WHERE 100 * len(list_intersect(tokens, b)) >= {licenses.THRESHOLD_PERCENT} * len(tokens) AND list_has_all(b, names)),
best AS (SELECT doc_id, max(c) AS score, list_distinct(list(label)) AS labels FROM met GROUP BY doc_id)
SELECT d.doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(n_base, 0) AS BIGINT) AS n_base, CAST(first_word AS BIGINT) AS first_word,
    CAST(last_word AS BIGINT) AS last_word, coalesce(array_to_string(list_sort(b.labels), ','), '') AS base_labels,
    array_to_string(list_sort(list_distinct(list_concat(coalesce(b.labels, []), coalesce(m.labels, [])))), ',') AS labels,
    CAST(coalesce(score, 0) AS DOUBLE) AS score
FROM docs d LEFT JOIN base b USING (doc_id) LEFT JOIN best m USING (doc_id)
"""


def op5_exact_top_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    return topk.top_k(table(spark, sf_dir, "embeddings"), F.col("vec_id") % 50 == 0, k=5)


OP5_SQL = """
WITH v AS (
    SELECT vec_id, list_transform(embedding, lambda x: CAST(floor(256 * CAST(x AS DOUBLE)) AS BIGINT)) AS e FROM embeddings
    WHERE vec_id IS NOT NULL AND embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
scored AS (
    SELECT q.vec_id AS query_id, c.vec_id, CAST(coalesce(list_sum(list_transform(range(1, len(q.e) + 1), lambda i: q.e[i] * c.e[i])), 0) AS BIGINT) AS score
    FROM v q JOIN v c ON q.vec_id <> c.vec_id AND len(q.e) = len(c.e) WHERE q.vec_id % 50 = 0)
SELECT query_id, CAST(k AS INTEGER) AS rank, vec_id, score
FROM (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS k FROM scored) WHERE k <= 5
"""


def op6_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    return tokenfile.token_digests(table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"), end_id=2)


def op8_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    pieces = packing.cut_pieces(table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"), end_id=1, digests=True)
    return packing.pack(materialize(pieces, "pieces"))


def op7_minhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    groups = neardup.near_duplicate_groups(table(spark, sf_dir, "documents"), percent=85)
    return groups.select("doc_id", "n_shingles", "component_id", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)).alias("kept"))


def op9_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.resample(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op10_external_shuffle(spark: SparkSession, sf_dir: str) -> DataFrame:
    dealt = sharding.shard_documents(table(spark, sf_dir, "documents"))
    return dealt.select("doc_id", "size", sharding.text_crc32().alias("text_crc32"), "law", "shard", "slot", "grown_shard")


OP7_SQL = r"""
WITH RECURSIVE split AS (
    SELECT doc_id, regexp_extract_all(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents),
runs AS (
    SELECT doc_id, list_distinct(CASE WHEN w IS NULL OR len(w) = 0 THEN [] WHEN len(w) < 5 THEN [array_to_string(w, ' ')]
        ELSE list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i + 4], ' ')) END) AS s FROM split),
items AS (SELECT doc_id, len(s) AS n, unnest(s) AS x FROM runs),
common AS (SELECT a.doc_id AS a, b.doc_id AS b, a.n AS na, b.n AS nb, count(*) AS k
    FROM items a JOIN items b ON a.x = b.x AND a.doc_id <> b.doc_id GROUP BY ALL),
links AS (SELECT a, b FROM common WHERE 100 * k >= 85 * (na + nb - k)),
reach(node, other) AS (SELECT doc_id, doc_id FROM documents UNION SELECT r.node, l.b FROM reach r JOIN links l ON r.other = l.a),
least AS (SELECT node, min(other) AS component_id FROM reach GROUP BY node)
SELECT doc_id, CAST(len(s) AS BIGINT) AS n_shingles, component_id, doc_id = component_id AS kept FROM runs JOIN least ON doc_id = node
"""


def queries() -> dict[str, Query]:
    named = [
        op1_language_id,
        op2_url_filter,
        op3_decontamination,
        op4_license_scan,
        op5_exact_top_k,
        op6_token_files,
        op7_minhash_near_dedup,
        op8_best_fit_packing,
        op9_quality_classifier,
        op10_external_shuffle,
    ]
    return {q.__name__: q for q in named}


def oracle_sql() -> dict[str, str]:
    return {"op2_url_filter": OP2_SQL, "op4_license_scan": _op4_sql(), "op5_exact_top_k": OP5_SQL, "op7_minhash_near_dedup": OP7_SQL}
