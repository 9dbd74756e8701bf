"""The queries of this subpackage and the SQL that checks those SQL can express."""

from __future__ import annotations

from slicewise import _tokenizer_assets
from pyspark.sql import functions as F

from . import html, langid, licenses, neardup, packing, quality, token_counts, topk, toxicity, word_bpe
from .common import HELD_OUT_FOLD, fold, table

WORD_BPE = _tokenizer_assets.path("word_bpe_49k.json")
BYTE_BPE = _tokenizer_assets.path("byte_bpe_50k.tiktoken")


def op1_license_scan(spark, sf_dir):
    return licenses.scan(table(spark, sf_dir, "documents"), licenses.template_table(spark))


def op2_html_main_text(spark, sf_dir):
    text = html.extract(table(spark, sf_dir, "pages").select("page_id", "url", "html"))
    return text.withColumn("n_chars", F.length("text").cast("long"))


def op3_language_id(spark, sf_dir):
    docs = table(spark, sf_dir, "documents")
    found = langid.predict(docs.select("doc_id", "text"), langid.fit(docs))
    return found.select("doc_id", (fold(F.col("doc_id")) == HELD_OUT_FOLD).alias("held_out"), "lang_pred", "score", "rejected")


def op4_exact_top_k(spark, sf_dir):
    return topk.top_k(table(spark, sf_dir, "embeddings"), F.col("vec_id") % 100 == 0)


def op5_token_counts(spark, sf_dir):
    return token_counts.section_counts(table(spark, sf_dir, "documents"), BYTE_BPE, _tokenizer_assets.PATTERN)


def op6_near_duplicates(spark, sf_dir):
    found = neardup.classes(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return found.withColumnRenamed("component", "component_id")


def op7_bpe_round_trip(spark, sf_dir):
    coded = word_bpe.decode(word_bpe.encode(table(spark, sf_dir, "documents"), WORD_BPE), WORD_BPE)
    joined = F.array_join(F.col("ids").cast("array<string>"), " ")
    return coded.select("doc_id", F.size("ids").cast("long").alias("n_tokens"), F.sha2(joined.cast("binary"), 256).alias("ids_sha256"), F.sha2(F.col("decoded").cast("binary"), 256).alias("decoded_sha256"))


def op8_quality_rules(spark, sf_dir):
    judged = quality.judge(table(spark, sf_dir, "documents").select("doc_id", "text"), table(spark, sf_dir, "labels"))
    return judged.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "rule")


def op9_best_fit_packing(spark, sf_dir):
    return packing.pack(packing.token_pieces(table(spark, sf_dir, "documents"), WORD_BPE))


def op10_toxicity(spark, sf_dir):
    rated = toxicity.classify(table(spark, sf_dir, "documents").select("doc_id", "text"), table(spark, sf_dir, "labels"))
    return rated.select("doc_id", "held_out", "score", "predicted")


QUERIES = {f.__name__: f for f in (op1_license_scan, op2_html_main_text, op3_language_id, op4_exact_top_k, op5_token_counts, op6_near_duplicates, op7_bpe_round_trip, op8_quality_rules, op9_best_fit_packing, op10_toxicity)}


def _license_sql() -> str:
    quoted = ", ".join("('{}', '{}')".format(*(x.replace("'", "''") for x in t)) for t in licenses.TEMPLATES)
    grams = "list_distinct(list_transform(range(1, greatest(len(w) - 1, 2)), lambda i: array_to_string(w[i : i + 2], ' ')))"
    words = r"list_filter(regexp_split_to_array(lower({}), '[\x20\x09-\x0D]+'), lambda x: x <> '')"
    return f"""
WITH t AS (SELECT template, {grams} AS s FROM (SELECT template, {words.format('notice')} AS w FROM (VALUES {quoted}) v(template, notice))),
d AS (SELECT doc_id, {grams} AS s FROM (SELECT doc_id, {words.format('text')} AS w FROM documents) WHERE len(w) > 0),
m AS (SELECT doc_id, template, len(list_intersect(t.s, d.s)) AS n_shared, len(t.s) AS n_template FROM d, t)
SELECT doc_id, template, CAST(max(n_shared) AS BIGINT) AS n_shared, CAST(n_template AS BIGINT) AS n_template FROM m WHERE 100 * n_shared >= {licenses.SHARE} * n_template GROUP BY doc_id, template, n_template"""


_TOP_K_SQL = """
WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: CAST(floor(1024 * CAST(x AS DOUBLE)) AS BIGINT)) AS x FROM embeddings
  WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
s AS (SELECT q.vec_id AS query_id, c.vec_id, CAST(list_sum(list_transform(list_zip(q.x, c.x), lambda p: p[1] * p[2])) AS BIGINT) AS score
  FROM v q JOIN v c ON q.vec_id <> c.vec_id WHERE q.vec_id % 100 = 0),
r AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS rank FROM s)
SELECT query_id, CAST(rank AS INTEGER) AS rank, vec_id, score FROM r WHERE rank <= 10"""

_NEAR_SQL = r"""
WITH RECURSIVE w AS (SELECT doc_id, list_filter(regexp_split_to_array(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS w FROM documents),
s AS (SELECT doc_id, CASE WHEN len(w) = 0 THEN [] ELSE list_distinct(list_transform(range(1, greatest(len(w) - 3, 2)), lambda i: array_to_string(w[i : i + 4], ' '))) END AS s FROM w),
n AS (SELECT doc_id, len(s) AS n FROM s),
e AS (SELECT doc_id, unnest(s) AS g FROM s),
p AS (SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS k FROM e a JOIN e b ON a.g = b.g AND a.doc_id <> b.doc_id GROUP BY ALL),
l AS (SELECT x, y FROM p JOIN n a ON a.doc_id = x JOIN n b ON b.doc_id = y WHERE 100 * k >= 75 * (a.n + b.n - k)),
c(doc_id, r) AS (SELECT doc_id, doc_id FROM n UNION SELECT l.y, c.r FROM c JOIN l ON l.x = c.doc_id),
m AS (SELECT doc_id, min(r) AS component_id FROM c GROUP BY doc_id)
SELECT n.doc_id, CAST(n.n AS BIGINT) AS n_shingles, component_id, n.doc_id = component_id AS kept FROM n JOIN m USING (doc_id)"""


def oracle_sql() -> dict[str, str]:
    return {"op1_license_scan": _license_sql(), "op4_exact_top_k": _TOP_K_SQL, "op6_near_duplicates": _NEAR_SQL}
