"""One query for each operator over its whole table, and the SQL of those that SQL can express."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from kbforge.llm import linededup, maxent, mixing, nearsets, packing, personal, preference, quality, topk, urlfilter


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_line_alignment_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Lines of every document, how many go as common blocks of an earlier one, and the text that stays."""
    kept = linededup.without_common_blocks(_table(spark, sf_dir, "documents"))
    return kept.select("doc_id", "n_lines", "n_deleted", F.length("text").cast("long").alias("kept_chars"), F.sha2(F.col("text"), 256).alias("kept_sha256"))


def op2_url_filter_cascade(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every page's URL judged by the five rules, looked up in a Bloom filter cascade."""
    rules = spark.createDataFrame(list(urlfilter.RULES), "verdict string, host string, path string")
    return urlfilter.judge(_table(spark, sf_dir, "pages").select("page_id", "url"), rules).select("page_id", "host", "path", "rule", "verdict")


def op3_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents in sequences of at most 2048 tokens."""
    return packing.pack(_table(spark, sf_dir, "documents"))


def op4_quality_outliers(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Base rules and the verdict of the robust outlier test for every document."""
    return quality.verdicts(_table(spark, sf_dir, "documents"), "doc_id").select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "d2")


def op5_norm_bucketed_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The 20 largest integer inner products of every twentieth vector with all others."""
    v = topk.quantized(_table(spark, sf_dir, "embeddings"))
    return topk.top_k(v, v.where(F.pmod("id", F.lit(20)) == 0), 20)


def op6_maxent_scores(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Unigram and model log probability of every document; every fifth by checksum is held out."""
    return maxent.scores(_table(spark, sf_dir, "documents"))


def op7_pivotal_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Words that the mix takes of every document."""
    p = mixing.plan(_table(spark, sf_dir, "documents"))
    return p.select("doc_id", "size", "source_size", "target", (F.col("copies") * F.col("size")).cast("long").alias("taken"))


def op8_preference_format(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Conversations 2n and 2n + 1 as a preference pair: one prompt and two masked completions."""
    return preference.pairs(preference.alternate(_table(spark, sf_dir, "conversations")))


def op9_weak_supervision_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Personal data in every document: the base's counts and digest, and all spans."""
    p = personal.spans(_table(spark, sf_dir, "documents"))
    base = F.filter("spans", lambda s: s["base"])
    return p.select("doc_id", "n_email", "n_ip", "n_card", "n_phone", F.sha2(personal.joined(base), 256).alias("base_sha256"), personal.joined(F.col("spans")).alias("spans"))


def op10_ngram_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Components of all documents whose 3-word shingle sets have a Jaccard similarity of 0.9 or more."""
    return nearsets.joined(_table(spark, sf_dir, "documents"), 3, 90, 100)


QUERIES = {f.__name__: f for f in (op1_line_alignment_dedup, op2_url_filter_cascade, op3_best_fit_packing, op4_quality_outliers, op5_norm_bucketed_topk, op6_maxent_scores, op7_pivotal_mixing, op8_preference_format, op9_weak_supervision_pii, op10_ngram_jaccard_join)}

_OP2 = r"""
WITH u AS (SELECT page_id, CASE WHEN strpos(url, '://') > 0 THEN substr(url, strpos(url, '://') + 3) ELSE '' END AS rest FROM pages),
h AS (SELECT page_id, regexp_extract(rest, '^([^/?#]*)', 1) AS raw, rest FROM u),
p AS (SELECT page_id, translate(raw, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
             regexp_extract(substr(rest, length(raw) + 1), '^([^?#]*)', 1) AS path FROM h),
rules(verdict, rhost, rpath) AS (VALUES ('allow', 'com', '/'), ('block', 'example.com', '/en/'), ('allow', 'www.example.com', '/en/'), ('block', 'net', '/es/'), ('block', 'net', '/fr/')),
fit AS (SELECT p.page_id, host, path, rhost || rpath AS rule, verdict,
               row_number() OVER (PARTITION BY p.page_id ORDER BY length(rhost || rpath) DESC, length(rhost) DESC) AS k
        FROM p LEFT JOIN rules ON (host = rhost OR ends_with(host, '.' || rhost)) AND starts_with(path, rpath))
SELECT page_id, host, path, rule, coalesce(verdict, 'allow') AS verdict FROM fit WHERE k = 1
"""

_OP5 = """
WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: CAST(floor(64 * CAST(x AS DOUBLE)) AS BIGINT)) AS q FROM embeddings
           WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR isnan(x) OR isinf(x))) = 0),
s AS (SELECT a.vec_id AS query_id, b.vec_id AS vec_id, CAST(list_sum(list_transform(list_zip(a.q, b.q), lambda z: z[1] * z[2])) AS BIGINT) AS score
      FROM v a JOIN v b ON a.vec_id <> b.vec_id WHERE a.vec_id % 20 = 0),
r AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS k FROM s)
SELECT query_id, CAST(k AS INTEGER) AS rank, vec_id, score FROM r WHERE k <= 20
"""

_OP8 = r"""
WITH t AS (SELECT conv_id // 2 AS pair_id, conv_id % 2 AS side, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations),
n AS (SELECT *, row_number() OVER (PARTITION BY pair_id, side ORDER BY turn, role, text) AS k FROM t),
c AS (SELECT pair_id, count(*) FILTER (side = 0) AS nc, count(*) FILTER (side = 1) AS nr FROM n GROUP BY 1),
eq AS (SELECT a.pair_id, a.k FROM n a JOIN n b ON a.pair_id = b.pair_id AND a.k = b.k AND a.side = 0 AND b.side = 1 AND a.role = b.role AND a.text = b.text),
l AS (SELECT pair_id, max(k) AS k FROM (SELECT pair_id, k, row_number() OVER (PARTITION BY pair_id ORDER BY k) AS j FROM eq) WHERE k = j GROUP BY 1),
x AS (SELECT n.*, coalesce(l.k, 0) AS shared, '<|' || role || '|>' || chr(10) AS head, '<|' || role || '|>' || chr(10) || text || '<|end|>' || chr(10) AS turn_text FROM n LEFT JOIN l USING (pair_id)),
y AS (SELECT *, sum(length(turn_text)) OVER (PARTITION BY pair_id, side, k > shared ORDER BY k) AS stop FROM x),
z AS (SELECT *, (stop - length(turn_text) + length(head))::BIGINT || ':' || stop::BIGINT AS span FROM y)
SELECT c.pair_id AS pair_id, nc AS n_chosen, nr AS n_rejected, coalesce(max(shared), 0) AS n_shared,
  coalesce(string_agg(turn_text, '' ORDER BY k) FILTER (side = 0 AND k <= shared), '') AS prompt,
  coalesce(string_agg(turn_text, '' ORDER BY k) FILTER (side = 0 AND k > shared), '') AS chosen,
  coalesce(string_agg(turn_text, '' ORDER BY k) FILTER (side = 1 AND k > shared), '') AS rejected,
  coalesce(string_agg(span, ',' ORDER BY k) FILTER (side = 0 AND k > shared AND role = 'assistant'), '') AS chosen_mask,
  coalesce(string_agg(span, ',' ORDER BY k) FILTER (side = 1 AND k > shared AND role = 'assistant'), '') AS rejected_mask
FROM c JOIN z ON c.pair_id = z.pair_id GROUP BY 1, 2, 3
"""

_OP10 = r"""
WITH RECURSIVE w AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS ws FROM documents),
g AS (SELECT doc_id, CASE WHEN len(ws) = 0 THEN [] WHEN len(ws) < 3 THEN [array_to_string(ws, ' ')]
                     ELSE list_distinct(list_transform(range(1, len(ws) - 1), lambda i: ws[i] || ' ' || ws[i + 1] || ' ' || ws[i + 2])) END AS gs FROM w),
s AS (SELECT doc_id, unnest(gs) AS gram FROM g),
n AS (SELECT doc_id, len(gs) AS size FROM g),
o AS (SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS shared FROM s a JOIN s b ON a.gram = b.gram AND a.doc_id <> b.doc_id GROUP BY 1, 2),
l AS (SELECT x, y FROM o JOIN n p ON p.doc_id = x JOIN n q ON q.doc_id = y WHERE 100 * shared >= 90 * (p.size + q.size - shared)),
r(doc_id, reached) AS (SELECT doc_id, doc_id FROM n UNION SELECT r.doc_id, l.y FROM r JOIN l ON l.x = r.reached)
SELECT r.doc_id AS doc_id, max(n.size) AS n_shingles, min(reached) AS component_id FROM r JOIN n ON n.doc_id = r.doc_id GROUP BY 1
"""

ORACLES = {"op2_url_filter_cascade": _OP2, "op5_norm_bucketed_topk": _OP5, "op8_preference_format": _OP8, "op10_ngram_jaccard_join": _OP10}
