"""Queries of the corpus operators, and SQL for those that SQL expresses."""

from privnn.llm.common import settle
from privnn.llm.extraction import op5_html_extraction
from privnn.llm.language import op7_language_id
from privnn.llm.mixing import op9_mixing
from privnn.llm.packing import op10_best_fit_packing
from privnn.llm.quality import op4_quality_rules, statistics
from privnn.llm.secrets import Models, op2_secret_scans, report, scan
from privnn.llm.simhash import op6_simhash_near_dedup
from privnn.llm.topk import OP8_SQL, op8_exact_top_k
from privnn.llm.toxicity import op1_toxicity
from privnn.llm.warc import OP3_SQL, op3_warc


def base_quality(spark, sf_dir: str):
    """The statistics of op4, without the method's verdict."""
    stats = settle(statistics(spark.read.parquet(f"{sf_dir}/documents.parquet")), "statistics")
    return stats.selectExpr("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_words < 50 or 100 * n_repeat_words > 50 * n_words as base_failed")


BASE_QUALITY_SQL = r"""
WITH d AS (SELECT doc_id, row_number() OVER () AS r, coalesce(text, '') AS t FROM documents),
w AS (SELECT *, regexp_extract_all(t, '[^\x20\x09-\x0D]+') AS w, list_filter(string_split(t, chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS lines FROM d),
g AS (SELECT r, i, w[i] AS a, w[i + 1] AS b, w[i + 2] AS c FROM (SELECT r, w, unnest(range(1, len(w) - 1)) AS i FROM w WHERE len(w) >= 3)),
n AS (SELECT r, i, count(*) OVER (PARTITION BY r, a, b, c) AS n FROM g),
p AS (SELECT r, count(DISTINCT i + k) AS n FROM n, range(3) t(k) WHERE n >= 2 GROUP BY r),
s AS (
  SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(length(array_to_string(w, '')) AS BIGINT) AS word_chars, CAST(len(regexp_extract_all(t, '[#*$%&|<>]')) AS BIGINT) AS n_symbols,
    CAST(len(lines) - len(list_distinct(lines)) AS BIGINT) AS n_dup_lines, coalesce(p.n, 0) AS n_repeat_words
  FROM w LEFT JOIN p USING (r)
)
SELECT *, n_words < 50 OR 100 * n_repeat_words > 50 * n_words AS base_failed FROM s
"""


def base_secrets(spark, sf_dir: str):
    """The counts of op2's fixed patterns."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    nothing = Models([0.0], [float("inf")] * 5)
    return report(scan(docs, nothing)).select("doc_id", "n_assign", "n_access", "n_hex")


BASE_SECRETS_SQL = r"""
WITH d AS (SELECT doc_id, coalesce(text, '') AS t FROM documents)
SELECT doc_id,
  CAST(len(list_filter(regexp_extract_all(t, '(?i:(password|passwd|secret|token|api_?key))["'']?\x20*[:=]\x20*["'']?([A-Za-z0-9+/_.=-]+)', 2), lambda x: length(x) >= 6)) AS BIGINT) AS n_assign,
  CAST(len(regexp_extract_all(t, 'AKIA[A-Z0-9]{16,}')) AS BIGINT) AS n_access, CAST(len(regexp_extract_all(t, '[0-9a-f]{24,}')) AS BIGINT) AS n_hex
FROM d
"""

QUERIES = {
    f.__name__: f
    for f in (
        op1_toxicity, op2_secret_scans, op3_warc, op4_quality_rules, op5_html_extraction, op6_simhash_near_dedup,
        op7_language_id, op8_exact_top_k, op9_mixing, op10_best_fit_packing, base_quality, base_secrets,
    )
}

ORACLE_SQL = {"op3_warc": OP3_SQL, "op8_exact_top_k": OP8_SQL, "base_quality": BASE_QUALITY_SQL, "base_secrets": BASE_SECRETS_SQL}
