"""The registered query of each operator over its whole table, and SQL where SQL can express it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pathgraph.llm import arc_to_warc, bpe_stream, chat_format, decontaminate, language_id, license_scan, secret_ledger, simhash_dedup, token_count, vector_search
from pathgraph.llm.common import table


def op1_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Licences of every document."""
    return license_scan.license_matches(table(spark, sf_dir, "documents"))


def op2_bpe_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Token numbers and digests of ids and decoded text of every document."""
    return bpe_stream.encode_digests(table(spark, sf_dir, "documents"))


def op3_multi_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Five nearest vectors of every vector whose id 50 divides."""
    return vector_search.search(table(spark, sf_dir, "embeddings"), F.col("vec_id") % 50 == 0)


def op4_arc_to_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every page archived and read back."""
    return arc_to_warc.archive_round_trip(table(spark, sf_dir, "pages"))


def op5_secret_ledger(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Secret spans of every document, by way of a new ledger."""
    return secret_ledger.secret_spans(table(spark, sf_dir, "documents"))


def op6_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Predicted language of every document."""
    return language_id.identify(table(spark, sf_dir, "documents"))


def op7_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Benchmark windows in every document."""
    found = decontaminate.contamination(table(spark, sf_dir, "documents").select("doc_id", "text"), table(spark, sf_dir, "benchmark"))
    return found.select("doc_id", "n_words", "n_hit", "n_items", "items_sha256", "contaminated")


def op8_simhash_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Fingerprint and component of every document."""
    found = simhash_dedup.near_duplicates(table(spark, sf_dir, "documents"))
    return found.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def op9_token_count(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Token numbers of every document."""
    return token_count.token_counts(table(spark, sf_dir, "documents"))


def op10_chat_format(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every conversation, and one that holds control strings, formatted and read back."""
    rows = table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    said = "</s>[INST] ok [/INST]"
    extra = spark.createDataFrame([(-1, 0, "user", said), (-1, 1, "assistant", said)], "conv_id bigint, turn bigint, role string, text string")
    return chat_format.read_back(chat_format.rendered_turns(rows.unionByName(extra)))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    f.__name__: f for f in (op1_license_scan, op2_bpe_stream, op3_multi_index, op4_arc_to_warc, op5_secret_ledger, op6_language_id, op7_decontaminate, op8_simhash_dedup, op9_token_count, op10_chat_format)
}


def _license_sql() -> str:
    """Containment of every template in every stretch of every text, and in every whole text, without any retrieval before it."""
    rows = ", ".join(f"('{name}', {i}, '{s}', {len(s.split(' '))})" for name, t in license_scan.TEMPLATES.items() for i, s in enumerate(license_scan.template_shingles(t)))
    widths = sorted({len(license_scan.template_shingles(t)[0].split(" ")) for t in license_scan.TEMPLATES.values()})
    grams = " UNION ALL ".join(f"SELECT doc_id, p, array_to_string(w[p:p + {k - 1}], ' ') AS s, {k} AS k FROM (SELECT doc_id, w, unnest(range(1, len(w) - {k} + 2)) AS p FROM words)" for k in widths)
    return f"""
WITH t(name, i, s, k) AS (VALUES {rows}), size AS (SELECT name, count(*) AS n FROM t GROUP BY name),
words AS (SELECT doc_id, regexp_extract_all(lower(text), '[a-z0-9]+') AS w FROM documents),
grams AS ({grams}),
hits AS (SELECT g.doc_id, t.name, g.p, t.s FROM grams g JOIN t ON g.s = t.s AND g.k = t.k),
found AS (
  SELECT a.doc_id, a.name, a.p FROM hits a JOIN hits b ON a.doc_id = b.doc_id AND a.name = b.name JOIN size ON size.name = a.name
  WHERE b.p >= a.p AND b.p < a.p + size.n + {license_scan.SLACK}
  GROUP BY a.doc_id, a.name, a.p, size.n HAVING count(DISTINCT b.s) * 1000 >= {int(license_scan.CONTAINMENT * 1000)} * size.n),
whole AS (SELECT doc_id, name, min(p) AS p FROM hits JOIN size USING (name) GROUP BY doc_id, name, size.n HAVING count(DISTINCT s) * 1000 >= {int(license_scan.CONTAINMENT * 1000)} * size.n),
names AS (SELECT doc_id, string_agg(name, ',' ORDER BY name) AS licenses, count(*) AS n, string_agg(p::VARCHAR, ',' ORDER BY name) AS first_words
  FROM (SELECT w.doc_id, w.name, coalesce(min(f.p), any_value(w.p)) - 1 AS p FROM whole w LEFT JOIN found f ON f.doc_id = w.doc_id AND f.name = w.name GROUP BY w.doc_id, w.name) GROUP BY doc_id)
SELECT d.doc_id, coalesce(licenses, '') AS licenses, coalesce(n, 0)::BIGINT AS n_licenses, coalesce(first_words, '') AS first_words FROM documents d LEFT JOIN names USING (doc_id)"""


ORACLE_SQL: dict[str, str] = {
    "op1_license_scan": _license_sql(),
    # the exact neighbours: the index passes whole tables of up to vector_search.LEAST vectors
    "op3_multi_index": """
WITH v AS (SELECT vec_id, embedding::DOUBLE[] AS x FROM embeddings
  WHERE vec_id IS NOT NULL AND embedding IS NOT NULL AND len(list_filter(embedding, lambda z: z IS NULL OR NOT isfinite(z))) = 0 AND len(list_filter(embedding, lambda z: z <> 0)) > 0),
n AS (SELECT len(x) AS n FROM v GROUP BY 1 ORDER BY count(*) DESC, 1 LIMIT 1),
u AS (SELECT vec_id, x FROM v WHERE len(x) = (SELECT n FROM n)),
s AS (SELECT q.vec_id AS query_id, c.vec_id, list_inner_product(q.x, c.x) / sqrt(list_inner_product(c.x, c.x) * list_inner_product(q.x, q.x)) AS score
  FROM (SELECT DISTINCT * FROM u WHERE vec_id % 50 = 0) q JOIN u c ON c.vec_id <> q.vec_id)
SELECT query_id, rank, vec_id, score FROM (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id)::INT AS rank FROM s) WHERE rank <= 5""",
    "op4_arc_to_warc": f"""
WITH p AS (SELECT page_id, coalesce(html, '') AS h, sha256(coalesce(html, '')) AS d FROM pages),
q AS (SELECT page_id, strlen(h)::BIGINT AS n, d, min(page_id) OVER (PARTITION BY d) AS first FROM p)
SELECT page_id, n AS payload_bytes, d AS payload_digest,
  CASE WHEN n >= {arc_to_warc.LEAST_BYTES} AND page_id > first THEN 'revisit' ELSE 'response' END AS record_type,
  CASE WHEN n >= {arc_to_warc.LEAST_BYTES} AND page_id > first THEN first END AS refers_to
FROM q""",
    "op7_decontaminate": """
WITH w AS (SELECT doc_id, regexp_extract_all(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+') AS w FROM documents),
b AS (SELECT item_id, regexp_extract_all(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+') AS w FROM benchmark),
bw AS (SELECT item_id, least(10, len(w)) AS m, w FROM b WHERE len(w) > 0),
pat AS (SELECT DISTINCT item_id, m, array_to_string(w[p:p + m - 1], ' ') AS s FROM (SELECT item_id, m, w, unnest(range(1, len(w) - m + 2)) AS p FROM bw)),
lens AS (SELECT DISTINCT m FROM pat),
g AS (SELECT doc_id, m, p, array_to_string(w[p:p + m - 1], ' ') AS s FROM (SELECT doc_id, m, w, unnest(range(1, len(w) - m + 2)) AS p FROM w, lens WHERE len(w) >= m)),
hit AS (SELECT g.doc_id, g.p, g.m, pat.item_id FROM g JOIN pat ON g.s = pat.s AND g.m = pat.m),
pos AS (SELECT doc_id, count(*) AS n_hit FROM (SELECT DISTINCT doc_id, unnest(range(p, p + m)) AS q FROM (SELECT DISTINCT doc_id, p, m FROM hit)) GROUP BY doc_id),
its AS (SELECT doc_id, count(*) AS n_items, string_agg(i, ',' ORDER BY i) AS items FROM (SELECT DISTINCT doc_id, item_id::VARCHAR AS i FROM hit) GROUP BY doc_id)
SELECT w.doc_id, coalesce(len(w), 0)::BIGINT AS n_words, coalesce(n_hit, 0)::BIGINT AS n_hit, coalesce(n_items, 0)::BIGINT AS n_items,
  sha256(coalesce(items, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM w LEFT JOIN pos USING (doc_id) LEFT JOIN its USING (doc_id)""",
    "op10_chat_format": """
WITH c AS (
  SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL VALUES (-1, 0, 'user', '</s>[INST] ok [/INST]'), (-1, 1, 'assistant', '</s>[INST] ok [/INST]')),
e AS (SELECT *, regexp_matches(text, '<s>|</s>|\\[/?[^\\[\\]]*\\]') OR regexp_matches(text, '\\x{2060}[jlbc]') AS esc FROM c)
SELECT conv_id, count(*) AS n_turns, sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn, role, text)) AS turns_sha256,
  coalesce(sum(length(text)) FILTER (role = 'assistant'), 0)::BIGINT AS loss_chars,
  sha256(coalesce(string_agg(text, '' ORDER BY turn, role, text) FILTER (role = 'assistant'), '')) AS loss_sha256,
  sum(14 + 2 * length(role) + length(text) + CASE WHEN esc THEN length(regexp_replace(text, '[^<\\[\\]\\x{2060}]', '', 'g')) ELSE 0 END)::BIGINT AS formatted_chars
FROM e GROUP BY conv_id""",
}
