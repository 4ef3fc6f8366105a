"""Queries opN_<name> over the given tables, and their SQL where SQL can express them."""

from __future__ import annotations

from collections.abc import Callable

from sharecube import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sharecube.llm import bpe, fm_dedup, langid, line_dedup, ngram_join, packing, rabitq, suffix_dedup, url_filter, wand


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = langid.identify(_table(spark, sf_dir, "documents"))
    return found.select("doc_id", F.coalesce(langid.fold() == 2, F.lit(False)).alias("held_out"), "lang_pred", "score")


def op2_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.encode_documents(_table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"))


def op3_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    kept = line_dedup.dedup_lines(_table(spark, sf_dir, "documents"), min_docs=10, keep="none")
    return kept.select("doc_id", "n_lines", "n_dropped", F.sha2("kept", 256).alias("kept_sha256"))


def op4_ngram_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ngram_join.link_documents(_table(spark, sf_dir, "documents"), n=3, percent=90).drop("row")


def op5_retrieval_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack_documents(_table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"), window=4096, final_id=2)


def op6_one_bit_neighbours(spark: SparkSession, sf_dir: str) -> DataFrame:
    return rabitq.search(_table(spark, sf_dir, "embeddings"), k=20, every=20)


def op7_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffix_dedup.dedup_substrings(_table(spark, sf_dir, "documents"), length=200)


def op8_exact_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    return wand.search(_table(spark, sf_dir, "documents"), k=10, every=20)


def op9_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    return url_filter.filter_urls(_table(spark, sf_dir, "pages")).select("page_id", "host", "path", "rule", "verdict")


def op10_fm_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fm_dedup.dedup_passages(_table(spark, sf_dir, "documents"), length=50)


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_language_id": op1_language_id,
    "op2_byte_bpe": op2_byte_bpe,
    "op3_line_dedup": op3_line_dedup,
    "op4_ngram_join": op4_ngram_join,
    "op5_retrieval_packing": op5_retrieval_packing,
    "op6_one_bit_neighbours": op6_one_bit_neighbours,
    "op7_suffix_dedup": op7_suffix_dedup,
    "op8_exact_topk": op8_exact_topk,
    "op9_url_filter": op9_url_filter,
    "op10_fm_dedup": op10_fm_dedup,
}

OP3_SQL = """
WITH lines AS (
    SELECT doc_id, unnest(string_split(coalesce(text, ''), chr(10))) AS line,
           generate_subscripts(string_split(coalesce(text, ''), chr(10)), 1) AS i
    FROM documents),
keyed AS (
    SELECT doc_id, i, line,
           translate(trim(line, chr(32) || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)),
                     'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS k
    FROM lines),
common AS (
    SELECT k FROM keyed WHERE k <> '' GROUP BY k HAVING count(DISTINCT doc_id) >= 10)
SELECT doc_id, count(*) AS n_lines, count(common.k) AS n_dropped,
       sha256(coalesce(string_agg(line, chr(10) ORDER BY i) FILTER (WHERE common.k IS NULL), '')) AS kept_sha256
FROM keyed LEFT JOIN common USING (k)
GROUP BY doc_id
"""

OP4_SQL = """
WITH RECURSIVE words AS (
    SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'),
                                      '[^\\x20\\x09-\\x0D]+') AS w
    FROM documents),
shingles AS (
    SELECT DISTINCT doc_id, array_to_string(w[i:i + 2], chr(32)) AS s
    FROM (SELECT doc_id, w, unnest(range(1, greatest(len(w) - 1, 2))) AS i FROM words WHERE len(w) > 0)),
sizes AS (SELECT doc_id, count(*) AS n FROM shingles GROUP BY doc_id),
common AS (
    SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS k
    FROM shingles a JOIN shingles b ON a.s = b.s AND a.doc_id < b.doc_id GROUP BY 1, 2),
links AS (
    SELECT x, y FROM common JOIN sizes p ON p.doc_id = x JOIN sizes q ON q.doc_id = y
    WHERE 100 * k >= 90 * (p.n + q.n - k)),
both_ways AS (SELECT x, y FROM links UNION ALL SELECT y, x FROM links),
reach AS (
    SELECT x, y FROM both_ways
    UNION
    SELECT reach.x, both_ways.y FROM reach JOIN both_ways ON reach.y = both_ways.x)
SELECT words.doc_id, coalesce(n, 0) AS n_shingles, least(words.doc_id, coalesce(m, words.doc_id)) AS component_id
FROM words LEFT JOIN sizes ON sizes.doc_id = words.doc_id
LEFT JOIN (SELECT x, min(y) AS m FROM reach GROUP BY x) r ON r.x = words.doc_id
"""

OP7_SQL = """
WITH raw AS (
    SELECT doc_id, hex(encode(coalesce(text, ''))) AS h FROM documents),
windows AS MATERIALIZED (
    SELECT doc_id, i, substring(h, 2 * i + 1, 400) AS w FROM (SELECT doc_id, h, unnest(range(0, length(h) // 2 - 199)) AS i FROM raw)),
repeated AS (
    SELECT doc_id, i FROM windows JOIN (SELECT w FROM windows GROUP BY w HAVING count(*) > 1) USING (w)),
bytes AS (
    SELECT doc_id, i, substring(h, 2 * i + 1, 2) AS b FROM (SELECT doc_id, h, unnest(range(0, length(h) // 2)) AS i FROM raw)),
gone AS (
    SELECT bytes.doc_id, bytes.i, b, coalesce(max(CASE WHEN repeated.i IS NOT NULL THEN 1 END) OVER (PARTITION BY bytes.doc_id ORDER BY bytes.i ROWS 199 PRECEDING), 0) AS g
    FROM bytes LEFT JOIN repeated ON repeated.doc_id = bytes.doc_id AND repeated.i = bytes.i),
runs AS (
    SELECT *, lag(g, 1, 0) OVER (PARTITION BY doc_id ORDER BY i) AS before FROM gone),
kept AS (
    SELECT doc_id, sum(g) AS n_removed, sum(CASE WHEN g > before THEN 1 ELSE 0 END) AS n_spans, string_agg(b, '' ORDER BY i) FILTER (WHERE g = 0) AS k
    FROM runs GROUP BY doc_id)
SELECT doc_id, CAST(length(h) // 2 AS BIGINT) AS n_bytes, CAST(coalesce(n_removed, 0) AS BIGINT) AS n_removed,
       CAST(coalesce(n_spans, 0) AS BIGINT) AS n_spans, sha256(unhex(coalesce(k, ''))) AS kept_sha256
FROM raw LEFT JOIN kept USING (doc_id)
"""

OP10_SQL = """
WITH words AS (
    SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+') AS w FROM documents),
places AS (
    SELECT doc_id, w, unnest(range(1, greatest(len(w) - 48, 1))) AS i FROM words WHERE len(w) >= 50),
windows AS (
    SELECT doc_id, i, array_to_string(w[i:i + 49], chr(32)) AS win FROM places),
firsts AS (
    SELECT win, min(doc_id) AS least FROM windows GROUP BY win),
gone AS (
    SELECT DISTINCT doc_id, unnest(range(i, i + 50)) AS i FROM windows JOIN firsts USING (win) WHERE doc_id > least),
each AS (
    SELECT doc_id, unnest(w) AS word, generate_subscripts(w, 1) AS i FROM words),
kept AS (
    SELECT doc_id, count(gone.i) AS n_removed,
           string_agg(word, chr(32) ORDER BY i) FILTER (WHERE gone.i IS NULL) AS kept
    FROM each LEFT JOIN gone USING (doc_id, i) GROUP BY doc_id)
SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, coalesce(n_removed, 0) AS n_removed,
       sha256(coalesce(kept, '')) AS kept_sha256
FROM words LEFT JOIN kept USING (doc_id)
"""

_LEVELS = "".join(
    f""",
level{k} AS MATERIALIZED (
    SELECT g.gram, (na + 4.0 * l.pa) / (ca + 4.0) AS pa, (nr + 4.0 * l.pr) / (cr + 4.0) AS pr, l.ratio AS below,
           ln(((na + 4.0 * l.pa) / (ca + 4.0)) / ((nr + 4.0 * l.pr) / (cr + 4.0))) AS ratio
    FROM counted g JOIN {f'level{k - 1}' if k else 'ground'} l ON l.gram = {'substring(g.gram, 2)' if k else "''"} WHERE g.k = {k})"""
    for k in range(4)
)
OP9_SQL = f"""
WITH parts AS (
    SELECT page_id, url, CASE WHEN strpos(url, '://') > 0 THEN substring(url, strpos(url, '://') + 3) END AS rest FROM pages),
hosts AS (
    SELECT page_id, coalesce(rest, url, '') AS s, coalesce(regexp_extract(rest, '^[^/?#]*'), '') AS raw, rest FROM parts),
paths AS (
    SELECT page_id, s, translate(raw, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
           regexp_extract(coalesce(substring(rest, length(raw) + 1), ''), '^[^?#]*') AS path
    FROM hosts),
ruled AS (
    SELECT *, CASE
        WHEN (host = 'example.net' OR host LIKE '%.example.net') AND path LIKE '/en/%' THEN 'example.net/en/'
        WHEN (host = 'example.com' OR host LIKE '%.example.com') AND path LIKE '/de/%' THEN 'example.com/de/'
        WHEN (host = 'org' OR host LIKE '%.org') AND path LIKE '/fr/%' THEN 'org/fr/'
        WHEN (host = 'net' OR host LIKE '%.net') AND path LIKE '/%' THEN 'net/' END AS rule
    FROM paths),
judged AS (
    SELECT *, CASE WHEN rule IN ('example.net/en/', 'org/fr/') THEN 'allow' WHEN rule IS NOT NULL THEN 'block' END AS verdict FROM ruled),
weighted AS MATERIALIZED (
    SELECT s, verdict = 'allow' AS accepted, count(*) AS n FROM judged WHERE verdict IS NOT NULL GROUP BY 1, 2),
texts AS MATERIALIZED (SELECT DISTINCT s FROM judged),
places AS MATERIALIZED (
    SELECT s, k, substring(repeat(chr(2), 3) || s, CAST(i + 3 - k AS INTEGER), CAST(k + 1 AS INTEGER)) AS gram, count(*) AS times
    FROM (SELECT s, unnest(range(1, length(s) + 1)) AS i FROM texts), range(0, 4) t(k) GROUP BY 1, 2, 3),
sums AS (
    SELECT k, gram, sum(CASE WHEN accepted THEN n * times ELSE 0 END) AS na, sum(CASE WHEN accepted THEN 0 ELSE n * times END) AS nr
    FROM places JOIN weighted USING (s) GROUP BY 1, 2),
contexts AS (
    SELECT k, substring(gram, 1, CAST(k AS INTEGER)) AS ctx, sum(na) AS ca, sum(nr) AS cr FROM sums GROUP BY 1, 2),
counted AS MATERIALIZED (
    SELECT sums.k, gram, CAST(na AS DOUBLE) AS na, CAST(nr AS DOUBLE) AS nr, CAST(ca AS DOUBLE) AS ca, CAST(cr AS DOUBLE) AS cr
    FROM sums JOIN contexts ON contexts.k = sums.k AND ctx = substring(gram, 1, CAST(sums.k AS INTEGER))),
ground AS (SELECT '' AS gram, CAST(1.0 / 256 AS DOUBLE) AS pa, CAST(1.0 / 256 AS DOUBLE) AS pr, CAST(0 AS DOUBLE) AS ratio){_LEVELS},
model AS (
    {' UNION ALL '.join(f"SELECT gram, CAST(round((ratio - below) * 1000000) AS BIGINT) AS step FROM level{k}" for k in range(4))}),
scores AS MATERIALIZED (
    SELECT s, CAST(sum(times * step) AS DOUBLE) / length(s) AS score FROM places JOIN model USING (gram) GROUP BY s),
means AS (
    SELECT accepted, sum(n * score) / sum(n) AS mean FROM weighted JOIN scores USING (s) GROUP BY accepted),
spreads AS (
    SELECT accepted, mean, sqrt(sum(n * (score - mean) ** 2) / sum(n)) AS sd
    FROM weighted JOIN scores USING (s) JOIN means USING (accepted) GROUP BY accepted, mean),
threshold AS (
    SELECT CASE WHEN a.sd + r.sd > 0 THEN (a.mean * r.sd + r.mean * a.sd) / (a.sd + r.sd) ELSE (a.mean + r.mean) / 2 END AS t
    FROM spreads a, spreads r WHERE a.accepted AND NOT r.accepted)
SELECT page_id, host, path, rule,
       coalesce(verdict, CASE WHEN score < (SELECT t FROM threshold) THEN 'block' ELSE 'allow' END) AS verdict
FROM judged LEFT JOIN scores USING (s)
"""

ORACLE_SQL: dict[str, str] = {"op9_url_filter": OP9_SQL, "op3_line_dedup": OP3_SQL, "op4_ngram_join": OP4_SQL, "op7_suffix_dedup": OP7_SQL, "op10_fm_dedup": OP10_SQL}
