"""Queries over the corpus tables, one for each operator, and the SQL that checks them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import bpe, decontamination, jaccard_join, language_crf, licenses, mil_quality, ngram_trie, quality_rules, secrets, substring_dedup


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _docs(operator: Callable[[DataFrame], DataFrame]) -> Callable[[SparkSession, str], DataFrame]:
    return lambda spark, sf_dir: operator(table(spark, sf_dir, "documents"))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_ngram_trie": _docs(ngram_trie.query),
    "op2_language_crf": _docs(language_crf.query),
    "op3_byte_bpe": _docs(bpe.query),
    "op4_secret_scan": _docs(secrets.query),
    "op5_mil_quality": lambda spark, sf_dir: mil_quality.query(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels")),
    "op6_decontamination": lambda spark, sf_dir: decontamination.query(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark")),
    "op7_jaccard_join": _docs(jaccard_join.query),
    "op8_license_scan": _docs(licenses.query),
    "op9_quality_rules": _docs(quality_rules.query),
    "op10_substring_dedup": _docs(substring_dedup.query),
}

_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def _words(text: str, pattern: str) -> str:
    return f"regexp_extract_all(translate(coalesce({text}, ''), '{_UPPER}', '{_LOWER}'), '{pattern}')"


_ALNUM, _TOKEN = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", r"[^\x20\x09-\x0D]+"

ORACLES: dict[str, str] = {
    "op6_decontamination": f"""
WITH d AS (SELECT doc_id, {_words('text', _ALNUM)} AS w FROM documents),
b AS (SELECT item_id, {_words('text', _ALNUM)} AS w FROM benchmark),
bw AS (SELECT item_id, least(len(w), 13) AS n, unnest(range(1, len(w) - least(len(w), 13) + 2)) AS i, w FROM b WHERE len(w) > 0),
win AS (SELECT DISTINCT item_id, n, array_to_string(w[i:i+n-1], ' ') AS k FROM bw),
dw AS (SELECT doc_id, n, unnest(range(1, len(w) - n + 2)) AS i, w FROM d, (SELECT DISTINCT n FROM win) WHERE len(w) >= n),
hit AS (SELECT dw.doc_id, dw.i, dw.n, win.item_id FROM dw JOIN win ON win.n = dw.n AND array_to_string(dw.w[dw.i:dw.i+dw.n-1], ' ') = win.k),
word AS (SELECT DISTINCT doc_id, unnest(range(i, i + n)) AS p FROM hit),
nh AS (SELECT doc_id, count(*) AS n_hit FROM word GROUP BY doc_id),
it AS (SELECT doc_id, count(*) AS n_items, string_agg(id, ',' ORDER BY id) AS ids FROM (SELECT DISTINCT doc_id, item_id::VARCHAR AS id FROM hit) GROUP BY doc_id)
SELECT d.doc_id, len(d.w)::BIGINT AS n_words, coalesce(n_hit, 0)::BIGINT AS n_hit, coalesce(n_items, 0)::BIGINT AS n_items,
  sha256(coalesce(ids, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AND 20 * coalesce(n_hit, 0) >= len(d.w) AS contaminated
FROM d LEFT JOIN nh USING (doc_id) LEFT JOIN it USING (doc_id)""",
    "op7_jaccard_join": f"""
WITH RECURSIVE d AS (SELECT doc_id, {_words('text', _TOKEN)} AS w FROM documents),
s AS (SELECT doc_id, CASE WHEN len(w) = 0 THEN [] WHEN len(w) < 3 THEN [array_to_string(w, ' ')]
  ELSE list_distinct(list_transform(range(1, len(w) - 1), lambda i: w[i] || ' ' || w[i+1] || ' ' || w[i+2])) END AS s FROM d),
t AS (SELECT doc_id, unnest(s) AS g FROM s),
p AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS k FROM t a JOIN t b ON a.g = b.g AND a.doc_id < b.doc_id GROUP BY 1, 2),
l AS (SELECT a, b FROM p JOIN s x ON x.doc_id = a JOIN s y ON y.doc_id = b WHERE 100 * k >= 90 * (len(x.s) + len(y.s) - k)),
e AS (SELECT a, b FROM l UNION SELECT b, a FROM l),
r(x, y) AS (SELECT a, b FROM e UNION SELECT r.x, e.b FROM r JOIN e ON e.a = r.y),
m AS (SELECT x, min(y) AS y FROM r GROUP BY x)
SELECT doc_id, len(s)::BIGINT AS n_shingles, least(doc_id, coalesce(y, doc_id)) AS component_id FROM s LEFT JOIN m ON m.x = doc_id""",
    "op9_quality_rules": rf"""
WITH d AS (SELECT doc_id, coalesce(source, '') AS host, coalesce(text, '') AS t, regexp_extract_all(coalesce(text, ''), '{_TOKEN}') AS w FROM documents),
win AS (SELECT doc_id, unnest(range(1, len(w) - 1)) AS i, w FROM d WHERE len(w) >= 3),
k AS (SELECT doc_id, i, w[i] || ' ' || w[i+1] || ' ' || w[i+2] AS k FROM win),
rep AS (SELECT doc_id, i FROM k QUALIFY count(*) OVER (PARTITION BY doc_id, k) > 1),
nr AS (SELECT doc_id, count(DISTINCT p) AS n FROM (SELECT doc_id, unnest(range(i, i + 3)) AS p FROM rep) GROUP BY doc_id),
ln AS (SELECT doc_id, host, t, unnest(string_split(t, chr(10))) AS line FROM d),
lines AS (SELECT doc_id, host, t, line, len(regexp_extract_all(line, '{_TOKEN}')) AS n,
  regexp_replace(regexp_replace(lower(trim(line)), '\s+', ' ', 'g'), '\p{{Nd}}', '0', 'g') AS nline FROM ln WHERE len(trim(line)) > 0),
dup AS (SELECT doc_id, count(*) - count(DISTINCT line) AS n FROM lines WHERE n > 0 GROUP BY doc_id),
hosts AS (SELECT host, count(DISTINCT t) AS docs FROM d GROUP BY host),
freq AS (SELECT host, nline, count(DISTINCT t) AS df, min(doc_id) AS first FROM lines GROUP BY host, nline HAVING count(DISTINCT t) >= {quality_rules.MIN_LINE_DOCS}),
above AS (SELECT host, nline, first FROM freq JOIN hosts USING (host) WHERE df >= {quality_rules.MAX_LINE_SHARE} * docs),
gone AS (SELECT doc_id, sum(CASE WHEN first IS NOT NULL AND first <> doc_id THEN n ELSE 0 END) AS gone, sum(n) AS n FROM lines LEFT JOIN above USING (host, nline) GROUP BY doc_id),
m AS (SELECT d.doc_id, len(w)::BIGINT AS n_words, length(regexp_replace(t, '[\x20\x09-\x0D]', '', 'g'))::BIGINT AS word_chars,
  (length(t) - length(regexp_replace(t, '[#*$%&|<>]', '', 'g')))::BIGINT AS n_symbols, coalesce(dup.n, 0)::BIGINT AS n_dup_lines,
  coalesce(nr.n, 0)::BIGINT AS n_repeat_words, coalesce(gone.gone > {quality_rules.MAX_REMOVED_SHARE} * gone.n, false) AS bad
  FROM d LEFT JOIN nr USING (doc_id) LEFT JOIN dup USING (doc_id) LEFT JOIN gone USING (doc_id))
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words,
  n_words < {quality_rules.MIN_WORDS} OR 100 * n_repeat_words > {quality_rules.MAX_REPEATED_PERCENT} * n_words AS base_failed,
  NOT (n_words < {quality_rules.MIN_WORDS} OR 100 * n_repeat_words > {quality_rules.MAX_REPEATED_PERCENT} * n_words) AND NOT bad AS kept
FROM m""",
}
