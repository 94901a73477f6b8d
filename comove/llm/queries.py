"""Queries and SQL of the training-data operators."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import decontaminate, fingerprint, hmm_lm, html_text, language_id, mixing, near_dedup, pii, quality, substring_dedup
from .stage import read


def op1_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return substring_dedup.dedup_substrings(read(spark, sf_dir, "documents"), texts=False)


def op2_personal_data(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii.find_personal_data(read(spark, sf_dir, "documents")).drop("found")


def op3_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.find_leaks(read(spark, sf_dir, "documents"), read(spark, sf_dir, "benchmark"))


def op4_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    return language_id.identify(read(spark, sf_dir, "documents"))


def op5_hmm_score(spark: SparkSession, sf_dir: str) -> DataFrame:
    return hmm_lm.score(read(spark, sf_dir, "documents"))


def op6_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_dedup.near_duplicates(read(spark, sf_dir, "documents"))


def op7_main_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html_text.extract(read(spark, sf_dir, "pages"))


def op8_mixture(spark: SparkSession, sf_dir: str) -> DataFrame:
    made = mixing.plan(read(spark, sf_dir, "documents"))
    return made.selectExpr("doc_id", "size", "source_size", "target", "taken", "array_join(transform(pieces, p -> concat(p.copy, ':', p.words, '@', p.shard)), ',') as pieces")


def op9_fingerprint(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fingerprint.compare_edited(read(spark, sf_dir, "documents"))


def op10_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.score(read(spark, sf_dir, "documents"), read(spark, sf_dir, "labels"))


def exact_personal_data(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The base counts of op2, which SQL can recount."""
    return op2_personal_data(spark, sf_dir).select("doc_id", "n_email", "n_ip", "n_card", "n_phone")


def exact_mixture(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The sizes and targets of op8, which SQL can recompute (targets in whole words)."""
    return op8_mixture(spark, sf_dir).select("doc_id", "size", "source_size", F.floor(F.col("target") + 0.5).cast("long").alias("target_words"))


def exact_fingerprint(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The lengths and edited texts of op9, which SQL can make."""
    return op9_fingerprint(spark, sf_dir).select("doc_id", "n_chars", "edited_sha256")


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_substring_dedup": op1_substring_dedup,
    "op2_personal_data": op2_personal_data,
    "op3_decontamination": op3_decontamination,
    "op4_language": op4_language,
    "op5_hmm_score": op5_hmm_score,
    "op6_near_duplicates": op6_near_duplicates,
    "op7_main_text": op7_main_text,
    "op8_mixture": op8_mixture,
    "op9_fingerprint": op9_fingerprint,
    "op10_quality": op10_quality,
    "exact_personal_data": exact_personal_data,
    "exact_mixture": exact_mixture,
    "exact_fingerprint": exact_fingerprint,
}
_WORDS = "regexp_extract_all({0}, '[^\\x20\\x09-\\x0D]+')"

_OP1 = f"""
WITH w AS (SELECT doc_id, {_WORDS.format("coalesce(text, '')")} AS words FROM documents),
starts AS (SELECT doc_id, words, unnest(range(1, len(words) - 18)) AS i FROM w),
ranked AS (SELECT doc_id, i, row_number() OVER (PARTITION BY array_to_string(words[i:i + 19], ' ') ORDER BY doc_id, i) AS place FROM starts),
gone AS (SELECT DISTINCT doc_id, i + o AS p FROM (SELECT doc_id, i, unnest(range(0, 20)) AS o FROM ranked WHERE place > 1)),
tokens AS (SELECT doc_id, unnest(words) AS word, unnest(range(1, len(words) + 1)) AS p FROM w),
kept AS (SELECT t.doc_id, string_agg(t.word, ' ' ORDER BY t.p) FILTER (g.p IS NULL) AS text, count(g.p) AS n_removed FROM tokens t LEFT JOIN gone g ON t.doc_id = g.doc_id AND t.p = g.p GROUP BY 1)
SELECT w.doc_id, CAST(len(w.words) AS BIGINT) AS n_words, CAST(coalesce(k.n_removed, 0) AS BIGINT) AS n_removed, sha256(coalesce(k.text, '')) AS kept_sha256 FROM w LEFT JOIN kept k ON w.doc_id = k.doc_id
"""

_LOWER = "translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"

_OP6 = f"""
WITH RECURSIVE w AS (SELECT doc_id, {_WORDS.format(_LOWER)} AS words FROM documents),
s AS MATERIALIZED (
  SELECT DISTINCT doc_id, array_to_string(words[i:i + 4], ' ') AS g FROM (SELECT doc_id, words, unnest(range(1, greatest(len(words) - 3, 2))) AS i FROM w WHERE len(words) > 0)),
n AS MATERIALIZED (SELECT doc_id, count(*) AS n FROM s GROUP BY 1),
common AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS k FROM s a JOIN s b ON a.g = b.g AND a.doc_id > b.doc_id GROUP BY 1, 2),
links AS MATERIALIZED (SELECT a, b FROM common JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE 100 * k >= 85 * (x.n + y.n - k)),
edges AS MATERIALIZED (SELECT a, b FROM links UNION SELECT b, a FROM links),
reach AS (SELECT a AS node, b AS other FROM edges UNION SELECT r.node, e.b FROM reach r JOIN edges e ON r.other = e.a),
least AS (SELECT node, min(other) AS low FROM reach GROUP BY 1)
SELECT d.doc_id, CAST(coalesce(n.n, 0) AS BIGINT) AS n_shingles, least(d.doc_id, coalesce(l.low, d.doc_id)) AS component_id, d.doc_id = least(d.doc_id, coalesce(l.low, d.doc_id)) AS kept
FROM documents d LEFT JOIN n ON n.doc_id = d.doc_id LEFT JOIN least l ON l.node = d.doc_id
"""

_DIGITS = "regexp_replace({0}, '[^0-9]', '', 'g')"
_LUHN = "list_sum(list_transform(range(1, len(d) + 1), lambda i: CASE WHEN i % 2 = 1 THEN CAST(substr(reverse(d), i, 1) AS INTEGER) ELSE CAST(substr(reverse(d), i, 1) AS INTEGER) * 2 - 9 * CAST(substr(reverse(d), i, 1) > '4' AS INTEGER) END)) % 10 = 0"

_OP2 = f"""
WITH t AS (SELECT row_number() OVER () AS r, doc_id, coalesce(text, '') AS text FROM documents),
card AS (SELECT r, count(*) FILTER (len(d) BETWEEN 12 AND 19 AND {_LUHN}) AS n FROM (SELECT r, {_DIGITS.format("unnest(regexp_extract_all(text, '[0-9]([ -]?[0-9])+'))")} AS d FROM t) WHERE len(d) < 20 GROUP BY 1),
phone AS (SELECT r, count(*) FILTER (len(d) BETWEEN 9 AND 15) AS n FROM (SELECT r, {_DIGITS.format("unnest(regexp_extract_all(text, '[+][0-9][ ().0-9-]+[0-9]'))")} AS d FROM t) GROUP BY 1),
ip AS (SELECT r, count(*) FILTER (len(list_filter(string_split(x, '.'), lambda p: len(ltrim(p, '0')) > 3 OR len(ltrim(p, '0')) = 3 AND ltrim(p, '0') > '255')) = 0) AS n FROM (SELECT r, unnest(regexp_extract_all(text, '[0-9]+([.][0-9]+)([.][0-9]+)([.][0-9]+)')) AS x FROM t) GROUP BY 1)
SELECT t.doc_id, CAST(len(regexp_extract_all(t.text, '[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+([.][A-Za-z0-9-]+)+')) AS BIGINT) AS n_email, coalesce(ip.n, 0) AS n_ip, coalesce(card.n, 0) AS n_card, coalesce(phone.n, 0) AS n_phone
FROM t LEFT JOIN ip ON ip.r = t.r LEFT JOIN card ON card.r = t.r LEFT JOIN phone ON phone.r = t.r
"""

#: Sharing by rounds: whatever is above its cap is set to it and the rest is shared again.
_OP8 = f"""
WITH RECURSIVE d AS (SELECT doc_id, source, CAST(len({_WORDS.format("coalesce(text, '')")}) AS BIGINT) AS size FROM documents),
s AS (SELECT source, CAST(sum(size) AS BIGINT) AS source_size, row_number() OVER (ORDER BY source NULLS LAST) - 1 AS place FROM d GROUP BY 1),
w AS MATERIALIZED (SELECT *, [5.0, 2.0, 1.0][place % 3 + 1] AS weight, 2.0 * source_size AS cap FROM s),
rounds AS (
  SELECT 0 AS n, place, weight, cap, CAST(NULL AS DOUBLE) AS fixed, (SELECT 1.5 * sum(source_size) FROM w) AS total FROM w
  UNION ALL
  SELECT n + 1, place, weight, cap, CASE WHEN fixed IS NULL AND CAST(rest AS DOUBLE) * weight / free > cap THEN cap ELSE fixed END, total
  FROM (SELECT *, total - coalesce(sum(fixed) OVER (PARTITION BY n), 0) AS rest, sum(weight) FILTER (fixed IS NULL) OVER (PARTITION BY n) AS free FROM rounds)
  WHERE n < (SELECT count(*) FROM w) + 1 AND free > 0),
last AS (SELECT *, total - coalesce(sum(fixed) OVER (), 0) AS rest, sum(weight) FILTER (fixed IS NULL) OVER () AS free FROM rounds WHERE n = (SELECT max(n) FROM rounds)),
goal AS (SELECT place, coalesce(fixed, CAST(rest AS DOUBLE) * weight / free) AS target FROM last)
SELECT d.doc_id, d.size, w.source_size, CAST(floor(goal.target + 0.5) AS BIGINT) AS target_words FROM d JOIN w ON d.source IS NOT DISTINCT FROM w.source JOIN goal ON goal.place = w.place
"""

_OP9 = """
WITH t AS (SELECT doc_id, coalesce(text, '') AS text, len(coalesce(text, '')) AS n FROM documents),
o AS (SELECT *, coalesce(lead(text) OVER (ORDER BY doc_id DESC), first_value(text) OVER (ORDER BY doc_id DESC)) AS after FROM t)
SELECT doc_id, CAST(n AS BIGINT) AS n_chars, sha256(substr(text, 1, CAST(n - n // 2 AS BIGINT)) || substr(after, 1, CAST(n // 2 AS BIGINT))) AS edited_sha256 FROM o
"""

#: The other operators learn, hash or parse in ways that SQL has no words for; tests hold
#: them against brute force.
ORACLES: dict[str, str] = {"op1_substring_dedup": _OP1, "op6_near_duplicates": _OP6, "exact_personal_data": _OP2, "exact_mixture": _OP8, "exact_fingerprint": _OP9}
