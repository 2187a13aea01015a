"""One query for each text operator over its whole table, and the SQL that says the same where SQL can."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from roadmend.llm import classlm, decontaminate, mainhtml, mixing, pii, quality, simhash, urls, windows
from roadmend.llm import shard as sharding
from roadmend.llm.common import table


def op1_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.near_duplicates(table(spark, sf_dir, "documents"))


def op2_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.sampled(table(spark, sf_dir, "documents"))


def op3_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii.digest(pii.find(table(spark, sf_dir, "documents")))


def op4_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    return urls.judge(table(spark, sf_dir, "pages"))


def op5_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sharding.digest(sharding.shard(table(spark, sf_dir, "documents"), 24))


def op6_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return windows.cleaned(table(spark, sf_dir, "documents"))


def op7_class_lm(spark: SparkSession, sf_dir: str) -> DataFrame:
    return classlm.language_model(table(spark, sf_dir, "documents"))


def op8_main_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mainhtml.main_text(table(spark, sf_dir, "pages"))


def op9_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = decontaminate.decontaminate(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
    return decontaminate.digest(found)


def op10_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.judge(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_simhash": op1_simhash,
    "op2_mixing": op2_mixing,
    "op3_pii": op3_pii,
    "op4_url_filter": op4_url_filter,
    "op5_sharding": op5_sharding,
    "op6_substring_dedup": op6_substring_dedup,
    "op7_class_lm": op7_class_lm,
    "op8_main_text": op8_main_text,
    "op9_decontamination": op9_decontamination,
    "op10_quality": op10_quality,
}

#: The site rules and pattern rules of urls.py in SQL: LIKE over the same canonical string.
URL_SQL = """
WITH cut AS (
  SELECT page_id, CASE WHEN position('://' IN coalesce(url, '')) > 0 THEN substr(url, position('://' IN url) + 3) ELSE '' END AS rest FROM pages
), parts AS (
  SELECT page_id, translate(regexp_extract(rest, '^[^/?#]*'), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
         regexp_extract(substr(rest, length(regexp_extract(rest, '^[^/?#]*')) + 1), '^[^?#]*') AS path FROM cut
), rules(name, verdict, host_end, path_start) AS (
  VALUES ('com/', 'allow', '.com', '/'), ('example.com/en/', 'block', '.example.com', '/en/'), ('www.example.com/en/', 'allow', '.www.example.com', '/en/'),
         ('net/es/', 'block', '.net', '/es/'), ('net/fr/', 'block', '.net', '/fr/')
), globs(name, verdict, pattern) AS (
  VALUES {globs}
), by_site AS (
  SELECT page_id, arg_max(name, length(name)) AS name, arg_max(verdict, length(name)) AS verdict
  FROM parts p JOIN rules r ON ends_with('.' || p.host, r.host_end) AND starts_with(p.path, r.path_start) GROUP BY page_id
), by_glob AS (
  SELECT page_id, name, verdict FROM (
    SELECT page_id, name, verdict, row_number() OVER (PARTITION BY page_id ORDER BY length(name) DESC, name) AS k
    FROM parts p JOIN globs g ON '.' || p.host || '#' || p.path LIKE g.pattern WHERE p.host <> '' OR p.path <> '') WHERE k = 1
)
SELECT p.page_id, p.host, p.path, s.name AS rule, CASE WHEN s.name IS NULL THEN g.name END AS pattern, coalesce(s.verdict, g.verdict, 'allow') AS verdict
FROM parts p LEFT JOIN by_site s USING (page_id) LEFT JOIN by_glob g USING (page_id)
"""

#: Words of documents by the six separators, every window of 50 with the least document that holds it, and the words that none covers.
SUBSTRING_SQL = r"""
WITH d AS (SELECT doc_id, list_filter(string_split_regex(coalesce(text, ''), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS w FROM documents),
wins AS (SELECT doc_id, k, min(doc_id) OVER (PARTITION BY win) AS least FROM (SELECT doc_id, k, array_to_string(list_slice(w, k, k + 49), ' ') AS win FROM d, unnest(generate_series(1, len(w) - 49)) t(k))),
gone AS (SELECT DISTINCT doc_id, p FROM wins, unnest(generate_series(k, k + 49)) t(p) WHERE least < doc_id),
each AS (SELECT doc_id, unnest(w) AS word, generate_subscripts(w, 1) AS p FROM d),
kept AS (SELECT e.doc_id, count(g.p) AS n_removed, string_agg(word, ' ' ORDER BY p) FILTER (g.p IS NULL) AS text FROM each e LEFT JOIN gone g USING (doc_id, p) GROUP BY 1)
SELECT d.doc_id, cast(len(w) AS bigint) AS n_words, coalesce(n_removed, 0) AS n_removed, sha256(coalesce(text, '')) AS kept_sha256 FROM d LEFT JOIN kept USING (doc_id)
"""

#: Windows of both tables as joined words, met by equality; covered words are counted once.
BENCHMARK_SQL = r"""
WITH d AS (SELECT doc_id, list_filter(string_split_regex(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^0-9a-z\x{80}-\x{10FFFF}]+'), lambda x: x <> '') AS w FROM documents),
i AS (SELECT item_id, list_filter(string_split_regex(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^0-9a-z\x{80}-\x{10FFFF}]+'), lambda x: x <> '') AS w FROM benchmark),
asked AS (SELECT DISTINCT item_id, least(13, len(w)) AS n, array_to_string(list_slice(w, k, k + 12), ' ') AS win FROM i, unnest(generate_series(1, greatest(1, len(w) - 12))) t(k) WHERE len(w) > 0),
held AS (SELECT doc_id, k, n, array_to_string(list_slice(w, k, k + n - 1), ' ') AS win FROM d, (SELECT DISTINCT n FROM asked) s, unnest(generate_series(1, len(w) - n + 1)) t(k)),
hits AS (SELECT doc_id, k, h.n, item_id FROM held h JOIN asked a ON h.n = a.n AND h.win = a.win),
covered AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM hits, unnest(generate_series(k, k + n - 1)) t(p) GROUP BY 1),
named AS (SELECT doc_id, count(*) AS n_items, string_agg(item, ',' ORDER BY item) AS items FROM (SELECT DISTINCT doc_id, cast(item_id AS varchar) AS item FROM hits) GROUP BY 1)
SELECT d.doc_id, cast(len(w) AS bigint) AS n_words, coalesce(n_hit, 0) AS n_hit, coalesce(n_items, 0) AS n_items, sha256(coalesce(items, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AND 20 * coalesce(n_hit, 0) >= len(w) AS contaminated
FROM d LEFT JOIN covered USING (doc_id) LEFT JOIN named USING (doc_id)
"""

ORACLE_SQL: dict[str, str] = {
    "op6_substring_dedup": SUBSTRING_SQL,
    "op9_decontamination": BENCHMARK_SQL,
    "op4_url_filter": URL_SQL.format(globs=", ".join(f"('{r.name}', '{r.verdict}', '{r.glob.replace('*', '%')}')" for r in urls.PATTERNS)),
}
