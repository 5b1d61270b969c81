"""The queries of the training-data operators: each applies one operator with its production parameters to its whole table."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nestjoin.llm import decontamination, html_text, lm_score, mixing, quality_classifier, quality_rules, simhash, tokens, toxicity, url_filter
from nestjoin.llm.common import table

#: The rules of the URL query.
URL_RULES = [("allow", "com/"), ("block", "example.com/en/"), ("allow", "www.example.com/en/"), ("block", "net/es/"), ("block", "net/fr/")]

Query = Callable[[SparkSession, str], DataFrame]


def tokenizer_path(name: str = "byte_bpe_50k.json") -> str:
    from nestjoin import _tokenizer_assets

    return str(_tokenizer_assets.path(name))


def op1_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return tokens.token_counts(table(spark, sf_dir, "documents"), tokenizer_path())


def op2_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_rules.quality_verdicts(table(spark, sf_dir, "documents"))


def op3_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix(table(spark, sf_dir, "documents"))


def op4_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    return url_filter.url_verdicts(table(spark, sf_dir, "pages"), URL_RULES)


def op5_html_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html_text.main_text(table(spark, sf_dir, "pages"))


def op6_lm_score(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lm_score.backoff_scores(table(spark, sf_dir, "documents"), min_count=1)


def op7_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_classifier.quality_scores(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op8_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontamination.decontaminate(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op9_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.near_duplicates(table(spark, sf_dir, "documents"))


def op10_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity.toxicity_scores(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def quality_base_columns(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Of the quality rules what SQL can say: counts and the base verdict."""
    return op2_quality_rules(spark, sf_dir).select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed")


def mixing_targets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Of the mix what SQL can say: sizes, and targets to a hundredth of a word."""
    return op3_mixing(spark, sf_dir).select("doc_id", "size", "source_size", F.round("target", 2).alias("target"))


def url_rule_columns(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Of the URL filter what SQL can say: host, path, rule and the verdicts that rules give."""
    return op4_url_filter(spark, sf_dir).select("page_id", "host", "path", "rule", F.when(F.col("rule").isNotNull(), F.col("verdict")).alias("ruled"))


def queries() -> dict[str, Query]:
    return {f.__name__: f for f in (quality_base_columns, mixing_targets, url_rule_columns, op1_token_counts, op2_quality_rules, op3_mixing, op4_url_filter, op5_html_text, op6_lm_score, op7_quality_classifier, op8_decontamination, op9_simhash, op10_toxicity)}


# --- the same rows in SQL --------------------------------------------------------------------------------------------

_LOWER = "translate(coalesce({}, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
_SPACED = r"regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')"
_TERMS = r"regexp_extract_all({}, '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+')"

QUALITY_BASE = rf"""
WITH d AS (SELECT row_number() OVER () AS r, doc_id, coalesce(text, '') AS t, {_SPACED} AS w FROM documents),
word AS (SELECT r, unnest(w) AS x, generate_subscripts(w, 1) AS i FROM d),
gram AS (SELECT r, i, x || ' ' || lead(x, 1) OVER p || ' ' || lead(x, 2) OVER p AS g FROM word WINDOW p AS (PARTITION BY r ORDER BY i)),
twice AS (SELECT r, i FROM (SELECT r, i, count(*) OVER (PARTITION BY r, g) AS n FROM gram WHERE g IS NOT NULL) WHERE n > 1),
rep AS (SELECT r, count(DISTINCT i + k) AS n FROM twice, (SELECT unnest([0, 1, 2]) AS k) GROUP BY 1),
x AS (SELECT doc_id, len(w) AS n_words, length(array_to_string(w, '')) AS word_chars, length(regexp_replace(t, '[^#*$%&|<>]', '', 'g')) AS n_symbols,
  list_filter(string_split(t, chr(10)), lambda s: regexp_matches(s, '[^\x20\x09-\x0D]')) AS lines, coalesce(rep.n, 0) AS n_repeat_words FROM d LEFT JOIN rep USING (r))
SELECT doc_id, CAST(n_words AS BIGINT) AS n_words, CAST(word_chars AS BIGINT) AS word_chars, CAST(n_symbols AS BIGINT) AS n_symbols, CAST(len(lines) - len(list_distinct(lines)) AS BIGINT) AS n_dup_lines,
  CAST(n_repeat_words AS BIGINT) AS n_repeat_words, n_words < 50 OR 100 * n_repeat_words > 50 * n_words AS base_failed FROM x"""

MIX_TARGETS = rf"""
WITH d AS (SELECT doc_id, source, len({_SPACED}) AS size FROM documents),
s AS (SELECT source, sum(size) AS total, row_number() OVER (ORDER BY source NULLS LAST) AS place FROM d GROUP BY 1),
v AS (SELECT *, CASE (place - 1) % 3 WHEN 0 THEN 5.0 WHEN 1 THEN 2.0 ELSE 1.0 END::DOUBLE AS weight FROM s),
o AS (SELECT *, sum(total) OVER () AS everything, coalesce(sum(3 * total) OVER below, 0)::DOUBLE AS filled, sum(weight) OVER () - coalesce(sum(weight) OVER below, 0) AS open FROM v
  WINDOW below AS (ORDER BY total / weight, place ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
l AS (SELECT source, total, least(3.0 * total, weight * max((everything - filled) / open) OVER ()) AS target FROM o)
SELECT doc_id, CAST(size AS BIGINT) AS size, CAST(total AS BIGINT) AS source_size, round(CAST(target AS DOUBLE), 2) AS target FROM d JOIN l ON d.source IS NOT DISTINCT FROM l.source"""

_FITS = "((host = '{name}' OR host LIKE '%.{name}') AND starts_with(path, '{path}'))"


def _rule_case(value: Callable[[str, str], str]) -> str:
    ordered = sorted(URL_RULES, key=lambda r: -len(r[1]))
    return "CASE " + " ".join(f"WHEN {_FITS.format(name=t.partition('/')[0], path='/' + t.partition('/')[2])} THEN '{value(kind, t)}'" for kind, t in ordered) + " END"


URL_COLUMNS = rf"""
WITH u AS (SELECT page_id, coalesce(regexp_extract(url, '(?s)^.*?://([^/?#]*)', 1), '') AS host, coalesce(regexp_extract(url, '(?s)^.*?://[^/?#]*([^?#]*)', 1), '') AS path FROM pages),
h AS (SELECT page_id, {_LOWER.format("host")} AS host, path FROM u)
SELECT page_id, host, path, {_rule_case(lambda kind, text: text)} AS rule, {_rule_case(lambda kind, text: kind)} AS ruled FROM h"""

DECONTAMINATION = rf"""
WITH d AS (SELECT row_number() OVER () AS r, doc_id, {_TERMS.format(_LOWER.format("text"))} AS w FROM documents),
item AS (SELECT CAST(item_id AS VARCHAR) AS item, {_TERMS.format(_LOWER.format("text"))} AS w FROM benchmark),
cut AS (SELECT item, w, least(10, len(w)) AS k, unnest(range(1, greatest(len(w) - 9, 1) + 1)) AS i FROM item WHERE len(w) > 0),
win AS (SELECT DISTINCT item, k, array_to_string(w[i:i + k - 1], ' ') AS g FROM cut),
word AS (SELECT r, unnest(w) AS x, generate_subscripts(w, 1) AS i, len(w) AS n FROM d),
run AS (SELECT r, i, n, [x, {", ".join(f"lead(x, {j}) OVER p" for j in range(1, 10))}] AS xs FROM word WINDOW p AS (PARTITION BY r ORDER BY i)),
wide AS (SELECT DISTINCT k, split_part(g, ' ', 1) AS x FROM win),
part AS (SELECT r, i, k, array_to_string(xs[1:k], ' ') AS g FROM run JOIN wide ON wide.x = xs[1] WHERE i + k - 1 <= n),
hit AS (SELECT r, i, k, item FROM part JOIN win USING (k, g)),
hits AS (SELECT r, count(DISTINCT i + j) AS n_hit FROM (SELECT r, i, unnest(range(k)) AS j FROM hit) GROUP BY 1),
items AS (SELECT r, count(*) AS n_items, string_agg(item, ',' ORDER BY item) AS names FROM (SELECT DISTINCT r, item FROM hit WHERE item IS NOT NULL) GROUP BY 1)
SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, coalesce(n_hit, 0) AS n_hit, coalesce(n_items, 0) AS n_items, sha256(coalesce(names, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM d LEFT JOIN hits USING (r) LEFT JOIN items USING (r)"""


def oracle_sql() -> dict[str, str]:
    """Fitted models, 64-bit hashes and library tokenizers can't be said in SQL; the rest is."""
    return {"quality_base_columns": QUALITY_BASE, "mixing_targets": MIX_TARGETS, "url_rule_columns": URL_COLUMNS, "op8_decontamination": DECONTAMINATION}
