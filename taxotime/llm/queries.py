"""The registered queries of the operators, one for each, over whole tables, and their SQL where SQL can say it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import bpe, covertree, decontaminate, linedup, pii, pitmanyor, simhash, suffixes, toxicity, urlrules
from .common import table


def tokenizer_path(name: str = "word_bpe_49k.json") -> str:
    from taxotime import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op1_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.encode(table(spark, sf_dir, "documents", "doc_id", "text"), tokenizer_path(), digest=True)


def op2_suffixes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffixes.repeated(table(spark, sf_dir, "documents", "doc_id", "text"))


def op3_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii.report(table(spark, sf_dir, "documents", "doc_id", "text"))


def op4_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    return linedup.removed_by_document(table(spark, sf_dir, "documents", "doc_id", "text"), min_words=1)


def op5_lm(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pitmanyor.score(table(spark, sf_dir, "documents", "doc_id", "text"))


def op6_leaks(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.leaks(table(spark, sf_dir, "documents", "doc_id", "text"), table(spark, sf_dir, "benchmark"))


def op7_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents", "doc_id", "text")
    lexicon = toxicity.learn(docs, table(spark, sf_dir, "labels", "doc_id", "toxic"))
    return toxicity.score(docs, lexicon)


def op8_urls(spark: SparkSession, sf_dir: str) -> DataFrame:
    return urlrules.url_verdicts(table(spark, sf_dir, "pages", "page_id", "url"))


def op9_covertree(spark: SparkSession, sf_dir: str) -> DataFrame:
    return covertree.link(table(spark, sf_dir, "embeddings", "vec_id", "embedding", "label"))


def op10_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = simhash.near_duplicates(table(spark, sf_dir, "documents", "doc_id", "text"))
    return found.select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_bpe": op1_bpe,
    "op2_suffixes": op2_suffixes,
    "op3_pii": op3_pii,
    "op4_lines": op4_lines,
    "op5_lm": op5_lm,
    "op6_leaks": op6_leaks,
    "op7_toxicity": op7_toxicity,
    "op8_urls": op8_urls,
    "op9_covertree": op9_covertree,
    "op10_simhash": op10_simhash,
}

_RULE_SQL = " UNION ALL ".join(f"SELECT '{h}' rh, '{p}' rp, '{v}' rv" for h, p, v in urlrules.RULES)
#: Words of a text as the operator of test items takes them.
_WORDS = r"string_split_regex(trim(lower(coalesce(text, '')), E' \t\n\x0b\x0c\r'), '[ \t\n\x0B\f\r]+')"
_SHINGLES = (
    "list_transform(range(1, greatest(len(w) - 4, 1) + 1), lambda i: array_to_string(list_slice(w, i, i + 4), ' '))"
)
ORACLES: dict[str, str] = {
    "op6_leaks": f"""
WITH i AS (SELECT item_id, {_WORDS} AS w FROM benchmark),
si AS (SELECT DISTINCT item_id, unnest({_SHINGLES}) AS s FROM i WHERE w != ['']),
ni AS (SELECT item_id, count(*) AS n_item FROM si GROUP BY item_id),
d AS (SELECT doc_id, {_WORDS} AS w FROM documents),
sd AS (SELECT DISTINCT doc_id, s FROM (SELECT doc_id, unnest({_SHINGLES}) AS s FROM d WHERE w != ['']) WHERE s IN (SELECT s FROM si)),
m AS (SELECT doc_id, item_id, count(*) AS n_shared FROM sd JOIN si USING (s) GROUP BY doc_id, item_id)
SELECT doc_id, item_id, n_shared, n_item, round(n_shared / n_item, 6) AS containment
FROM m JOIN ni USING (item_id) WHERE n_shared >= ceil(n_item * 0.8 - 1e-9)
""",
    "op8_urls": f"""
WITH rules AS ({_RULE_SQL}),
cut AS (SELECT page_id, CASE WHEN url IS NOT NULL AND strpos(url, '://') > 0 THEN substr(url, strpos(url, '://') + 3) END AS rest FROM pages),
parts AS (SELECT page_id,
    coalesce(translate(regexp_extract(rest, '^([^/?#]*)', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '') AS host,
    coalesce(regexp_extract(rest, '^[^/?#]*([^?#]*)', 1), '') AS path FROM cut),
fit AS (SELECT page_id, host, path, rh || rp AS rule, rv,
    row_number() OVER (PARTITION BY page_id ORDER BY length(rh || rp) DESC) AS n
  FROM parts JOIN rules ON (host = rh OR ends_with(host, '.' || rh)) AND starts_with(path, rp))
SELECT p.page_id, p.host, p.path, f.rule, coalesce(f.rv, 'allow') AS verdict
FROM parts p LEFT JOIN fit f ON f.page_id = p.page_id AND f.n = 1
""",
}
