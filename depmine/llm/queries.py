"""One query for each operator: (spark, sf_dir) -> DataFrame, over whole tables.

``QUERIES`` and ``ORACLE_SQL`` are what ``__spark_entry__`` adds.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from depmine.llm.frames import documents, written


def op5_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    from depmine.llm import quality_rules as q

    measures = written(q.measure(documents(spark, sf_dir), "lang", "source"), "op5-measures")
    return q.judge(measures).select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")


def op6_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    from depmine.llm import quality_model as q

    docs, labels = documents(spark, sf_dir), documents(spark, sf_dir, "labels")
    third = F.crc32(F.col("doc_id").cast("string").cast("binary")) % 3 == 1
    return q.score(docs, q.train(docs, labels, ~third)).select("doc_id", third.alias("held_out"), "score", "predicted")


def op10_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    from depmine.llm import language_id as q

    docs = documents(spark, sf_dir)
    fourth = F.crc32(F.col("doc_id").cast("string").cast("binary")) % 4 == 2
    return q.predict(docs, q.train(docs, ~fourth)).select("doc_id", fourth.alias("held_out"), "lang_pred", "score", "cross_entropy", "rejected")


def op3_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from depmine import _tokenizer_assets
    from depmine.llm import packing as q

    return q.packed(documents(spark, sf_dir), _tokenizer_assets.path("word_bpe_49k.json"))


def op1_byte_repeats(spark: SparkSession, sf_dir: str) -> DataFrame:
    from depmine.llm import byte_repeats as q

    return q.deduplicated(documents(spark, sf_dir), keep_text=False).drop("kept")


def op2_word_repeats(spark: SparkSession, sf_dir: str) -> DataFrame:
    from depmine.llm import word_repeats as q

    return q.deduplicated(documents(spark, sf_dir), keep_text=False).drop("kept")


def op4_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    from depmine.llm import secret_scan as q

    docs = documents(spark, sf_dir)
    return q.scan(docs, q.train(docs))


def op7_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    from depmine.llm import jaccard_join as q

    return q.linked(documents(spark, sf_dir))


#: Rules of the contract, host and path beginning -> verdict (fixed values).
URL_RULES = {"com/": "allow", "example.com/en/": "block", "www.example.com/en/": "allow", "net/es/": "block", "net/fr/": "block"}


def op8_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    from depmine.llm import url_filter as q

    return q.judge(documents(spark, sf_dir, "pages"), URL_RULES)


def op9_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    from depmine.llm import decontaminate as q

    return q.report(documents(spark, sf_dir), documents(spark, sf_dir, "benchmark"))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_byte_repeats": op1_byte_repeats,
    "op2_word_repeats": op2_word_repeats,
    "op4_secret_scan": op4_secret_scan,
    "op5_quality_rules": op5_quality_rules,
    "op6_quality_classifier": op6_quality_classifier,
    "op10_language_id": op10_language_id,
    "op3_packing": op3_packing,
    "op7_jaccard_join": op7_jaccard_join,
    "op8_url_filter": op8_url_filter,
    "op9_decontamination": op9_decontamination,
}

def _url_sql() -> str:
    def fits(rule: str) -> str:
        host, path = rule[: rule.index("/")], rule[rule.index("/") :]
        return f"((host = '{host}' OR ends_with(host, '.{host}')) AND starts_with(path, '{path}'))"

    longest = sorted(URL_RULES, key=len, reverse=True)
    rule = " ".join(f"WHEN {fits(r)} THEN '{r}'" for r in longest)
    verdict = " ".join(f"WHEN rule = '{r}' THEN '{v}'" for r, v in URL_RULES.items())
    return f"""
        WITH rest AS (SELECT page_id, CASE WHEN strpos(url, '://') > 0 THEN substr(url, strpos(url, '://') + 3) ELSE '' END AS r FROM pages),
        parts AS (SELECT page_id, translate(regexp_extract(r, '^[^/?#]*'), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host, regexp_extract(r, '^[^/?#]*([^?#]*)', 1) AS path FROM rest),
        ruled AS (SELECT *, CASE {rule} END AS rule FROM parts)
        SELECT page_id, host, path, rule, CASE {verdict} ELSE 'allow' END AS verdict FROM ruled"""


ORACLE_SQL: dict[str, str] = {"op8_url_filter": _url_sql()}
