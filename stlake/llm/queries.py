"""The registered queries of the corpus operators, with production parameters."""

from __future__ import annotations

from collections.abc import Callable

from stlake import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from stlake.llm import bpe, langid, packing, quality, rules, setjoin, spotsigs, toxicity, urls, wordpiece
from stlake.llm.common import table


def op1_quality_ranker(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.score(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op2_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.packed(table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.json"))


def op3_url_filters(spark: SparkSession, sf_dir: str) -> DataFrame:
    return urls.judge(table(spark, sf_dir, "pages"))


def url_aliases_planted(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The verdicts where every page has an alias tag; the given pages have none."""
    return urls.judge(urls.planted(table(spark, sf_dir, "pages")))


def spot_classes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Classes of alike fingerprints over all documents: partition by size, pruned Jaccard."""
    return spotsigs.alike(table(spark, sf_dir, "documents"), 0.8)


def op4_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return wordpiece.count(table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"))


def op5_bpe_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.round_trip(table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.json"))


def op6_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return setjoin.near_classes(table(spark, sf_dir, "documents"))


def op7_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity.score(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op8_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return rules.assess(table(spark, sf_dir, "documents"))


def op9_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    return langid.predict(table(spark, sf_dir, "documents"))


def op10_spot_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spotsigs.against_next(table(spark, sf_dir, "documents"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    found = [
        op1_quality_ranker,
        op2_best_fit_packing,
        op3_url_filters,
        op4_token_counts,
        op5_bpe_stream,
        op6_near_duplicates,
        op7_toxicity,
        op8_quality_rules,
        op9_language_id,
        op10_spot_fingerprints,
        url_aliases_planted,
        spot_classes,
    ]
    return {f.__name__: f for f in found}


def oracle_sql() -> dict[str, str]:
    return {"op3_url_filters": urls.oracle(), "url_aliases_planted": urls.planted_oracle(), "op8_quality_rules": rules.oracle()}
