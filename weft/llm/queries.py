"""The registered queries of the training-data operators, each over its whole tables, and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from weft.llm import masked_lm, ordinal_toxicity, url_lists
from weft.llm.bayes_quality import quality
from weft.llm.bwt_dedup import remove_repeats
from weft.llm.common import table
from weft.llm.decontaminate import contaminated
from weft.llm.kd_shards import kd_shards
from weft.llm.path_join import near_duplicate_classes
from weft.llm.scaled_sketch import edited_likeness
from weft.llm.tier_packing import pack

Query = Callable[[SparkSession, str], DataFrame]


def op1_qgram_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return contaminated(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op2_ordinal_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return ordinal_toxicity.score(docs, ordinal_toxicity.train(docs, table(spark, sf_dir, "labels")))


def op3_temporal_url_lists(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = table(spark, sf_dir, "pages").select("page_id", "url")
    return url_lists.judge(url_lists.with_fetch_day(pages), url_lists.derived_entries(pages))


def op4_kd_tree_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = kd_shards(table(spark, sf_dir, "documents"), leaves=8)
    return out.select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))


def op5_chosen_path_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicate_classes(table(spark, sf_dir, "documents"))


def op6_masked_pseudo_likelihood(spark: SparkSession, sf_dir: str) -> DataFrame:
    return masked_lm.pseudo_likelihood(table(spark, sf_dir, "documents"))


def op7_bwt_merge_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return remove_repeats(table(spark, sf_dir, "documents"))


def op8_scaled_sketch(spark: SparkSession, sf_dir: str) -> DataFrame:
    return edited_likeness(table(spark, sf_dir, "documents"))


def op9_bayes_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op10_tier_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from weft import _tokenizer_assets

    return pack(table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"))


def queries() -> dict[str, Query]:
    import corpus_pipeline

    own = (
        op1_qgram_decontamination, op2_ordinal_toxicity, op3_temporal_url_lists, op4_kd_tree_shards, op5_chosen_path_join,
        op6_masked_pseudo_likelihood, op7_bwt_merge_dedup, op8_scaled_sketch, op9_bayes_quality, op10_tier_packing,
    )
    return {f.__name__: f for f in own} | {"pipeline": corpus_pipeline.run}


def oracle_sql() -> dict[str, str]:
    import corpus_pipeline

    out = {"op3_temporal_url_lists": url_lists.SQL}
    return out | ({"pipeline": corpus_pipeline.ORACLE_SQL} if corpus_pipeline.ORACLE_SQL else {})
