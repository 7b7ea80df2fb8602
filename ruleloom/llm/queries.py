"""The operators' queries as the driver runs them, and their SQL where DuckDB can express them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from .common import table


def op1_randomness_battery(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .secret_battery import secret_rows

    return secret_rows(table(spark, sf_dir, "documents"))


def op2_line_first_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .line_rules import quality_rows

    return quality_rows(table(spark, sf_dir, "documents"))


def op3_deep_shallow_repeats(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .suffix_dedup import repeat_rows

    return repeat_rows(table(spark, sf_dir, "documents"))


def op4_chunked_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .warc_chunks import archive_round_trip

    return archive_round_trip(spark, table(spark, sf_dir, "pages"))


def op5_minmax_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .minmax_hash import near_duplicates

    return near_duplicates(table(spark, sf_dir, "documents"), words=4, percent=80)


def op6_two_tier_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .token_lookup import token_counts

    return token_counts(table(spark, sf_dir, "documents").select("doc_id", "text"))


def op7_jump_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .shard_jump import shard_documents

    return shard_documents(table(spark, sf_dir, "documents").select("doc_id", "text"), shards=16)


def op8_variable_best_fit(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .bestfit_pack import pack_documents

    return pack_documents(table(spark, sf_dir, "documents"))


def op9_soft_membership_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .soft_mix import mix_rows

    return mix_rows(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op10_epsilon_grid_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .epsilon_grid import near_vectors

    return near_vectors(table(spark, sf_dir, "embeddings"))


def queries() -> dict:
    return {name: f for name, f in globals().items() if name.startswith("op") and callable(f)}


def oracle_sql() -> dict[str, str]:
    from .line_rules import QUALITY_SQL
    from .oracles import NEAR_TEXT, NEAR_VECTORS, WARC

    return {"op4_chunked_warc": WARC, "op2_line_first_rules": QUALITY_SQL, "op5_minmax_near_duplicates": NEAR_TEXT, "op10_epsilon_grid_join": NEAR_VECTORS}
