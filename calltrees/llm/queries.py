"""The operators' queries over their whole tables, and their SQL where DuckDB can express it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from calltrees.functions.shipping import ship

from . import decontam, pieces, pii, simhash, suffix, tokencount, toxicity, urlfilter, vptree, warc


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontam.contamination(_table(spark, sf_dir, "documents"), _table(spark, sf_dir, "benchmark")).drop("text_key")


def op2_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    return warc.round_trip(_table(spark, sf_dir, "pages"))


def op3_sampled_pieces(spark: SparkSession, sf_dir: str) -> DataFrame:
    from calltrees import _tokenizer_assets

    return pieces.sample(_table(spark, sf_dir, "documents"), _tokenizer_assets.path("piece_bpe_32k.model"))


def op4_repeated_bytes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffix.remove_repeats(_table(spark, sf_dir, "documents"))


def op5_nearest_neighbours(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = _table(spark, sf_dir, "embeddings")
    return vptree.nearest(rows, rows.where(F.col("vec_id") % 100 == 0))


def op6_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity.score(_table(spark, sf_dir, "documents"), _table(spark, sf_dir, "labels"))


def op7_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    return urlfilter.judge(_table(spark, sf_dir, "pages"))


def op8_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.near_duplicates(_table(spark, sf_dir, "documents"))


def op9_personal_data(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii.detect(_table(spark, sf_dir, "documents"))


def op10_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    from calltrees import _tokenizer_assets

    vocabulary, ranks = _tokenizer_assets.path("byte_bpe_50k.json"), _tokenizer_assets.path("byte_bpe_50k.tiktoken")
    return tokencount.token_counts(_table(spark, sf_dir, "documents"), vocabulary, ranks)


_QUERIES = [op1_decontamination, op2_warc, op3_sampled_pieces, op4_repeated_bytes, op5_nearest_neighbours, op6_toxicity, op7_url_filter, op8_simhash, op9_personal_data, op10_token_counts]


def _shipped(query: Callable[[SparkSession, str], DataFrame]) -> Callable[[SparkSession, str], DataFrame]:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        ship(spark)
        return query(spark, sf_dir)

    return run


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {q.__name__: _shipped(q) for q in _QUERIES}


def oracle_sql() -> dict[str, str]:
    return {"op1_decontamination": decontam.ORACLE, "op2_warc": warc.ORACLE, "op5_nearest_neighbours": vptree.ORACLE}
