"""Queries of the text operators: each applies one operator, as it is, to its whole table."""

from __future__ import annotations

from collections.abc import Callable

from icelattice import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from . import compress_quality, html_blocks, license_scan, piece_transducer, telephony, template_leaks, token_files, url_filter
from .minmax_dedup import MinMax, near_duplicates
from .suffix_dedup import remove_repeats


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return remove_repeats(table(spark, sf_dir, "documents"), keep_bytes=False)


def op2_license_digest(spark: SparkSession, sf_dir: str) -> DataFrame:
    return license_scan.scan(table(spark, sf_dir, "documents"))


def op3_telephony_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    return telephony.store_payloads(table(spark, sf_dir, "documents"))


def op4_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    return url_filter.judge(table(spark, sf_dir, "pages"))


def op5_minmax_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "documents"), MinMax(k=4))


def op6_template_leaks(spark: SparkSession, sf_dir: str) -> DataFrame:
    return template_leaks.leaks(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op7_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_files.encoded(table(spark, sf_dir, "documents"), token_files.TokenFiles(str(_tokenizer_assets.path("byte_bpe_50k.json"))))


def op8_compress_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return compress_quality.judged(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op9_piece_transducer(spark: SparkSession, sf_dir: str) -> DataFrame:
    return piece_transducer.encoded(table(spark, sf_dir, "documents"), str(_tokenizer_assets.path("piece_bpe_32k.model")))


def op10_html_blocks(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html_blocks.main_text(table(spark, sf_dir, "pages"))


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        f.__name__: f
        for f in (
            op1_suffix_dedup,
            op2_license_digest,
            op3_telephony_media,
            op4_url_filter,
            op5_minmax_dedup,
            op6_template_leaks,
            op7_token_files,
            op8_compress_quality,
            op9_piece_transducer,
            op10_html_blocks,
            pipeline,
        )
    }


def oracle_sql() -> dict[str, str]:
    return {"op2_license_digest": license_scan.oracle()}
