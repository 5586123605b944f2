"""The corpus pipeline: five stages, each one operator of icelattice.llm applied to what its predecessor kept.

Each stage is written as Parquet in the shared folder and read again before the next. All but the
last return the columns of documents.
"""

from __future__ import annotations

from collections.abc import Callable

from icelattice import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from icelattice.llm import compress_quality, minmax_dedup, piece_transducer, suffix_dedup, template_leaks
from icelattice.llm.common import remove_path, work_path


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the compression classifier rejects go. It is fitted on the labelled documents of the whole corpus that are not held out."""
    corpus = spark.read.parquet(f"{sf_dir}/documents.parquet")
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
    return compress_quality.filtered(docs, compress_quality.fit_model(corpus, labels))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near duplicates stays."""
    return minmax_dedup.without_near_duplicates(docs)


def repeats(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Passages that an earlier document also has are cut out."""
    return suffix_dedup.without_repeats(docs)


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold a benchmark item go."""
    return template_leaks.without_leaks(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def pieces(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The ids of each document, and whether they decode to its text."""
    return piece_transducer.encoded(docs, str(_tokenizer_assets.path("piece_bpe_32k.model")))


STAGES: list[tuple[str, Callable[[SparkSession, DataFrame, str], DataFrame]]] = [
    ("quality classifier", quality),
    ("MinHash near-dedup", near_duplicates),
    ("suffix-array dedup", repeats),
    ("benchmark decontamination", decontamination),
    ("SentencePiece encoding and decoding", pieces),
]

#: SQL expresses neither the classifier nor the encoder; tests compare with a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    before = None
    for k, (_, stage) in enumerate(STAGES):
        path = work_path(spark, f"stage{k}")
        kept = stage(spark, docs, sf_dir)
        kept.write.parquet(path)
        docs = spark.read.schema(kept.schema).parquet(path)
        if before is not None:  # nothing reads it any more
            remove_path(spark, before)
        before = path
    return docs
