"""The queries of the training-data operators, and SQL where it can express them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .bpe import encode_and_decode
from .common import documents
from .decontaminate import decontaminate
from .exact_dedup import exact_dedup
from .license_scan import license_scan
from .line_dedup import line_dedup
from .ngram_join import jaccard_components
from .oracles import ORACLES
from .quality import classify, train
from .sentence_dedup import sentence_dedup
from .suffix_dedup import substring_dedup
from .token_store import read_back, write_store


def vocabulary() -> str:
    from missing_answers import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


def op1_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return license_scan(documents(spark, sf_dir)).drop("matches")


def op2_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    model = train(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    got = classify(docs, model)
    return got.select("doc_id", "source", "lang", "evidence_micro", "host_posterior", "site_posterior", "quality", "keep")


def op3_token_store(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read_back(write_store(documents(spark, sf_dir), vocabulary()), spark)


def op4_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return substring_dedup(documents(spark, sf_dir), with_text=False)


def op5_ngram_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard_components(documents(spark, sf_dir)).select("doc_id", "n_shingles", "component_id", "class_id")


def op6_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate(documents(spark, sf_dir), spark.read.parquet(f"{sf_dir}/benchmark.parquet")).drop("spans")


def op7_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_dedup(documents(spark, sf_dir))


def op8_sentence_spans(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sentence_dedup(documents(spark, sf_dir), with_text=False)


def op9_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return line_dedup(documents(spark, sf_dir)).select("doc_id", "n_lines", "n_dropped", F.sha2("text", 256).alias("kept_sha256"))


def op10_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return encode_and_decode(documents(spark, sf_dir), vocabulary())


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    f.__name__: f
    for f in (
        op1_license_scan,
        op2_quality_classifier,
        op3_token_store,
        op4_suffix_dedup,
        op5_ngram_jaccard_join,
        op6_decontamination,
        op7_exact_dedup,
        op8_sentence_spans,
        op9_line_dedup,
        op10_bpe,
    )
}


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return dict(QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(ORACLES)
