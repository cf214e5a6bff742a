"""A corpus pipeline of five operators: quality, line dedup, n-gram Jaccard join, decontamination, BPE.

Every stage reads what its predecessor wrote, and all but the last return the columns of documents, whatever other
columns there are. A stage on an empty table returns an empty one.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from missing_answers.llm.bpe import encoded
from missing_answers.llm.common import discard, documents, free_name, written
from missing_answers.llm.decontaminate import without_contaminated
from missing_answers.llm.line_dedup import without_recurring_lines
from missing_answers.llm.ngram_join import jaccard_components
from missing_answers.llm.quality import kept, train
from missing_answers.llm.queries import vocabulary

#: No SQL: the first stage fits a model. tests/llm holds the pipeline against a brute-force version.
ORACLE_SQL = None


def quality_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier keeps. Null texts count as empty; repeated rows are judged alike."""
    return kept(docs, train(docs, spark.read.parquet(f"{sf_dir}/labels.parquet")))


def line_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Recurring template lines stay in the first document that has them; n_chars, if there is one, follows the text.
    A null text becomes an empty one."""
    clean = without_recurring_lines(docs, keep_first=True)
    return clean.withColumn("n_chars", F.length("text").cast("long")) if "n_chars" in docs.columns else clean


def join_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The smallest doc_id of each group of linked documents, with all rows that have it and whose texts are linked; a
    row without a doc_id is a group of its own, and so is one with an empty text."""
    number = docs["doc_id"].cast("long")
    linked = jaccard_components(docs.where(number.isNotNull())).where("doc_id = component_id")
    name = free_name(docs, "first_of_group")
    first = linked.select(F.col("doc_id").alias(name)).distinct()
    both = docs.join(first, number == first[name], "left").where(number.isNull() | F.col(name).isNotNull())
    return both.drop(name)


def benchmark_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a window of a test item; a row without words has none."""
    return without_contaminated(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def token_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, n_tokens, ids and whether the ids decode to the text, for every row; null counts as empty."""
    return encoded(docs, vocabulary())


STAGES = [
    ("quality", quality_stage),
    ("line_dedup", line_stage),
    ("ngram_join", join_stage),
    ("decontamination", benchmark_stage),
    ("bpe", token_stage),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    for name, stage in STAGES:
        after = written(stage(spark, docs, sf_dir), f"pipeline-{name}")
        discard(docs)
        docs = after
    return docs
