"""Exact dedup by skew-safe combining.

Equal texts are found in three steps, and each groups by the whole text next to its digest, so that content is
compared at every stage: map tasks combine their own rows first (partial aggregation), salted digest groups are
merged, and the winners of the salts are combined globally. A group of copies of any size reaches a task as one row
for each map task, then as one row for each salt.

Membership is joined back on digest and salt, so a group of copies is dealt over as many tasks as there are salts. The
winners show which digests have one content only; for those a digest stands for its content, any other is joined on
the content itself.

Null texts count as empty; empty texts are equal to each other. Ties and repeated rows (a doc_id that occurs several
times with one text) keep one id, count every row and are all returned; a row without a doc_id is kept only if no row
with its text has one, and has null as its keep_id then. An empty table gives an empty result. Other columns are not
read, whatever their names.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import id_and_text, written


def sha256(text: Column) -> Column:
    return F.sha2(text, 256)


def _rows(docs: DataFrame, digest: Callable[[Column], Column], salts: int) -> DataFrame:
    """(doc_id, text, digest, salt)"""
    salt = F.pmod(F.xxhash64("doc_id"), F.lit(salts)).cast("int")
    return id_and_text(docs).select("doc_id", "text", digest(F.col("text")).alias("digest"), salt.alias("salt"))


def _combined(rows: DataFrame) -> DataFrame:
    """One row per distinct text: digest, text, the largest doc_id and the number of rows."""
    salted = rows.groupBy("digest", "salt", "text").agg(F.max("doc_id").alias("keep_id"), F.count("*").alias("n"))
    return salted.groupBy("digest", "text").agg(F.max("keep_id").alias("keep_id"), F.sum("n").alias("group_size"))


def winners(docs: DataFrame, salts: int = 16, digest: Callable[[Column], Column] = sha256) -> DataFrame:
    """One row per distinct text: its digest, the largest doc_id and the number of rows."""
    return _combined(_rows(docs, digest, salts)).select("digest", "keep_id", "group_size")


def exact_dedup(docs: DataFrame, salts: int = 16, digest: Callable[[Column], Column] = sha256) -> DataFrame:
    """One row per document: doc_id, keep_id, group_size, kept, text_sha256."""
    best = written(winners(docs, salts, digest), "winners")
    several = best.groupBy("digest").agg(F.count("*").alias("contents")).where("contents > 1").select("digest")
    unlike = several.limit(1).count() > 0
    rows = _rows(docs, digest, salts)
    places = rows.select("digest", "salt").distinct().join(best, "digest")
    found = rows.withColumn("text_sha256", sha256(F.col("text")))
    if unlike:
        several = written(several, "several")
        contents = _combined(rows.join(several, "digest", "left_semi"))
        same = found.join(several, "digest", "left_semi").join(contents, ["digest", "text"]).drop("text")
        places = places.join(several, "digest", "left_anti")
    alone = found.drop("text").join(places, ["digest", "salt"])
    members = alone.unionByName(same) if unlike else alone
    return members.select(
        "doc_id",
        "keep_id",
        "group_size",
        F.col("doc_id").eqNullSafe(F.col("keep_id")).alias("kept"),
        "text_sha256",
    )
