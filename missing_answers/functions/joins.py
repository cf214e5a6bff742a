"""Joins that Spark has no operator for."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def asof(left: DataFrame, right: DataFrame, on: tuple[str, str], by: tuple[str, str], take: list[str]) -> DataFrame:
    """Each left row with the last right row of its key at or before its time: one exchange by key, one sort, and a
    running last value; no pairs are made. Right rows of one time: the largest of `take` wins."""
    (lt, rt), (lk, rk) = on, by
    a = left.select(F.col(lk).alias("_k"), F.col(lt).alias("_t"), F.lit(1).alias("_side"), F.struct(*left.columns).alias("_l"))
    b = right.select(F.col(rk).alias("_k"), F.col(rt).alias("_t"), F.lit(0).alias("_side"), F.struct(*take).alias("_r"))
    both = a.unionByName(b, allowMissingColumns=True)
    w = Window.partitionBy("_k").orderBy("_t", "_side", "_r").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return both.withColumn("_r", F.last("_r", ignorenulls=True).over(w)).where("_side = 1").select("_l.*", *(F.col(f"_r.{c}").alias(c) for c in take))


def range_join(points: DataFrame, ranges: DataFrame, value: str, low: str, high: str, width: float) -> DataFrame:
    """Points inside [low, high]: both sides are cut into bins of `width`, joined by bin, and filtered."""
    p = points.withColumn("_bin", F.floor(F.col(value) / width))
    r = ranges.withColumn("_bin", F.explode(F.sequence(F.floor(F.col(low) / width), F.floor(F.col(high) / width))))
    return p.join(r, "_bin").where((F.col(value) >= F.col(low)) & (F.col(value) <= F.col(high))).drop("_bin")


def salted_distinct_count(df: DataFrame, key: str, value: str, salts: int = 16) -> DataFrame:
    """Exact distinct counts per key when a key may be hot: values are dealt over salts first."""
    salt = F.pmod(F.xxhash64(value), F.lit(salts))
    once = df.groupBy(key, salt.alias("_s"), value).agg(F.lit(1).alias("_one"))
    part = once.groupBy(key, "_s").agg(F.count("*").alias("_n"))
    return part.groupBy(key).agg(F.sum("_n").alias("n"))
