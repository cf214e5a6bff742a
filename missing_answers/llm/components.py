"""Connected components by contraction, as DataFrame jobs over written tables."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import discard, written


def components(edges: DataFrame, left: str, right: str, name: str = "components", smallest: bool = True) -> DataFrame:
    """(node, component): for each value of `left`, one value of `left` that all it is connected with share, and with
    `smallest` the smallest of them.

    `edges` links left nodes through right nodes (which may be of another kind, such as tokens). In each round every
    left node goes over into the lowest node that it shares a right node with, and that one's own lowest; low is by
    hash, so that long chains contract by a share of their length whatever their order. Edges of right nodes that
    hold a single left node leave, so a round costs what is still undecided, and no edges left ends the rounds. Every
    aggregation combines on the map side first, so a right node of any degree costs a row per task.
    """
    edges = written(edges.select(F.col(left).alias("a"), F.col(right).alias("b")), f"{name}-edges")
    found = edges.select(F.col("a").alias("node"), F.col("a").alias("component")).distinct()
    now, used = edges, [edges]
    lowest = lambda c: F.min_by(c, F.xxhash64(c))
    while True:
        ends = now.groupBy("b").agg(lowest("a").alias("low"), F.min("a").alias("first"), F.max("a").alias("last"))
        live = written(now.join(ends.where("first <> last").select("b", "low"), "b"), f"{name}-live")
        used.append(live)
        if live.isEmpty():
            break
        hook = live.groupBy("a").agg(lowest("low").alias("to"))
        jump = hook.join(hook.select(F.col("a").alias("to"), F.col("to").alias("next")), "to", "left")
        step = written(jump.select("a", F.coalesce("next", "to").alias("to")).where("a <> to"), f"{name}-step")
        used.append(step)
        now = live.join(step, "a", "left").select(F.coalesce("to", "a").alias("a"), "b").distinct()
        found = found.join(step.withColumnRenamed("a", "component"), "component", "left").select("node", F.coalesce("to", "component").alias("component"))
    if smallest:
        least = found.groupBy("component").agg(F.min("node").alias("least"))
        found = found.join(least, "component").select("node", F.col("least").alias("component"))
    found = written(found, f"{name}-found")
    discard(*used)
    return found
