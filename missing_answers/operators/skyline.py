"""Skylines: rows that no other row beats on all axes (smaller is better, one strictly)."""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def skyline(df: DataFrame, axes: list[str], partition: str | None = None, mode: str | None = None) -> DataFrame:
    """Distinct (partition, axes) of the rows that are not dominated within their partition.

    Modes: "min" (one axis: a grouped minimum), "sweep" (two axes: minima of the second axis by the first, then a
    running minimum), "local_global" (any number: each task keeps its own skyline, then the survivors are compared),
    "anti" (a plain dominance anti-join, the literal form).
    """
    keys = [partition] if partition else []
    mode = mode or {1: "min", 2: "sweep"}.get(len(axes), "local_global")
    if mode == "min":
        got = df.groupBy(*keys).agg(F.min(axes[0]).alias(axes[0]))
        return got.select(*keys, *axes).dropna(subset=axes)
    rows = df.select(*keys, *axes).dropna(subset=axes)
    if mode == "sweep":
        best = local_skyline(rows, axes, keys).groupBy(*keys, axes[0]).agg(F.min(axes[1]).alias(axes[1]))
        w = Window.partitionBy(*keys).orderBy(axes[0]).rowsBetween(Window.unboundedPreceding, -1)
        low = F.min(axes[1]).over(w)
        return best.withColumn("_low", low).where(F.col("_low").isNull() | (F.col(axes[1]) < F.col("_low"))).select(*keys, *axes)
    if mode == "local_global":
        rows = local_skyline(rows, axes, keys)
        if keys:
            return rows.groupBy(*keys).applyInArrow(_reduce_table(axes), rows.schema)
        return rows.repartition(1).mapInArrow(_local(axes, []), rows.schema)  # an exchange, so that tasks prune first
    if mode == "anti":
        left, right = rows.distinct().alias("l"), rows.distinct().alias("r")
        beats = reduce(lambda a, b: a & b, (F.col(f"r.{a}") <= F.col(f"l.{a}") for a in axes))
        strict = reduce(lambda a, b: a | b, (F.col(f"r.{a}") < F.col(f"l.{a}") for a in axes))
        same = reduce(lambda a, b: a & b, (F.col(f"r.{k}") == F.col(f"l.{k}") for k in keys), F.lit(True))
        return left.join(right, beats & strict & same, "left_anti")
    raise ValueError(f"unknown mode {mode}")


def local_skyline(df: DataFrame, axes: list[str], keys: list[str]) -> DataFrame:
    """What each task can rule out by itself; it shrinks hot partitions before any exchange."""
    return df.mapInArrow(_local(axes, keys), df.schema)


def _matrix(columns: list[list]) -> np.ndarray:
    return np.array([[float(v) for v in c] for c in columns]).T


def _beaten(points: np.ndarray, by: np.ndarray, step: int = 2048) -> np.ndarray:
    """Which points have one of `by` at or below them on all axes."""
    out = np.zeros(len(points), bool)
    for k in range(0, len(by), step):
        left = np.flatnonzero(~out)
        if not len(left):
            break
        out[left] = (by[None, k : k + step] <= points[left, None]).all(2).any(1)
    return out


def minimal(points: np.ndarray, block: int = 256) -> np.ndarray:
    """Indices of the skyline of distinct points. They are taken in blocks by their sums, so only points of earlier
    blocks, or earlier ones of the same block, can beat a point."""
    points, index = np.unique(points, axis=0, return_index=True)
    order = np.argsort(points.sum(1), kind="stable")
    kept: list[np.ndarray] = []
    best = np.empty((0, points.shape[1]))
    for k in range(0, len(order), block):
        mine = order[k : k + block]
        mine = mine[~_beaten(points[mine], best)]
        inside = (points[mine][None] <= points[mine][:, None]).all(2)
        np.fill_diagonal(inside, False)
        mine = mine[~inside.any(1)]
        kept.append(mine)
        best = np.concatenate([best, points[mine]])
    return index[np.concatenate(kept)] if kept else np.zeros(0, int)


def _local(axes: list[str], keys: list[str]):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[tuple, pa.Table] = {}
        schema = None
        for b in batches:
            schema = b.schema
            table = pa.Table.from_batches([b])
            groups = zip(*(table[k].to_pylist() for k in keys)) if keys else [()] * len(table)
            rows: dict[tuple, list[int]] = {}
            for i, g in enumerate(groups):
                rows.setdefault(g, []).append(i)
            for g, idx in rows.items():
                part = table.take(idx)
                held[g] = _keep(pa.concat_tables([held[g], part]) if g in held else part, axes)
        for t in held.values():
            yield from t.cast(schema).combine_chunks().to_batches()

    return run


def _keep(table: pa.Table, axes: list[str]) -> pa.Table:
    return table.take(np.sort(minimal(_matrix([table[a].to_pylist() for a in axes]))))


def _reduce_table(axes: list[str]):
    def run(table: pa.Table) -> pa.Table:
        return _keep(table, axes)

    return run


def pareto(points: list[tuple[float, int]]) -> list[int]:
    """Indices of the (dissimilarity, imprecision) points that no other point beats; equal points all stay."""
    low: dict[float, int] = {}
    for d, i in points:
        low[d] = min(i, low.get(d, i))
    front, best = {}, None
    for d in sorted(low):
        if best is None or low[d] < best:
            front[d] = best = low[d]
    return [k for k, (d, i) in enumerate(points) if front.get(d) == i]


def pareto_frame(df: DataFrame, d: str = "d", i: str = "i") -> DataFrame:
    """The same over a table of candidates: minima of i by d, then a running minimum."""
    best = df.groupBy(d).agg(F.min(i).alias("_i"))
    low = F.min("_i").over(Window.orderBy(d).rowsBetween(Window.unboundedPreceding, -1))
    front = best.withColumn("_low", low).where(F.col("_low").isNull() | (F.col("_i") < F.col("_low")))
    front = front.select(F.col(d).alias("_d"), "_i")
    return df.join(F.broadcast(front), (df[d] == F.col("_d")) & (df[i] == F.col("_i"))).select(df.columns)
