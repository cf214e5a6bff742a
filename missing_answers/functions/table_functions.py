"""User-defined functions for what the built-in ones lack: a table function and a grouped aggregate."""

from __future__ import annotations

from collections.abc import Iterator
from itertools import product

import numpy as np
import pandas as pd
from pyspark.sql.functions import pandas_udf, udtf

from ..operators.skyline import minimal


@udtf(returnType="thresholds array<double>, strict array<boolean>")
class ThresholdOptions:
    """The vectors that a computed vector stands for: per axis its threshold or, where that is loose enough, the
    user's own constant."""

    def eval(self, vector: list[float], constants: list[float], strict: list[bool]) -> Iterator[tuple[list[float], list[bool]]]:
        options = [[(x, False), (own, s)] if x < own else [(x, False)] for x, own, s in zip(vector, constants, strict)]
        for chosen in product(*options):
            yield [x for x, _ in chosen], [s for _, s in chosen]


@pandas_udf("array<array<double>>")
def skyline_agg(a0: pd.Series, a1: pd.Series, a2: pd.Series) -> list[list[float]]:
    """The skyline of a group's points on three axes."""
    points = np.column_stack([a0, a1, a2]).astype(float)
    return points[minimal(points)].tolist()
