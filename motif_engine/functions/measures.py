"""Measures of pruning and of answers."""

from __future__ import annotations

import math
import time
from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def space(sizes: dict[str, int]) -> int:
    """The product of candidate counts."""
    return math.prod(sizes.values())


def ln_space(sizes: dict[str, int]) -> float:
    return sum(map(math.log, sizes.values())) if all(sizes.values()) else -math.inf


def reduction_ratio(sizes: dict[str, int], base: dict[str, int]) -> float:
    """How much of the base space is left."""
    return space(sizes) / space(base) if space(base) else 1.0


def hit_class(n: Column) -> Column:
    """none for no answer, low for 1 to 99, high from 100 on."""
    return F.when(n == 0, "none").when(n < 100, "low").otherwise("high")


def timed(df: DataFrame) -> float:
    """Milliseconds to compute all rows, written nowhere."""
    began = time.perf_counter()
    df.write.format("noop").mode("overwrite").save()
    return (time.perf_counter() - began) * 1000


def clocked(f: Callable):
    began = time.perf_counter()
    out = f()
    return out, (time.perf_counter() - began) * 1000


def q_error(estimate: float, actual: float) -> float:
    a, b = max(estimate, 1e-12), max(actual, 1e-12)
    return max(a / b, b / a)


def profile_gap(profile: str, need: str) -> Column:
    """Labels of ``need`` that ``profile`` has too few of, with how many are missing."""
    missing = F.transform_values(need, lambda k, n: n - F.coalesce(F.try_element_at(profile, k), F.lit(0)))
    return F.map_filter(missing, lambda k, n: n > 0)
