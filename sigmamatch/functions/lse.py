"""Sums of densities as logarithms: (m, s) stands for exp(m) * s with m the largest term."""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def total(df: DataFrame, by: list[str], value: str, name: str = "log_total") -> DataFrame:
    """ln of the sum of exp(value) by group: the largest value first, then a sum of at most 1 each."""
    top = df.groupBy(*by).agg(F.max(value).alias("_m"))
    return df.join(top, by).groupBy(*by).agg((F.max("_m") + F.log(F.sum(F.exp(F.col(value) - F.col("_m"))))).alias(name))


def merge(a: tuple[float, float], b: tuple[float, float]) -> tuple[float, float]:
    if a[0] < b[0]:
        a, b = b, a
    return (a[0], a[1] + b[1] * math.exp(b[0] - a[0])) if b[0] > -math.inf else a


def merged(df: DataFrame, by: list[str], m: str = "m", s: str = "s", name: str = "log_total") -> DataFrame:
    """Merge partial pairs by group in one aggregate; a group has one pair a partition, so its list is short."""
    pairs = df.groupBy(*by).agg(F.collect_list(F.struct(F.col(m).alias("m"), F.col(s).alias("s"))).alias("_l"))
    top = pairs.withColumn("_m", F.array_max(F.transform("_l", lambda x: x["m"])))
    total = F.aggregate("_l", F.lit(0.0), lambda acc, x: acc + x["s"] * F.exp(x["m"] - F.col("_m")))
    return top.select(*by, (F.col("_m") + F.log(total)).alias(name))


def np_pairs(log_density: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(m, s) for each column."""
    if not len(log_density):
        return np.full(log_density.shape[1], -np.inf), np.zeros(log_density.shape[1])
    m = log_density.max(0)
    safe = np.where(np.isfinite(m), m, 0.0)
    return m, np.exp(log_density - safe).sum(0)


def np_merge(m: np.ndarray, s: np.ndarray, m2: np.ndarray, s2: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    top = np.maximum(m, m2)
    safe = np.where(np.isfinite(top), top, 0.0)
    return top, s * np.exp(m - safe) + s2 * np.exp(m2 - safe)
