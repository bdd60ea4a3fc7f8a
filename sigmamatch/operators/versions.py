"""Vectors that change: the version of an object that holds at a query's time."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W


def as_of(queries: DataFrame, versions: DataFrame, key: str, at: str, since: str, value: list[str]) -> DataFrame:
    """Each query row with the columns ``value`` of the latest version of its key not after its time.

    Both sides go through one exchange by key and one sort by time; no pairs are made.
    """
    cols = [c for c in queries.columns if c not in value]
    left = queries.select(F.col(key), F.col(at).alias("_t"), F.lit(1).alias("_side"), F.struct(*cols).alias("_q"), F.lit(None).cast(versions.select(F.struct(*value)).schema[0].dataType).alias("_v"))
    right = versions.select(F.col(key), F.col(since).alias("_t"), F.lit(0).alias("_side"), F.lit(None).cast(queries.select(F.struct(*cols)).schema[0].dataType).alias("_q"), F.struct(*value).alias("_v"))
    order = W.partitionBy(key).orderBy("_t", "_side").rowsBetween(W.unboundedPreceding, 0)
    full = left.unionByName(right).withColumn("_v", F.last("_v", ignorenulls=True).over(order))
    return full.where("_side = 1").select("_q.*", "_v.*")


def valid_until(versions: DataFrame, key: str, since: str, until: str = "valid_to") -> DataFrame:
    """Add the time at which the next version of the key begins (null for the last)."""
    return versions.withColumn(until, F.lead(since).over(W.partitionBy(key).orderBy(since)))


def during(queries: DataFrame, versions: DataFrame, key: str, at: str, since: str, until: str = "valid_to") -> DataFrame:
    """Interval join: the version whose [since, until) holds the query's time; equal keys, so an equi-join with a range filter."""
    v = versions.withColumnRenamed(key, "_key")
    inside = (F.col(at) >= F.col(since)) & (F.col(until).isNull() | (F.col(at) < F.col(until)))
    return queries.join(v, (queries[key] == v["_key"]) & inside).drop("_key")
