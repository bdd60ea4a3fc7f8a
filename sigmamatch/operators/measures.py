"""Accuracy and cost measures."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def precision_recall(results: DataFrame, truth: DataFrame) -> DataFrame:
    """One row: queries, retrieved, hits, recall (hits per query) and precision (hits per retrieved)."""
    marked = truth.select("qid", "truth_id").join(results.select("qid", "id"), "qid", "left")
    per = marked.groupBy("qid").agg(F.count("id").alias("n"), F.max((F.col("id") == F.col("truth_id")).cast("int")).alias("hit"))
    return per.agg(
        F.count("*").alias("queries"), F.sum("n").alias("retrieved"), F.sum(F.coalesce("hit", F.lit(0))).alias("hits"),
    ).select("queries", "retrieved", "hits", (F.col("hits") / F.col("queries")).alias("recall"), (F.col("hits") / F.col("retrieved")).alias("precision"))


def relative(costs: DataFrame, base: str = "scan") -> DataFrame:
    """(kind, method, cost, percent of the scan, speed-up) from rows (kind, method, cost)."""
    scan = costs.where(F.col("method") == base).select("kind", F.col("cost").alias("_base"))
    return costs.join(scan, "kind").select("kind", "method", "cost", F.try_divide(F.col("cost") * 100, F.col("_base")).alias("percent"), F.try_divide(F.col("_base"), F.col("cost")).alias("speedup"))


def filter_quality(candidates: DataFrame, truth: DataFrame) -> DataFrame:
    """One row: queries, candidates, and true objects lost by a filter."""
    found = candidates.select("qid", F.col("id").alias("truth_id"), F.lit(1).alias("hit"))
    n = candidates.agg(F.count("*").alias("candidates"))
    lost = truth.join(found, ["qid", "truth_id"], "left").agg(F.count("*").alias("queries"), F.sum(F.col("hit").isNull().cast("long")).alias("dismissed"))
    return lost.crossJoin(F.broadcast(n)).select("queries", "candidates", "dismissed")
