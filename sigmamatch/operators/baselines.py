"""What the identification queries are compared with: nearest neighbours and box filters."""

from __future__ import annotations

import math
from statistics import NormalDist

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from ..functions import lse
from ..functions.density import log_match
from .identify import Queries, asked, matrix, query_batches


def _squared(a: Column, b: Column, w: Column | None = None) -> Column:
    if w is None:
        return F.aggregate(F.zip_with(a, b, lambda x, y: (x - y) * (x - y)), F.lit(0.0), lambda s, t: s + t)
    diff = F.zip_with(F.zip_with(a, b, lambda x, y: (x - y) * (x - y)), w, lambda t, v: t * v)
    return F.aggregate(diff, F.lit(0.0), lambda s, t: s + t)


def distances(db: DataFrame, queries: DataFrame, weights: str | None = None) -> DataFrame:
    """(qid, id, distance) for every pair, in generated code."""
    q = asked(queries)
    w = F.transform("q_sigma", lambda s: F.lit(1.0) / (s * s)) if weights == "query" else None
    return db.select("id", "mu").crossJoin(q).select("qid", "id", F.sqrt(_squared(F.col("mu"), F.col("q_mu"), w)).alias("distance"))


def nn(db: DataFrame, queries: DataFrame, k: int = 1, weights: str | None = None, shape: np.ndarray | None = None, backend: str = "arrow") -> DataFrame:
    """k nearest means per query, ties included: (qid, id, distance, rank).

    weights: None, or "query" for 1 / sigma_q^2 per feature.  shape: a matrix A for the distance
    sqrt((x - q)' A (x - q)).  Each Arrow batch keeps its own k best; backend="sql" compares pairs in
    generated code instead (no shape).
    """
    if backend == "sql":
        pairs = distances(db, queries, weights)
    else:
        pairs = None
        for batch in query_batches(queries):
            part = db.select("id", "mu").mapInArrow(_nearest(batch, weights == "query", None if shape is None else np.asarray(shape, float), k), "qid long, id long, distance double")
            pairs = part if pairs is None else pairs.unionByName(part)
        if pairs is None:
            pairs = db.sparkSession.createDataFrame([], "qid long, id long, distance double")
    return pairs.withColumn("rank", F.rank().over(W.partitionBy("qid").orderBy("distance"))).where(F.col("rank") <= k)


def _nearest(q: Queries, weighted: bool, shape: np.ndarray | None, k: int):
    def distances(x: np.ndarray) -> np.ndarray:
        out = np.empty((len(x), len(q.ids)))
        step = max(1, 4_000_000 // max(1, q.mu.size))
        for lo in range(0, len(x), step):
            diff = x[lo : lo + step, None, :] - q.mu[None]
            if shape is not None:
                out[lo : lo + step] = np.einsum("nqi,ij,nqj->nq", diff, shape, diff)
            else:
                out[lo : lo + step] = (diff * diff * (1 / (q.sigma * q.sigma))[None] if weighted else diff * diff).sum(2)
        return np.sqrt(out)

    def run(batches):
        for batch in batches:
            if batch.num_rows:
                ids, dist = np.asarray(batch.column(0), np.int64), distances(matrix(batch.column(1)))
                bar = np.partition(dist, min(k, len(dist)) - 1, axis=0)[min(k, len(dist)) - 1]
                row, col = np.nonzero(dist <= bar[None])
                yield pa.RecordBatch.from_arrays([pa.array(np.array(q.ids, np.int64)[col]), pa.array(ids[row]), pa.array(dist[row, col])], names=["qid", "id", "distance"])

    return run


def z_of(coverage: float) -> float:
    return NormalDist().inv_cdf(0.5 + coverage / 2)


def box_candidates(db: DataFrame, queries: DataFrame, coverage: float = 0.95) -> DataFrame:
    """Pairs whose boxes of the given coverage meet in every feature: (qid, id, mu, sigma, q_mu, q_sigma)."""
    z = z_of(coverage)
    q = asked(queries)
    gap = F.zip_with("mu", "q_mu", lambda a, b: F.abs(a - b))
    reach = F.zip_with("sigma", "q_sigma", lambda a, b: F.lit(z) * (a + b))
    return db.select("id", "mu", "sigma").join(q, F.forall(F.zip_with(gap, reach, lambda g, r: g <= r), lambda ok: ok))


def box_join(db: DataFrame, queries: DataFrame, coverage: float = 0.95, cell: float | None = None) -> DataFrame:
    """The pairs of ``box_candidates`` by an equi-join on buckets of the first feature, for query sets beyond a broadcast.

    Both sides' intervals on the first feature are spelled out in cells; a pair is compared in the first
    cell that both have.  ``cell`` defaults to the mean width of the objects' intervals.
    """
    z = z_of(coverage)
    first = lambda c, sign: F.get(f"{c}mu", F.lit(0)) + sign * z * F.get(f"{c}sigma", F.lit(0))
    if cell is None:
        cell = db.agg(F.avg(2 * z * F.get("sigma", F.lit(0)))).first()[0] or 1.0
    at = lambda c, sign: F.floor(first(c, sign) / cell)
    objects = db.select("id", "mu", "sigma", at("", -1).alias("_from"), F.explode(F.sequence(at("", -1), at("", 1))).alias("_cell"))
    asked_ = queries.select("qid", F.col("mu").alias("q_mu"), F.col("sigma").alias("q_sigma"))
    asked_ = asked_.select("*", at("q_", -1).alias("_q_from"), F.explode(F.sequence(at("q_", -1), at("q_", 1))).alias("_cell"))
    gap = F.zip_with("mu", "q_mu", lambda a, b: F.abs(a - b))
    reach = F.zip_with("sigma", "q_sigma", lambda a, b: F.lit(z) * (a + b))
    pairs = objects.join(asked_, "_cell").where(F.col("_cell") == F.greatest("_from", "_q_from"))
    return pairs.where(F.forall(F.zip_with(gap, reach, lambda g, r: g <= r), lambda ok: ok)).select("qid", "id", "mu", "sigma", "q_mu", "q_sigma")


def box(db: DataFrame, queries: DataFrame, coverage: float = 0.95, kind: str = "mliq", k: int = 1, threshold: float = 0.2, combine: str = "variance", denominator: str = "candidates", d: int | None = None) -> DataFrame:
    """Box filter, then exact refinement of the candidates; true answers outside their box are lost."""
    found = box_candidates(db, queries, coverage)
    ld = log_match(F.col("mu"), F.col("sigma"), F.col("q_mu"), F.col("q_sigma"), combine, d)
    pairs = found.select("qid", "id", ld.alias("log_density"))
    if kind == "mliq":
        return pairs.withColumn("rank", F.rank().over(W.partitionBy("qid").orderBy(F.desc("log_density")))).where(F.col("rank") <= k)
    if denominator == "database":
        from .identify import scores

        totals = lse.total(scores(db, queries, combine), ["qid"], "log_density")
    else:
        totals = lse.total(pairs, ["qid"], "log_density")
    return pairs.join(F.broadcast(totals), "qid").withColumn("p", F.exp(F.col("log_density") - F.col("log_total"))).drop("log_total").where(F.col("p") >= threshold)


def dismissed(found: DataFrame, queries: DataFrame) -> DataFrame:
    """Queries whose true object the filter lost: (qid, truth_id)."""
    return queries.select("qid", F.col("truth_id")).join(found.select("qid", F.col("id").alias("truth_id")), ["qid", "truth_id"], "left_anti")


assert math.isclose(z_of(0.95), 1.959964, abs_tol=1e-5)
