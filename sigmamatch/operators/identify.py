"""Identification by scan: posterior, most likely objects, and objects above a threshold.

Queries are few and travel to the data: up to ``QUERY_BATCH`` at a time they go along with the task
as two matrices, each Arrow batch is scored at once, and a partition returns per query only its best
rows and a pair (m, s) for its share of the total.  Best rows and pairs are exchanged once by query,
and windows over that exchange give ranks, totals and probabilities: one scan answers either kind of
query.  A threshold of t leaves at most 1/t rows a partition and query; below ``LOW`` that is no bound
worth having, and the partial answers are written to the shared folder and joined with the totals, so
no task holds all rows of a query.  ``backend="sql"`` scores in generated code instead, with the
queries (``QUERY_BATCH`` at most at a time) broadcast to a nested loop join.

A null vector, a null feature or vectors of different lengths raise; ``sources.model.checked`` drops
such rows or sets them apart.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from ..functions import lse
from ..functions.density import log_match, np_log_match
from ..sources.io import kept

#: Queries that are answered in one scan; more are cut into several.
QUERY_BATCH = 4096
#: A probability this close to the threshold counts as equal to it.
TOLERANCE = 1e-12
#: Thresholds below this may leave very many rows a query.
LOW = 1e-3
#: Largest query set that joins broadcast.
BROADCAST_BYTES = 64 << 20


class Queries:
    """Queries as matrices; made on the driver, where the caller's query set is."""

    def __init__(self, rows: list) -> None:
        self.ids = [int(r["qid"]) for r in rows]
        self.mu = np.array([r["mu"] for r in rows], float)
        self.sigma = np.array([r["sigma"] for r in rows], float)


def query_batches(queries: DataFrame, size: int = QUERY_BATCH) -> list[Queries]:
    rows = queries.select("qid", "mu", "sigma").collect()
    if any(s < 0 or not math.isfinite(s) for r in rows for s in r["sigma"]):
        raise ValueError("a query's spreads must be finite and at least 0")
    return [Queries(rows[i : i + size]) for i in range(0, len(rows), size)]


def matrix(column: pa.Array) -> np.ndarray:
    """A list column of equal lengths as a matrix; anything else raises, since values would change rows."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    n = len(column)
    if not n:
        return np.empty((0, 0))
    values = column.flatten()
    if column.null_count or values.null_count:
        raise ValueError("a vector or a feature is null")
    lengths = np.diff(np.asarray(column.offsets))
    if (lengths != lengths[0]).any():
        raise ValueError(f"vectors of {lengths.min()} to {lengths.max()} features in one table")
    return np.asarray(values, float).reshape(n, -1)


def asked(queries: DataFrame) -> DataFrame:
    """Queries to be broadcast as (qid, q_mu, q_sigma); more than ``BROADCAST_BYTES`` of them raise."""
    batches = query_batches(queries, 1 << 62)
    size = sum(b.mu.nbytes + b.sigma.nbytes for b in batches)
    if size > BROADCAST_BYTES:
        raise ValueError(f"queries of {size} bytes can't be broadcast: ask in batches, or use the Arrow backend")
    return F.broadcast(queries.select("qid", F.col("mu").alias("q_mu"), F.col("sigma").alias("q_sigma")))


def scores(db: DataFrame, queries: DataFrame, combine: str = "variance", backend: str = "arrow", prior: str | None = None, d: int | None = None) -> DataFrame:
    """(qid, id, log_density) for every pair; with a prior column, plus its logarithm."""
    extra = [prior] if prior else []
    if backend == "sql":
        q = asked(queries)
        ld = log_match(F.col("mu"), F.col("sigma"), F.col("q_mu"), F.col("q_sigma"), combine, d)
        if prior:
            ld = ld + F.log(F.col(prior))
        return db.select("id", "mu", "sigma", *extra).crossJoin(q).select("qid", "id", ld.alias("log_density"))
    out = None
    for batch in query_batches(queries):
        part = db.select("id", "mu", "sigma", *extra).mapInArrow(_score_all(batch, combine, bool(prior)), "qid long, id long, log_density double")
        out = part if out is None else out.unionByName(part)
    return out if out is not None else db.sparkSession.createDataFrame([], "qid long, id long, log_density double")


def _batch_scores(batch: pa.RecordBatch, q: Queries, combine: str, prior: bool) -> tuple[np.ndarray, np.ndarray]:
    ids = np.asarray(batch.column(0), np.int64)
    ld = np_log_match(matrix(batch.column(1)), matrix(batch.column(2)), q.mu, q.sigma, combine)
    if prior:
        ld = ld + np.log(np.asarray(batch.column(3), float))[:, None]
    return ids, ld


def _score_all(q: Queries, combine: str, prior: bool):
    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        qids = np.array(q.ids, np.int64)
        for batch in batches:
            if batch.num_rows:
                ids, ld = _batch_scores(batch, q, combine, prior)
                yield pa.RecordBatch.from_arrays([pa.array(np.tile(qids, len(ids))), pa.array(np.repeat(ids, len(qids))), pa.array(ld.reshape(-1))], names=["qid", "id", "log_density"])

    return score


#: Rows that a task holds back while the bar of a threshold query still rises.
FLUSH = 1_000_000
PARTIAL = "qid long, id long, log_density double, m double, s double"


def _partial(q: Queries, combine: str, prior: bool, k: int | None, log_threshold: float | None):
    """Per partition and query: the k best with ties, or what may reach the threshold; and (m, s)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        n = len(q.ids)
        m, s = np.full(n, -np.inf), np.zeros(n)
        kept_q, kept_id, kept_ld = np.empty(0, np.int64), np.empty(0, np.int64), np.empty(0)
        for batch in batches:
            if not batch.num_rows:
                continue
            ids, ld = _batch_scores(batch, q, combine, prior)
            m, s = lse.np_merge(m, s, *lse.np_pairs(ld))
            if k is not None:
                bar = np.partition(ld, len(ld) - k, axis=0)[len(ld) - k] if len(ld) > k else np.full(n, -np.inf)
            else:
                with np.errstate(divide="ignore"):
                    bar = log_threshold + m + np.log(s) - 1e-9  # the partition's own total is a lower bound of the total
            row, col = np.nonzero(ld >= bar[None])
            kept_q, kept_id, kept_ld = np.concatenate([kept_q, col]), np.concatenate([kept_id, ids[row]]), np.concatenate([kept_ld, ld[row, col]])
            if k is not None or len(kept_q) > FLUSH:
                kept_q, kept_id, kept_ld = _trim(kept_q, kept_id, kept_ld, k, None if k is not None else bar)
            if k is None and len(kept_q) > FLUSH:  # a very low threshold: pass rows on rather than hold them
                yield _rows(np.array(q.ids, np.int64)[kept_q], kept_id, kept_ld)
                kept_q, kept_id, kept_ld = kept_q[:0], kept_id[:0], kept_ld[:0]
        yield _rows(np.array(q.ids, np.int64)[kept_q], kept_id, kept_ld)
        none = pa.nulls(n)
        yield pa.RecordBatch.from_arrays([pa.array(np.array(q.ids, np.int64)), none.cast(pa.int64()), none.cast(pa.float64()), pa.array(m), pa.array(s)], names=["qid", "id", "log_density", "m", "s"])

    return run


def _rows(qid: np.ndarray, ids: np.ndarray, ld: np.ndarray) -> pa.RecordBatch:
    none = pa.nulls(len(qid), pa.float64())
    return pa.RecordBatch.from_arrays([pa.array(qid), pa.array(ids.astype(np.int64)), pa.array(ld), none, none], names=["qid", "id", "log_density", "m", "s"])


def _trim(q: np.ndarray, ids: np.ndarray, ld: np.ndarray, k: int | None, bar: np.ndarray | None):
    if bar is not None:
        keep = ld >= bar[q]
        return q[keep], ids[keep], ld[keep]
    order = np.lexsort((-ld, q))
    q, ids, ld = q[order], ids[order], ld[order]
    first = np.flatnonzero(np.r_[True, q[1:] != q[:-1]]) if len(q) else np.empty(0, np.int64)
    size = np.diff(np.r_[first, len(q)])
    worst = ld[first + np.minimum(size, k) - 1]  # ties with the k-th stay
    keep = ld >= np.repeat(worst, size)
    return q[keep], ids[keep], ld[keep]


def _partials(db: DataFrame, queries: DataFrame, combine: str, prior: str | None, k: int | None, threshold: float | None) -> DataFrame:
    cols = ["id", "mu", "sigma", *([prior] if prior else [])]
    log_threshold = None if threshold is None else math.log(threshold) if threshold > 0 else -math.inf
    out = None
    for batch in query_batches(queries):
        part = db.select(*cols).mapInArrow(_partial(batch, combine, bool(prior), k, log_threshold), PARTIAL)
        out = part if out is None else out.unionByName(part)
    return out if out is not None else db.sparkSession.createDataFrame([], PARTIAL)


def _probable(parts: DataFrame) -> DataFrame:
    """The rows of partial answers with p: totals by a window over the exchange that the rows need anyway."""
    by, counts = W.partitionBy("qid"), F.col("s") > 0
    largest = parts.withColumn("_m", F.max(F.when(counts, F.col("m"))).over(by))
    summed = largest.withColumn("_t", F.sum(F.when(counts, F.col("s") * F.exp(F.col("m") - F.col("_m")))).over(by))
    return summed.where("id is not null").withColumn("p", F.exp(F.col("log_density") - F.col("_m") - F.log("_t"))).drop("_m", "_t", "m", "s")


def _with_totals(rows: DataFrame, totals: DataFrame) -> DataFrame:
    # totals have one row a query, and queries come from a driver's list in batches
    return rows.join(F.broadcast(totals), "qid").withColumn("p", F.exp(F.col("log_density") - F.col("log_total"))).drop("log_total")


def mliq_scan(db: DataFrame, queries: DataFrame, k: int = 1, combine: str = "variance", with_probability: bool = False, prior: str | None = None) -> DataFrame:
    """The k most likely objects of each query, in one scan; objects tied with the k-th belong to the answer."""
    parts = _partials(db, queries, combine, prior, k, None)
    rows = _probable(parts) if with_probability else parts.where("id is not null").select("qid", "id", "log_density")
    return rows.withColumn("rank", F.rank().over(W.partitionBy("qid").orderBy(F.desc("log_density")))).where(F.col("rank") <= k)


def most_likely(db: DataFrame, queries: DataFrame, combine: str = "variance", d: int | None = None) -> DataFrame:
    """(qid, id, log_density) of the single most likely object by a grouped aggregate; of tied ones, the least id."""
    pairs = scores(db, queries, combine, "sql", d=d)
    best = pairs.groupBy("qid").agg(F.max_by(F.struct("id", "log_density"), F.struct("log_density", -F.col("id"))).alias("b"))
    return best.select("qid", "b.id", "b.log_density")


def mliq_lateral(db: DataFrame, queries: DataFrame, k: int = 1, combine: str = "variance") -> DataFrame:
    """``mliq_scan`` as a lateral join: each query is joined with the ranked objects of its own subquery."""
    pairs = scores(db, queries, combine, "sql").select(F.col("qid").alias("_q"), "id", "log_density")
    # a name and an expression of its own: the subquery holds the queries too
    q = queries.select((F.col("qid") + F.lit(0)).alias("_asked"))
    ranked = pairs.withColumn("rank", F.rank().over(W.partitionBy("_q").orderBy(F.desc("log_density")))).where(F.col("rank") <= k)
    own = ranked.where(F.col("_q") == F.col("_asked").outer()).select("id", "log_density", "rank")
    return q.lateralJoin(own).select(F.col("_asked").alias("qid"), "id", "log_density", "rank")


def tiq_scan(db: DataFrame, queries: DataFrame, threshold: float, combine: str = "variance", prior: str | None = None) -> DataFrame:
    """The objects whose probability is at least the threshold, in one scan."""
    parts = _partials(db, queries, combine, prior, None, threshold)
    if threshold < LOW:
        parts = kept(parts, "partials")
        rows = _with_totals(parts.where("id is not null").select("qid", "id", "log_density"), _totals(parts))
    else:
        rows = _probable(parts)
    return rows.where(F.col("p") >= threshold - TOLERANCE)


def _totals(parts: DataFrame) -> DataFrame:
    return lse.merged(parts.where("m is not null and s > 0").select("qid", "m", "s"), ["qid"])


def posterior(db: DataFrame, queries: DataFrame, combine: str = "variance", prior: str | None = None, candidates: DataFrame | None = None, denominator: str = "candidates", backend: str = "arrow", d: int | None = None) -> DataFrame:
    """P(object | query) for every pair, or for the pairs (qid, id) in ``candidates``.

    With candidates, the denominator runs over them or over the whole database.  Totals over the
    database come from a scan of their own that returns a pair (m, s) a partition and query.
    """
    pairs = scores(db, queries, combine, backend, prior, d)
    if candidates is None or denominator == "database":
        totals = _totals(_partials(db, queries, combine, prior, 1, None))
        chosen = pairs if candidates is None else pairs.join(candidates.select("qid", "id").distinct(), ["qid", "id"], "left_semi")
    else:
        chosen = kept(pairs.join(candidates.select("qid", "id").distinct(), ["qid", "id"], "left_semi"), "chosen")
        totals = lse.total(chosen, ["qid"], "log_density")
    return _with_totals(chosen, totals)


def on_subset(db: DataFrame, subset: DataFrame, queries: DataFrame, k: int, combine: str = "variance", scope: str = "filtered") -> DataFrame:
    """Most likely objects among ``subset`` (id); the filter changes the denominator unless scope is database."""
    inside = db.join(subset.select("id").distinct(), "id", "left_semi")
    if scope != "database":
        return mliq_scan(inside, queries, k, combine, with_probability=True)
    return _with_totals(mliq_scan(inside, queries, k, combine), _totals(_partials(db, queries, combine, None, 1, None)))
