"""A hierarchical index over the objects' boxes of a given coverage: the published rival of the tree.

Objects are laid out in pages by halving the widest side of their boxes, as the tree's pages are, and
every page keeps the rectangle around its boxes.  A query reads the pages whose rectangle meets its own
box, keeps the objects whose box does, and scores them exactly; true answers outside their box are lost,
which is the filter's known defect.  Candidates stay distributed; the driver holds one rectangle a page.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from ..functions import lse
from ..functions.density import np_log_match
from .baselines import z_of
from .identify import Queries, matrix, query_batches
from .tree import build as tree_build
from .tree.search import PAIR_LIMIT, only_pages

CANDIDATES = "qid long, id long, log_density double"


@dataclass
class BoxIndex:
    tree: tree_build.Tree
    coverage: float
    ids: np.ndarray
    lo: np.ndarray
    hi: np.ndarray
    n: np.ndarray
    #: Rectangles of all inner pages.
    inner_lo: np.ndarray
    inner_hi: np.ndarray


def build(db: DataFrame, capacity: int = 32, coverage: float = 0.95, group_rows: int = tree_build.GROUP_ROWS) -> BoxIndex:
    z, tree = z_of(coverage), tree_build.build(db, capacity, "boxes", group_rows)
    d = len(tree.pages.select("mu_lo").first()[0]) if tree.size else 0
    side = lambda sign: [F.get("mu", F.lit(i)) + sign * z * F.get("sigma", F.lit(i)) for i in range(d)]
    aggs = [F.min(c).alias(f"lo{i}") for i, c in enumerate(side(-1))] + [F.max(c).alias(f"hi{i}") for i, c in enumerate(side(1))]
    rects = tree.members.groupBy("page_id").agg(F.count("*").alias("n"), *aggs).join(tree.leaf_pages.select("page_id", "parent"), "page_id").orderBy("page_id").toPandas()
    lo, hi = (rects[[f"{c}{i}" for i in range(d)]].to_numpy(float) for c in ("lo", "hi"))
    up = {r["page_id"]: r["parent"] for r in tree.pages.where("level > 0").select("page_id", "parent").collect()}
    box: dict[int, tuple[np.ndarray, np.ndarray]] = {}
    for i, page in enumerate(rects["parent"].tolist()):
        while page in up:
            a, b = box.get(page, (lo[i], hi[i]))
            box[page] = np.minimum(a, lo[i]), np.maximum(b, hi[i])
            page = up[page]
    inner = np.array([b[0] for b in box.values()]).reshape(-1, d), np.array([b[1] for b in box.values()]).reshape(-1, d)
    return BoxIndex(tree, coverage, rects["page_id"].to_numpy(np.int64), lo, hi, rects["n"].to_numpy(np.int64), *inner)


def _meets(lo: np.ndarray, hi: np.ndarray, q: Queries, z: float) -> np.ndarray:
    """(queries, pages): whose rectangles meet."""
    out = np.ones((len(q.ids), len(lo)), bool)
    for i in range(lo.shape[1]):
        out &= (lo[None, :, i] <= (q.mu + z * q.sigma)[:, None, i]) & (hi[None, :, i] >= (q.mu - z * q.sigma)[:, None, i])
    return out


def _batches(index: BoxIndex, queries: DataFrame) -> list[Queries]:
    return query_batches(queries, max(1, PAIR_LIMIT // max(1, len(index.ids))))


def candidates(index: BoxIndex, queries: DataFrame, combine: str = "variance") -> DataFrame:
    """(qid, id, log_density) of the objects whose box meets the query's, from the pages that may hold one."""
    z, out = z_of(index.coverage), None
    for q in _batches(index, queries) if index.tree.size else []:
        take = _meets(index.lo, index.hi, q, z)
        wanted = np.flatnonzero(take.any(0))
        asked = {int(index.ids[p]): np.flatnonzero(take[:, p]) for p in wanted}

        def score(batches: Iterator[pa.RecordBatch], q: Queries = q, asked: dict = asked) -> Iterator[pa.RecordBatch]:
            qids = np.array(q.ids, np.int64)
            for batch in batches:
                if not batch.num_rows:
                    continue
                page, ids = np.asarray(batch.column(0), np.int64), np.asarray(batch.column(1), np.int64)
                mu, sigma, found = matrix(batch.column(2)), matrix(batch.column(3)), []
                for p in np.unique(page):
                    own, who = np.flatnonzero(page == p), asked[int(p)]
                    gap = np.abs(mu[own][:, None] - q.mu[who][None]) <= z * (sigma[own][:, None] + q.sigma[who][None])
                    r, c = np.nonzero(gap.all(2))
                    if len(r):
                        ld = np_log_match(mu[own], sigma[own], q.mu[who], q.sigma[who], combine)
                        found.append((qids[who[c]], ids[own[r]], ld[r, c]))
                if found:
                    yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(x)) for x in zip(*found, strict=True)], names=["qid", "id", "log_density"])

        part = only_pages(index.tree, index.ids[wanted]).select("page_id", "id", "mu", "sigma").mapInArrow(score, CANDIDATES)
        out = part if out is None else out.unionByName(part)
    return out if out is not None else index.tree.members.sparkSession.createDataFrame([], CANDIDATES)


def mliq(index: BoxIndex, queries: DataFrame, k: int = 1, combine: str = "variance") -> DataFrame:
    """The k most likely of the candidates, ties included: (qid, id, log_density, rank)."""
    found = candidates(index, queries, combine)
    return found.withColumn("rank", F.rank().over(W.partitionBy("qid").orderBy(F.desc("log_density")))).where(F.col("rank") <= k)


def tiq(index: BoxIndex, queries: DataFrame, threshold: float, combine: str = "variance") -> DataFrame:
    """The candidates of at least the threshold among the candidates: (qid, id, log_density, p)."""
    found = candidates(index, queries, combine)
    totals = lse.total(found, ["qid"], "log_density")
    rows = found.join(F.broadcast(totals), "qid")  # one row a query
    return rows.withColumn("p", F.exp(F.col("log_density") - F.col("log_total"))).drop("log_total").where(F.col("p") >= threshold)


def page_reads(index: BoxIndex, queries: DataFrame) -> DataFrame:
    """(qid, leaf_read, inner_read, rows_read), the same for every kind of query."""
    z, rows = z_of(index.coverage), []
    for q in _batches(index, queries) if index.tree.size else []:
        leaf, inner = _meets(index.lo, index.hi, q, z), _meets(index.inner_lo, index.inner_hi, q, z)
        rows += [(i, int(a.sum()), int(b.sum()), int(index.n[a].sum())) for i, a, b in zip(q.ids, leaf, inner, strict=True)]
    return index.tree.members.sparkSession.createDataFrame(rows, "qid long, leaf_read long, inner_read long, rows_read long")
