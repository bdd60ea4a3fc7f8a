"""Quantised storage: every vector as two bytes a feature, searched by the bounds of its cell.

Cells are even in the means and in the logarithm of the spreads; the bounds of a page hold for a
cell too, so scanning the small rows leaves a sure superset of the answer for refinement.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.bounds import _combined, _np_log
from ..functions.density import HALF_LOG_2PI
from .identify import Queries, matrix, mliq_scan, query_batches

LEVELS = 256


@dataclass
class Grid:
    mu_lo: np.ndarray
    mu_step: np.ndarray
    sg_lo: np.ndarray
    sg_step: np.ndarray

    def cells(self, code_mu: np.ndarray, code_sg: np.ndarray) -> tuple[np.ndarray, ...]:
        lo, s = self.mu_lo + code_mu * self.mu_step, self.sg_lo + code_sg * self.sg_step
        return lo - 1e-12, lo + self.mu_step + 1e-12, np.exp(s - 1e-12), np.exp(s + self.sg_step + 1e-12)


def quantised(db: DataFrame, d: int) -> tuple[DataFrame, Grid]:
    """(id, code) with 2d bytes a row, and the grid."""
    aggs = [f(F.get(c, F.lit(i))) for c in ("mu", "sigma") for f in (F.min, F.max) for i in range(d)]
    row = db.agg(*aggs).first()
    a = np.array([0.0 if v is None else v for v in row], float).reshape(2, 2, d)
    log_sg = np.log(np.maximum(a[1], 1e-300))
    step = lambda lo, hi: np.maximum((hi - lo) / LEVELS, 1e-12)
    grid = Grid(a[0, 0], step(a[0, 0], a[0, 1]), log_sg[0], step(log_sg[0], log_sg[1]))

    def encode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                m = np.clip((matrix(batch.column(1)) - grid.mu_lo) / grid.mu_step, 0, LEVELS - 1).astype(np.uint8)
                s = np.clip((np.log(matrix(batch.column(2))) - grid.sg_lo) / grid.sg_step, 0, LEVELS - 1).astype(np.uint8)
                yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([r.tobytes() for r in np.hstack([m, s])], pa.binary())], names=["id", "code"])

    return db.select("id", "mu", "sigma").mapInArrow(encode, "id long, code binary"), grid


def quantised_mliq(db: DataFrame, queries: DataFrame, k: int, d: int, combine: str = "variance") -> DataFrame:
    """Most likely objects: bounds on the codes, then exact densities of what may qualify."""
    codes, grid = quantised(db, d)
    ids: DataFrame | None = None
    for q in query_batches(queries):
        found = codes.mapInArrow(_survivors(q, grid, k, d, combine), "id long").distinct()
        ids = found if ids is None else ids.unionByName(found).distinct()
    return mliq_scan(db if ids is None else db.join(ids, "id", "left_semi"), queries, k, combine)


#: Rows whose pairs with all queries are bounded at once, features that are bounded for all pairs, pairs held before they are thinned.
ROWS, DENSE, HELD = 256, 3, 1_000_000


def _hull(cells: tuple[np.ndarray, ...], x: np.ndarray, qs: np.ndarray, combine: str) -> np.ndarray:
    lo, hi, sl, sh = cells
    gap = np.maximum(np.maximum(lo - x, x - hi), 0.0)
    s = np.clip(gap, _combined(sl, qs, combine), _combined(sh, qs, combine))
    return _np_log(gap, s)


def _floor(cells: tuple[np.ndarray, ...], x: np.ndarray, qs: np.ndarray, combine: str) -> np.ndarray:
    lo, hi, sl, sh = cells
    far = np.maximum(np.abs(x - lo), np.abs(x - hi))
    return np.minimum(_np_log(far, _combined(sl, qs, combine)), _np_log(far, _combined(sh, qs, combine)))


def _survivors(q: Queries, grid: Grid, k: int, d: int, combine: str):
    """Per partition: k of its own cells' floors bound the k-th best from below.

    A pair is given up as soon as its hull over some features, with the best that the others could add,
    is below that bar; floors are taken of the rest only, since a floor under its hull raises no bar.
    """
    n = len(q.ids)
    most = np.array([-HALF_LOG_2PI - np.log(_combined(np.exp(grid.sg_lo[f] - 1e-12), q.sigma[:, f], combine)) for f in range(d)])
    rest = np.vstack([np.cumsum(most[::-1], axis=0)[::-1], np.zeros((1, n))]) + 1e-9  # what features f and later can add

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bar, found = np.full((n, k), -np.inf), (np.empty(0, np.int64), np.empty(0, np.int64), np.empty(0))
        for batch in batches:
            if not batch.num_rows:
                continue
            ids = np.asarray(batch.column(0), np.int64)
            code = np.frombuffer(b"".join(batch.column(1).to_pylist()), np.uint8).reshape(-1, 2 * d)
            cells = grid.cells(code[:, :d], code[:, d:])
            for at in range(0, len(ids), ROWS):
                part, hull = [c[at : at + ROWS] for c in cells], np.zeros((len(ids[at : at + ROWS]), n))
                first = min(DENSE, d)
                for f in range(first):
                    hull += _hull([c[:, f, None] for c in part], q.mu[None, :, f], q.sigma[None, :, f], combine)
                r, c = np.nonzero(hull + rest[first] >= bar[:, 0])
                hull = hull[r, c]
                for f in range(first, d):
                    hull = hull + _hull([x[r, f] for x in part], q.mu[c, f], q.sigma[c, f], combine)
                    may = hull + rest[f + 1, c] >= bar[c, 0]
                    r, c, hull = r[may], c[may], hull[may]
                floor = sum((_floor([x[r, f] for x in part], q.mu[c, f], q.sigma[c, f], combine) for f in range(d)), np.zeros(len(r)))
                order = np.lexsort((-floor, c))
                by = c[order]
                place = np.arange(len(by)) - np.searchsorted(by, by)
                top = place < k
                fresh = np.full((n, k), -np.inf)
                fresh[by[top], place[top]] = floor[order[top]]
                bar = np.sort(np.hstack([bar, fresh]), axis=1)[:, -k:]
                found = tuple(np.concatenate(x) for x in zip(found, (ids[at + r], c, hull), strict=True))
                if len(found[0]) > HELD:
                    found = tuple(x[found[2] + 1e-9 >= bar[found[1], 0]] for x in found)
        yield pa.RecordBatch.from_arrays([pa.array(np.unique(found[0][found[2] + 1e-9 >= bar[found[1], 0]]))], names=["id"])

    return run
