"""Bounds of a density over a box of parameters.

For a point at distance g from a box's range of means, no density in the box is higher than the one
at distance g whose spread is g itself, or the nearest spread that the box has: with g fixed, the
normal density as a function of its spread peaks where the spread equals the distance.  That one
form covers all sections of the upper hull.  The lowest density is at a corner: the far mean with
the smallest or the largest spread.  An uncertain query widens both spreads of the box.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

from .density import HALF_LOG_2PI, STEP, combine_sigma, log_normal, np_sum_log


def _gap(mu_lo: Column, mu_hi: Column, x: Column) -> Column:
    return F.greatest(mu_lo - x, x - mu_hi, F.lit(0.0))


def log_hull(mu_lo: Column, mu_hi: Column, sg_lo: Column, sg_hi: Column, x: Column) -> Column:
    """ln of the upper bound at x, one feature."""
    g = _gap(mu_lo, mu_hi, x)
    return log_normal(g, F.lit(0.0), F.least(F.greatest(g, sg_lo), sg_hi))


def log_floor(mu_lo: Column, mu_hi: Column, sg_lo: Column, sg_hi: Column, x: Column, corners: int = 4) -> Column:
    """ln of the lower bound at x, one feature; the two corners at the far mean suffice."""
    means = [mu_lo, mu_hi] if corners == 4 else [F.when(x - mu_lo > mu_hi - x, mu_lo).otherwise(mu_hi)]
    return F.least(*[log_normal(x, m, s) for m in means for s in (sg_lo, sg_hi)])


def hull_sector(mu_lo: Column, mu_hi: Column, sg_lo: Column, sg_hi: Column, x: Column) -> Column:
    """Which of the seven sections of the hull x falls in, 1 to 7 from left to right."""
    left, right = mu_lo - x, x - mu_hi
    return (
        F.when(left > sg_hi, 1).when(left > sg_lo, 2).when(left > 0, 3).when(right <= 0, 4)
        .when(right <= sg_lo, 5).when(right <= sg_hi, 6).otherwise(7)
    )


def widened(sg: Column, q_sigma: Column, combine: str = "variance") -> Column:
    return combine_sigma(sg, q_sigma, combine)


def _combined(sg: np.ndarray, q_sigma: np.ndarray, combine: str) -> np.ndarray:
    return np.sqrt(sg * sg + q_sigma * q_sigma) if combine == "variance" else sg + q_sigma


def _np_log(g: np.ndarray, s: np.ndarray) -> np.ndarray:
    return -HALF_LOG_2PI - np.log(s) - 0.5 * (g / s) ** 2


def np_bounds(box: tuple[np.ndarray, ...], q_mu: np.ndarray, q_sigma: np.ndarray, combine: str = "variance", floors: bool = True) -> tuple[np.ndarray, np.ndarray | None]:
    """(ln hull, ln floor), one row per box and one column per query; box: mu_lo, mu_hi, sg_lo, sg_hi."""
    n, m, d = len(box[0]), len(q_mu), q_mu.shape[-1]
    hull, floor = np.empty((n, m)), np.empty((n, m)) if floors else None
    x, t = np.ascontiguousarray(q_mu.T)[:, None], np.ascontiguousarray(q_sigma.T)[:, None]
    step = max(1, STEP // max(1, m * d))
    for i in range(0, n if m else 0, step):
        mu_lo, mu_hi, sg_lo, sg_hi = (np.ascontiguousarray(b[i : i + step].T)[:, :, None] for b in box)
        # squares of the spreads: the best one is the distance itself, clipped
        lo, hi = (s * s + t * t if combine == "variance" else (s + t) ** 2 for s in (sg_lo, sg_hi))
        right, left = x - mu_lo, mu_hi - x
        near = np.maximum(np.maximum(-right, -left), 0.0)
        near *= near
        best = np.minimum(np.maximum(near, lo), hi)
        near /= best
        hull[i : i + step] = -d * HALF_LOG_2PI - 0.5 * (np_sum_log(best) + near.sum(0))
        if floors:
            far = np.maximum(right, left, out=right)
            far *= far
            wide = np.log(np.divide(hi, lo, out=left))
            wide += np.divide(far, hi, out=hi)
            far /= lo
            floor[i : i + step] = -d * HALF_LOG_2PI - 0.5 * (np_sum_log(lo) + np.maximum(far, wide, out=far).sum(0))
    return hull, floor
