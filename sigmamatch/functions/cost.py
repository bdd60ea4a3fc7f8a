"""Access cost of a box: the integral of its upper hull, per feature, as logarithms.

The normal pieces on both sides add up to one density's whole mass, 1; between the means the hull is
constant; where the best spread equals the distance it falls like 1/distance, which integrates to a
logarithm.  So the integral is ``1 + 2 ln(s_hi/s_lo)/sqrt(2 pi e) + (mu_hi - mu_lo)/(sqrt(2 pi) s_lo)``.
``poly5`` takes the normal masses from a polynomial of degree 5, ``numeric`` integrates the hull.
"""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

from .density import HALF_LOG_2PI

# A published polynomial approximation of the normal distribution function.
CDF_SCALE = 0.2316419
CDF_POLY = (0.319381530, -0.356563782, 1.781477937, -1.821255978, 1.330274429)


def cdf_poly5(z: np.ndarray) -> np.ndarray:
    t = 1 / (1 + CDF_SCALE * np.abs(z))
    tail = np.exp(-HALF_LOG_2PI - 0.5 * z * z) * sum(c * t ** (i + 1) for i, c in enumerate(CDF_POLY))
    return np.where(z >= 0, 1 - tail, tail)


def np_log_access_cost(mu_lo, mu_hi, sg_lo, sg_hi, cdf: str = "exact") -> np.ndarray:
    """ln of the integral for each feature."""
    mu_lo, mu_hi, sg_lo, sg_hi = (np.asarray(x, float) for x in (mu_lo, mu_hi, sg_lo, sg_hi))
    flat = (mu_hi - mu_lo) / (math.sqrt(2 * math.pi) * sg_lo)
    sloped = 2 * np.log(sg_hi / sg_lo) / math.sqrt(2 * math.pi * math.e)
    if cdf == "exact":
        return np.log1p(flat + sloped)
    if cdf == "poly5":
        # tails beyond one large spread, and shoulders within one small spread, on both sides
        mass = 2 * (cdf_poly5(np.asarray(-1.0)) + cdf_poly5(np.asarray(1.0)) - cdf_poly5(np.asarray(0.0)))
        return np.log(mass + flat + sloped)
    if cdf == "numeric":
        out = np.empty(mu_lo.shape)
        for i in np.ndindex(mu_lo.shape):
            x = np.linspace(mu_lo[i] - 12 * sg_hi[i], mu_hi[i] + 12 * sg_hi[i], 400_001)
            g = np.maximum(np.maximum(mu_lo[i] - x, x - mu_hi[i]), 0)
            s = np.clip(g, sg_lo[i], sg_hi[i])
            y = np.exp(-HALF_LOG_2PI - np.log(s) - 0.5 * (g / s) ** 2)
            out[i] = np.log(((y[1:] + y[:-1]) / 2 * np.diff(x)).sum())
        return out
    raise ValueError("cdf must be exact, poly5 or numeric")


def box_cost(mu: np.ndarray, sigma: np.ndarray) -> float:
    """ln of a node's access cost: features are independent, so their integrals multiply."""
    return float(np_log_access_cost(mu.min(0), mu.max(0), sigma.min(0), sigma.max(0)).sum())


def log_access_cost(mu_lo: Column, mu_hi: Column, sg_lo: Column, sg_hi: Column) -> Column:
    flat = (mu_hi - mu_lo) / (F.lit(math.sqrt(2 * math.pi)) * sg_lo)
    return F.log(F.lit(1.0) + F.lit(2 / math.sqrt(2 * math.pi * math.e)) * F.log(sg_hi / sg_lo) + flat)
