"""Match densities between uncertain vectors.

Two independent normal measurements of one true value differ by a normal amount; integrating the
true value out leaves a normal density of the difference.  Its spread combines both errors:
``variance`` adds the variances (what the integral gives), ``stddev`` adds the deviations (what the
model's closing formula prints).  Features are independent, so logs add up.
"""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

HALF_LOG_2PI = 0.5 * math.log(2 * math.pi)
MODES = ("variance", "stddev")
#: Up to this many features an expression is unrolled, so that it stays in generated code.
UNROLL = 16


def combine_sigma(a: Column, b: Column, combine: str = "variance") -> Column:
    if combine not in MODES:
        raise ValueError(f"combine must be one of {MODES}")
    return F.sqrt(a * a + b * b) if combine == "variance" else a + b


def log_normal(x: Column, mu: Column, sigma: Column) -> Column:
    z = (x - mu) / sigma
    return F.lit(-HALF_LOG_2PI) - F.log(sigma) - z * z / 2


def _sum_over(d: int | None, term, *arrays: Column) -> Column:
    """Sum of ``term`` over the features: unrolled if d is small and known, else a fold over zipped arrays."""
    if d is not None and d <= UNROLL:
        out = None
        for i in range(d):
            part = term(*[F.get(a, F.lit(i)) for a in arrays])
            out = part if out is None else out + part
        return out
    names = [f"f{i}" for i in range(len(arrays))]
    zipped = F.arrays_zip(*[a.alias(n) for a, n in zip(arrays, names, strict=True)])
    return F.aggregate(zipped, F.lit(0.0), lambda s, x: s + term(*[x.getField(n) for n in names]))


def log_density_point(mu: Column, sigma: Column, x: Column, d: int | None = None) -> Column:
    """ln p(x | v) for an exact point x."""
    return _sum_over(d, lambda m, s, v: log_normal(v, m, s), mu, sigma, x)


def log_match(mu: Column, sigma: Column, q_mu: Column, q_sigma: Column, combine: str = "variance", d: int | None = None) -> Column:
    """ln p(q | v) for two uncertain vectors."""
    return _sum_over(d, lambda m, s, qm, qs: log_normal(qm, m, combine_sigma(s, qs, combine)), mu, sigma, q_mu, q_sigma)


#: Numbers that one step holds; factors whose product has one logarithm.
STEP, FACTORS = 1 << 17, 4


def np_sum_log(x: np.ndarray) -> np.ndarray:
    """Sum of the logarithms over the first axis, by products of some factors; where one leaves the range of doubles, one by one."""
    out = np.zeros(x.shape[1:])
    for i in range(0, len(x), FACTORS):
        part = x[i : i + FACTORS]
        with np.errstate(over="ignore", under="ignore"):
            product = np.multiply.reduce(part, axis=0)
        if product.min(initial=1.0) > 1e-290 and product.max(initial=1.0) < 1e290:
            out += np.log(product)
        else:
            inside = (product > 1e-290) & (product < 1e290)
            out += np.where(inside, np.log(np.where(inside, product, 1.0)), np.log(part).sum(0))
    return out


def np_log_match(mu: np.ndarray, sigma: np.ndarray, q_mu: np.ndarray, q_sigma: np.ndarray, combine: str = "variance") -> np.ndarray:
    """Matrix of ln p(q | v): one row per object, one column per query."""
    out = np.empty((len(mu), len(q_mu)))
    d = mu.shape[1] if mu.ndim == 2 else 0
    m, s, x, t = (np.ascontiguousarray(a.T) for a in (mu, sigma, q_mu, q_sigma)) if out.size else [np.empty((d, 0))] * 4
    step = max(1, STEP // max(1, len(q_mu) * max(d, 1)))
    for lo in range(0, len(mu) if out.size else 0, step):
        own, spread = m[:, lo : lo + step, None], s[:, lo : lo + step, None]
        var = spread * spread + (t * t)[:, None] if combine == "variance" else (spread + t[:, None]) ** 2
        z = own - x[:, None]
        z *= z
        z /= var
        out[lo : lo + step] = -d * HALF_LOG_2PI - 0.5 * (np_sum_log(var) + z.sum(0))
    return out
