import math
import time

import numpy as np
import pytest
from pyspark.sql import functions as F

from sigmamatch.functions import bounds, cost, lse
from sigmamatch.functions.density import log_density_point, log_match, log_normal, np_log_match


def normal(x, m, s):
    return np.exp(-((x - m) ** 2) / (2 * s * s)) / (math.sqrt(2 * math.pi) * s)


def test_match_density_is_the_integral():
    x = np.linspace(-40, 40, 800_001)
    y = normal(x, 3.1, 0.8) * normal(x, 4.7, 1.3)
    integral = ((y[1:] + y[:-1]) / 2 * np.diff(x)).sum()
    one = lambda mode: math.exp(np_log_match(np.array([[3.1]]), np.array([[0.8]]), np.array([[4.7]]), np.array([[1.3]]), mode)[0, 0])
    assert one("variance") == pytest.approx(integral, abs=1e-9) == pytest.approx(0.150886, abs=1e-6)
    assert one("stddev") == pytest.approx(0.142114, abs=1e-6)


def test_backends_agree(spark):
    rng = np.random.default_rng(1)
    for d in (3, 20, 64):
        rows = [(i, rng.normal(size=d).tolist(), rng.uniform(0.01, 1, d).tolist()) for i in range(20)]
        df = spark.createDataFrame(rows, "id long, mu array<double>, sigma array<double>")
        q_mu, q_sg = rng.normal(size=d), rng.uniform(0, 1, d)
        for mode in ("variance", "stddev"):
            lit = lambda v: F.array(*[F.lit(float(x)) for x in v])
            for known in (None, d):
                got = [r[0] for r in df.orderBy("id").select(log_match(F.col("mu"), F.col("sigma"), lit(q_mu), lit(q_sg), mode, known)).collect()]
                want = np_log_match(np.array([r[1] for r in rows]), np.array([r[2] for r in rows]), q_mu[None], q_sg[None], mode)[:, 0]
                assert np.allclose(got, want, atol=1e-9)
        point = [r[0] for r in df.orderBy("id").select(log_density_point(F.col("mu"), F.col("sigma"), lit(q_mu))).collect()]
        assert np.allclose(point, np_log_match(np.array([r[1] for r in rows]), np.array([r[2] for r in rows]), q_mu[None], np.zeros((1, d)))[:, 0])


BOXES = [(3, 4, 0.6, 0.9), (0, 0, 0.5, 2.0), (-1, 2, 0.7, 0.7), (1, 1, 1, 1)]


@pytest.mark.parametrize("box", BOXES)
def test_hull_and_floor_are_the_extremes_of_the_box(box, spark):
    ml, mh, sl, sh = map(float, box)
    xs = np.unique(np.r_[np.linspace(ml - 4 * sh, mh + 4 * sh, 60), ml - sh, ml - sl, ml, mh, mh + sl, mh + sh])
    grid = normal(xs[:, None, None], np.linspace(ml, mh, 201)[None, :, None], np.linspace(sl, sh, 401)[None, None, :])
    hull, floor = bounds.np_bounds(tuple(np.array([[v]]) for v in (ml, mh, sl, sh)), xs[:, None], np.zeros((len(xs), 1)))
    assert np.allclose(np.exp(hull[0]), grid.max((1, 2)), rtol=2e-4) and (np.exp(hull[0]) >= grid.max((1, 2)) - 1e-12).all()
    assert np.allclose(np.exp(floor[0]), grid.min((1, 2)), rtol=1e-9)
    df = spark.createDataFrame([(float(x),) for x in xs], "x double")
    cols = [F.lit(v) for v in (ml, mh, sl, sh)]
    rows = df.select("x", bounds.log_hull(*cols, F.col("x")), bounds.log_floor(*cols, F.col("x")), bounds.log_floor(*cols, F.col("x"), 2), bounds.hull_sector(*cols, F.col("x")).alias("s")).orderBy("x").collect()
    assert np.allclose([r[1] for r in rows], hull[0]) and np.allclose([r[2] for r in rows], floor[0]) and np.allclose([r[3] for r in rows], floor[0])
    sectors = [r.s for r in rows]
    assert sectors == sorted(sectors)
    if box == BOXES[0]:
        assert set(sectors) == set(range(1, 8))


def test_published_shape_of_one_box():
    xs = np.array([0.5, 2.2, 2.25, 2.7, 3.4, 4.3, 4.75, 6.0])
    hull, floor = bounds.np_bounds(tuple(np.array([[v]]) for v in (3.0, 4.0, 0.6, 0.9)), xs[:, None], np.zeros((8, 1)))
    assert np.allclose(np.exp(hull[0]), [0.00935726, 0.30246341, 0.32262763, 0.58677554, 0.66490380, 0.58677554, 0.32262763, 0.03752628], atol=1e-8)
    assert np.allclose(np.exp(floor[0]), [2.7147e-8, 0.00738641, 0.00945147, 0.06358771, 0.35494223, 0.06358771, 0.00945147, 2.4779e-6], rtol=1e-4)


@pytest.mark.parametrize("box", BOXES)
def test_access_cost(box, spark):
    args = [np.array([float(v)]) for v in box]
    exact = cost.np_log_access_cost(*args)
    assert np.allclose(exact, cost.np_log_access_cost(*args, cdf="numeric"), atol=1e-5)
    assert np.allclose(exact, cost.np_log_access_cost(*args, cdf="poly5"), atol=1e-6)
    got = spark.range(1).select(cost.log_access_cost(*[F.lit(float(v)) for v in box])).first()[0]
    assert got == pytest.approx(float(exact[0]))
    if box == BOXES[0]:
        assert math.exp(exact[0]) == pytest.approx(1.86112517, abs=1e-7)


def test_sums_in_log_space(spark):
    rng = np.random.default_rng(0)
    x = rng.normal(-5000, 40, (50, 3))
    want = [float(c.max() + np.log(np.exp(c - c.max()).sum())) for c in x.T]
    a, b = lse.np_pairs(x[:20]), lse.np_pairs(x[20:])
    m, s = lse.np_merge(*a, *b)
    assert np.allclose(m + np.log(s), want)
    assert lse.merge((0.0, 1.0), (-math.inf, 0.0)) == (0.0, 1.0)
    df = spark.createDataFrame([(j, float(v)) for row in x for j, v in enumerate(row)], "g int, v double")
    got = {r.g: r.log_total for r in lse.total(df, ["g"], "v").collect()}
    assert np.allclose([got[j] for j in range(3)], want)
    assert spark.range(1).select(log_normal(F.lit(1.0), F.lit(0.0), F.lit(2.0))).first()[0] == pytest.approx(math.log(normal(1.0, 0.0, 2.0)))


def plain_bounds(box, q_mu, q_sigma):
    mu_lo, mu_hi, sg_lo, sg_hi = (b[:, None, :] for b in box)
    lo, hi = np.sqrt(sg_lo**2 + q_sigma**2), np.sqrt(sg_hi**2 + q_sigma**2)
    log = lambda g, s: -0.5 * math.log(2 * math.pi) - np.log(s) - 0.5 * (g / s) ** 2
    near = np.maximum(np.maximum(mu_lo - q_mu, q_mu - mu_hi), 0.0)
    far = np.maximum(np.abs(q_mu - mu_lo), np.abs(q_mu - mu_hi))
    return log(near, np.clip(near, lo, hi)).sum(2), np.minimum(log(far, lo), log(far, hi)).sum(2)


def test_bounds_take_one_logarithm_for_several_features():
    rng = np.random.default_rng(2)
    n, m, d = 200, 500, 10
    mu, sg = rng.random((n, d)), rng.random((n, d)) + 0.01
    box, q_mu, q_sigma = (mu, mu + 0.2 * rng.random((n, d)), sg, sg + rng.random((n, d))), rng.random((m, d)), rng.random((m, d)) + 0.01
    for scale in (1.0, 1e-90, 1e90):  # products of four squares leave the range of doubles
        some = tuple(b[:20] * scale for b in box), q_mu * scale, q_sigma * scale
        for got, want in zip(bounds.np_bounds(*some), plain_bounds(*some)):
            assert np.allclose(got, want, rtol=1e-11, atol=1e-9)
        got = np_log_match(some[0][0], some[0][2], *some[1:])
        assert np.allclose(got, plain_bounds((some[0][0], some[0][0], some[0][2], some[0][2]), *some[1:])[1], rtol=1e-11, atol=1e-9)
    assert bounds.np_bounds(box, q_mu, q_sigma, floors=False)[1] is None

    def took(f):
        began = time.process_time()
        f(box, q_mu, q_sigma)
        return time.process_time() - began

    assert min(took(bounds.np_bounds) for _ in range(3)) < 0.6 * min(took(plain_bounds) for _ in range(3))
