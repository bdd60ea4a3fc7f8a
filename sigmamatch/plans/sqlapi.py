"""SQL users' entry: functions that the optimiser inlines, and a table function over a set of objects."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.density import HALF_LOG_2PI
from ..operators.tree.local import ParamTree

#: The table function carries its objects along; more are for the DataFrame entry.
UDTF_ROWS = 200_000


def register(spark: SparkSession) -> None:
    """``log_normal(x, mu, sigma)``, ``combine_sigma(a, b)`` and ``log_match(mu, sigma, q_mu, q_sigma)``."""
    for text in (
        f"log_normal(x DOUBLE, mu DOUBLE, sigma DOUBLE) RETURNS DOUBLE RETURN -{HALF_LOG_2PI!r}D - ln(sigma) - (x - mu) * (x - mu) / (2 * sigma * sigma)",
        "combine_sigma(a DOUBLE, b DOUBLE) RETURNS DOUBLE RETURN sqrt(a * a + b * b)",
        f"""log_match(mu ARRAY<DOUBLE>, sigma ARRAY<DOUBLE>, q_mu ARRAY<DOUBLE>, q_sigma ARRAY<DOUBLE>) RETURNS DOUBLE RETURN
            aggregate(arrays_zip(mu, sigma, q_mu, q_sigma), 0D, (s, f) -> s - {HALF_LOG_2PI!r}D
                - ln(f.sigma * f.sigma + f.q_sigma * f.q_sigma) / 2
                - (f.q_mu - f.mu) * (f.q_mu - f.mu) / (2 * (f.sigma * f.sigma + f.q_sigma * f.q_sigma)))""",
    ):
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {text}")


def register_identify(spark: SparkSession, db: DataFrame, name: str = "identify", capacity: int = 32) -> None:
    """``SELECT * FROM identify(array(...), array(...), k)``: rows (id, log_density, p)."""
    rows = db.select("id", "mu", "sigma").limit(UDTF_ROWS + 1).collect()
    if len(rows) > UDTF_ROWS:
        raise ValueError(f"more than {UDTF_ROWS} objects: use operators.tree.search")
    tree = ParamTree.build([r["id"] for r in rows], np.array([r["mu"] for r in rows], float), np.array([r["sigma"] for r in rows], float), capacity=capacity)

    @F.udtf(returnType="id: bigint, log_density: double, p: double")
    class Identify:
        def eval(self, mu: list, sigma: list, k: int) -> Iterator[tuple]:
            for id_, ld, low, high in tree.mliq(np.array(mu, float), np.array(sigma, float), k, digits=9)[0]:
                yield id_, ld, (low + high) / 2

    spark.udtf.register(name, Identify)
