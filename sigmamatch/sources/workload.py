"""Deterministic workloads on the given tables: the same numbers in Spark and in any SQL engine.

Random numbers come from the MD5 of ``key|feature|purpose``, so no seed, order or engine matters.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .io import load


def unit(key: Column, dim: Column, purpose: str) -> Column:
    """Uniform in (0, 1)."""
    text = F.concat(key.cast("string"), F.lit("|"), dim.cast("string"), F.lit("|" + purpose))
    return (F.conv(F.substring(F.md5(text), 1, 8), 16, 10).cast("long") + F.lit(0.5)) / F.lit(4294967296.0)


def normal(key: Column, dim: Column, purposes: tuple[str, str] = ("n1", "n2")) -> Column:
    return F.sqrt(F.lit(-2.0) * F.log(unit(key, dim, purposes[0]))) * F.cos(F.lit(2 * math.pi) * unit(key, dim, purposes[1]))


def log_uniform(key: Column, dim: Column, purpose: str, a: float, b: float) -> Column:
    return F.lit(a) * F.pow(F.lit(b / a), unit(key, dim, purpose))


def dims(d: int) -> Column:
    return F.sequence(F.lit(0), F.lit(d - 1))


@dataclass(frozen=True)
class Recipe:
    """A data set: table, key, features, and the law of the spreads."""

    name: str
    table: str
    key: str
    d: int
    a: float
    b: float
    law: str = "log"  # of the spreads: log, linear, or quality (one log-uniform factor an object)
    noise: str = "object"  # of a query's means: the object's own spread, or model: both spreads together
    around: float = 0.0  # spread of the means around 50 centres; 0: the table's own values, or uniform ones

    def spread(self, key: Column, dim: Column, purpose: str) -> Column:
        if self.law == "quality":
            quality = log_uniform(key, F.lit(0), "quality" if purpose == "sigma" else "qquality", self.a, self.b)
            return quality * (F.lit(0.5) + unit(key, dim, purpose))
        if self.law == "log":
            return log_uniform(key, dim, purpose, self.a, self.b)
        return F.lit(self.a) + F.lit(self.b - self.a) * unit(key, dim, purpose)

    def mean(self, dim: Column) -> Column:
        key = F.col(self.key)
        if self.table == "embeddings":
            return F.get(F.col("embedding"), dim).cast("double")
        if self.around:
            centre = unit((F.col("o_custkey") % 50), dim, "c")
            # other numbers than the queries' noise, which would else point the same way
            return centre + F.lit(self.around) * normal(key, dim, ("m1", "m2"))
        return unit(key, dim, "mu")

    def pfv(self, spark: SparkSession, sf_dir: str) -> DataFrame:
        return self.vectors(load(spark, sf_dir, self.table))

    def vectors(self, table: DataFrame) -> DataFrame:
        key = F.col(self.key)
        sigma = F.transform(dims(self.d), lambda i: self.spread(key, i, "sigma"))
        return table.select(key.cast("long").alias("id"), F.transform(dims(self.d), self.mean).alias("mu"), sigma.alias("sigma"))

    def queries(self, spark: SparkSession, sf_dir: str, n: int) -> DataFrame:
        """n objects measured once more, with fresh spreads.

        noise="object" moves the means by the object's own spread; "model" by both spreads together,
        which is how two measurements of one true value differ under the model.
        """
        # rows are chosen before their vectors are made
        order = F.md5(F.concat(F.col(self.key).cast("string"), F.lit("|pick")))
        chosen = self.vectors(load(spark, sf_dir, self.table).orderBy(order, self.key).limit(n))
        key = F.col("id")
        fresh = lambda i: self.spread(key, i, "qsigma")
        own = lambda i: F.get(F.col("sigma"), i)
        moved = own if self.noise == "object" else lambda i: F.sqrt(own(i) * own(i) + fresh(i) * fresh(i))
        mu = F.transform(dims(self.d), lambda i: F.get(F.col("mu"), i) + moved(i) * normal(key, i))
        return chosen.select(F.col("id").alias("qid"), mu.alias("mu"), F.transform(dims(self.d), fresh).alias("sigma"), F.col("id").alias("truth_id"))


F1 = Recipe("F1", "embeddings", "vec_id", 27, 0.005, 0.7)
F1B = Recipe("F1b", "embeddings", "vec_id", 27, 0.01, 0.4, "linear")
F2 = Recipe("F2", "orders", "o_orderkey", 10, 0.002, 0.6)
F1D = Recipe("F1d", "embeddings", "vec_id", 64, 0.005, 0.7)
F2C = Recipe("F2c", "orders", "o_orderkey", 10, 0.002, 0.05, "quality", "model", 0.05)
RECIPES = {r.name: r for r in (F1, F1B, F1D, F2, F2C)}
#: Customers as objects of two features with spreads like those of the hand-made picture.
PLANE = Recipe("plane", "customer", "c_custkey", 2, 0.02, 1.5)

# A hand-made picture of one query and three objects.
PICTURE_QUERY = (0, [0.0, 0.0], [0.2, 1.5])
PICTURE = ((1, [1.01, -1.15], [0.3, 0.4]), (2, [1.92, -0.46], [0.8, 1.5]), (3, [-1.40, 1.04], [1.5, 0.7]))


def picture(spark: SparkSession) -> tuple[DataFrame, DataFrame]:
    schema = "id long, mu array<double>, sigma array<double>"
    db = spark.createDataFrame([tuple(r) for r in PICTURE], schema)
    query = spark.createDataFrame([(*PICTURE_QUERY, 3)], "qid long, mu array<double>, sigma array<double>, truth_id long")
    return db, query
