"""Building and checking tables of uncertain vectors (id, mu, sigma)."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def from_arrays(df: DataFrame, key: str, mu: Column, sigma: Column) -> DataFrame:
    return df.select(F.col(key).cast("long").alias("id"), mu.cast("array<double>").alias("mu"), sigma.cast("array<double>").alias("sigma"))


def from_map(df: DataFrame, key: str, features: str, names: list[str]) -> DataFrame:
    """From MAP<STRING, STRUCT<mu, sigma>>; the names fix the order."""
    part = lambda f: F.array(*[F.col(features)[n][f].cast("double") for n in names])
    return df.select(F.col(key).cast("long").alias("id"), part("mu").alias("mu"), part("sigma").alias("sigma"))


def to_long(df: DataFrame) -> DataFrame:
    zipped = F.arrays_zip(F.col("mu").alias("mu"), F.col("sigma").alias("sigma"))
    return df.select("id", F.posexplode(zipped).alias("dim", "_f")).select("id", "dim", "_f.mu", "_f.sigma")


def from_long(df: DataFrame) -> DataFrame:
    rows = df.groupBy("id").agg(F.array_sort(F.collect_list(F.struct("dim", "mu", "sigma"))).alias("_f"))  # one entry per feature
    return rows.select("id", F.col("_f.mu").cast("array<double>").alias("mu"), F.col("_f.sigma").cast("array<double>").alias("sigma"))


def from_replicates(df: DataFrame, key: str, features: list[str], sigma: str = "stderr", least: int = 2) -> DataFrame:
    """Mean and spread of repeated measurements; objects without a usable spread are left out."""
    n = F.count("*").alias("_n")
    aggs = [a for f in features for a in (F.avg(f).alias(f"_m_{f}"), F.stddev_samp(f).alias(f"_s_{f}"))]
    rows = df.groupBy(F.col(key).cast("long").alias("id")).agg(n, *aggs).where(F.col("_n") >= least)
    scale = F.sqrt(F.col("_n").cast("double")) if sigma == "stderr" else F.lit(1.0)
    out = rows.select("id", F.array(*[F.col(f"_m_{f}") for f in features]).alias("mu"), F.array(*[F.col(f"_s_{f}") / scale for f in features]).alias("sigma"))
    return out.where(good("mu", "sigma"))


def good(mu: str = "mu", sigma: str = "sigma", exact: bool = False) -> Column:
    """Finite values, equal lengths, spreads above 0 (or at least 0 for exact queries)."""
    finite = lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))
    least = (lambda x: x >= 0) if exact else (lambda x: x > 0)
    ok = (F.size(mu) == F.size(sigma)) & F.forall(mu, finite) & F.forall(sigma, lambda x: finite(x) & least(x))
    return F.coalesce(ok, F.lit(False))


def dimension(df: DataFrame) -> int:
    row = df.agg(F.min(F.size("mu")).alias("a"), F.max(F.size("mu")).alias("b")).first()
    if row["a"] is None:
        return 0
    if row["a"] != row["b"]:
        raise ValueError(f"vectors have between {row['a']} and {row['b']} features")
    return int(row["a"])


def checked(df: DataFrame, on_bad: str = "error", sigma_floor: float | None = None, exact: bool = False) -> DataFrame:
    """Apply a policy to rows that break the model: error, drop or quarantine (a column ``bad``)."""
    if sigma_floor is not None:
        df = df.withColumn("sigma", F.transform("sigma", lambda s: F.greatest(s, F.lit(sigma_floor))))
    if on_bad == "drop":
        return df.where(good(exact=exact))
    if on_bad == "quarantine":
        return df.withColumn("bad", ~good(exact=exact))
    n = df.where(~good(exact=exact)).limit(1).count()
    if n:
        raise ValueError("some vectors have missing, infinite or unequal parts, or spreads that aren't positive")
    return df
