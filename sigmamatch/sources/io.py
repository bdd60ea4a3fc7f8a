"""Reading and writing tables of uncertain vectors."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

PFV = "id bigint, mu array<double>, sigma array<double>"


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_pfv(spark: SparkSession, path: str, fmt: str = "parquet") -> DataFrame:
    """Vectors from parquet, orc or json with the fixed schema; csv holds arrays as ``1.0;2.0``."""
    if fmt == "csv":
        raw = spark.read.schema("id bigint, mu string, sigma string").option("header", True).csv(path)
        return raw.selectExpr("id", "cast(split(mu, ';') as array<double>) as mu", "cast(split(sigma, ';') as array<double>) as sigma")
    return spark.read.schema(PFV).format(fmt).load(path)


def write_pfv(df: DataFrame, path: str, fmt: str = "parquet", mode: str = "error") -> None:
    if fmt == "csv":
        df = df.selectExpr("id", "array_join(transform(mu, x -> cast(x as string)), ';') as mu", "array_join(transform(sigma, x -> cast(x as string)), ';') as sigma")
        df.write.mode(mode).option("header", True).csv(path)
    else:
        df.select("id", "mu", "sigma").write.mode(mode).format(fmt).save(path)


def work_dir(spark: SparkSession) -> str:
    """The shared folder of the session (``spark.checkpoint.dir``); a local session without one gets its own."""
    sc = spark.sparkContext
    path = spark.conf.get("spark.checkpoint.dir", None) or sc.getConf().get("spark.checkpoint.dir")
    if path:
        return path.rstrip("/")
    if not sc._jsc.sc().getCheckpointDir().isDefined():
        if not sc.master.startswith("local[") and sc.master != "local":
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        sc.setCheckpointDir(tempfile.mkdtemp(prefix="sigmamatch-"))
    return sc._jsc.sc().getCheckpointDir().get().rstrip("/")


def kept(df: DataFrame, what: str = "table", partition_by: str | None = None) -> DataFrame:
    """Cut the lineage: write to the shared folder, read back."""
    path = f"{work_dir(df.sparkSession)}/{what}-{uuid.uuid4().hex}"
    writer = df.write.partitionBy(partition_by) if partition_by else df.write
    writer.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)
