"""Helpers shared by the training-data operators."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..shipping import ship

#: Fixed pattern: a word is a run without ASCII white space.
WORD = r"[^\x20\x09-\x0D]+"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    ship(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that every executor can see: ``spark.checkpoint.dir`` of the session.

    Only in a local session without either (tests on one machine) is a temporary folder made; on a
    cluster that raises, since executors can't see each other's folders.
    """
    sc = spark.sparkContext
    conf = spark.conf.get("spark.checkpoint.dir", None) or sc.getConf().get("spark.checkpoint.dir")
    if conf:
        if not sc._jsc.sc().getCheckpointDir().isDefined():
            sc.setCheckpointDir(conf)
        return conf.rstrip("/")
    if not sc._jsc.sc().getCheckpointDir().isDefined():
        if not sc.master.startswith("local[") and sc.master != "local":
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        sc.setCheckpointDir(tempfile.mkdtemp(prefix="spark-checkpoint-"))
    return sc._jsc.sc().getCheckpointDir().get().rstrip("/")


def stored(df: DataFrame, what: str = "table") -> DataFrame:
    """Cut the lineage of ``df``: write it as Parquet into the shared folder and read it back."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{what}-{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def text_or_empty(col: str = "text") -> Column:
    return F.coalesce(F.col(col).cast("string"), F.lit(""))


def let(value: Column, use) -> Column:
    """``use`` of a value that is computed once."""
    return F.get(F.transform(F.array(value), use), F.lit(0))


def unit_hash(*cols: Column) -> Column:
    """A number in (0, 1) from the MD5 of the columns; the same in every engine and run."""
    key = F.concat_ws("|", *[F.coalesce(c.cast("string"), F.lit("null")) for c in cols])
    return (F.conv(F.substring(F.md5(key), 1, 8), 16, 10).cast("long") + F.lit(0.5)) / F.lit(4294967296.0)


#: Largest table, in bytes of its values, that a join sends to every executor.
BROADCAST_BYTES = 16 << 20


def table_bytes(df: DataFrame) -> int:
    """Bytes of the values of a stored table: one aggregate."""
    width = F.lit(0)
    for field in df.schema.fields:
        kind, col = field.dataType.typeName(), F.col(f"`{field.name}`")
        if kind in ("string", "binary"):
            width = width + F.coalesce(F.octet_length(col), F.lit(0)) + 16
        elif kind == "array":
            width = width + F.greatest(F.size(col), F.lit(0)) * 8 + 24
        else:
            width = width + 8
    return int(df.agg(F.sum((width + 8).cast("long"))).first()[0] or 0)


def near(left: DataFrame, right: DataFrame, on, how: str = "inner", limit: int = BROADCAST_BYTES) -> DataFrame:
    """Join with ``right`` broadcast if it is counted to hold at most ``limit`` bytes, else by exchanges that skew handling can split."""
    return left.join(F.broadcast(right) if table_bytes(right) <= limit else right, on, how)


def _forest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(node, label) of all edges (u, v) that the task gets, by union and find."""
    parts = [(batch.column(0).to_numpy(), batch.column(1).to_numpy()) for batch in batches if batch.num_rows]
    if not parts:
        return
    nodes, at = np.unique(np.concatenate([x for part in zip(*parts, strict=True) for x in part]), return_inverse=True)
    up = list(range(len(nodes)))  # places are in the order of the nodes, so the least place is the least node

    def root(i: int) -> int:
        while up[i] != i:
            up[i] = i = up[up[i]]
        return i

    for a, b in at.reshape(2, -1).T.tolist():
        a, b = root(a), root(b)
        up[max(a, b)] = min(a, b)
    label = nodes[[root(i) for i in range(len(nodes))]]
    yield pa.RecordBatch.from_arrays([pa.array(nodes), pa.array(label)], names=["node", "label"])


def components(edges: DataFrame, limit: int | None = None) -> DataFrame:
    """(node, label) for the nodes of a stored table ``edges`` (u, v): label is the smallest node reachable.

    Edges that are counted to hold at most ``limit`` bytes (``BROADCAST_BYTES``) are read by one task, as
    a broadcast would be.  More of them take rounds: each takes the smallest label among neighbours and
    then the label of the label, so paths halve; both joins are on narrow rows, and labels are written
    out each round.
    """
    edges = edges.where("u <> v").select(F.col("u").cast("long").alias("u"), F.col("v").cast("long").alias("v"))
    if table_bytes(edges) <= (BROADCAST_BYTES if limit is None else limit):
        return stored(edges.coalesce(1).mapInArrow(_forest, "node long, label long"), "labels")
    both = stored(edges.union(edges.select("v", "u")).distinct(), "edges")
    labels = stored(both.groupBy(F.col("u").alias("node")).agg(F.least(F.col("u"), F.min("v")).alias("label")), "labels")
    while True:
        seen = both.join(labels.select(F.col("node").alias("v"), "label"), "v").groupBy(F.col("u").alias("node")).agg(F.min("label").alias("near"))
        step = labels.join(seen, "node").select("node", F.col("label").alias("old"), F.least("label", "near").alias("label"))
        jump = labels.select(F.col("node").alias("label"), F.col("label").alias("far"))
        new = stored(step.join(jump, "label", "left").select("node", "old", F.least("label", F.coalesce("far", "label")).alias("label")), "labels")
        changed = new.where("old <> label").limit(1).count()
        labels = new.select("node", "label")
        if not changed:
            return labels


def spanning_forest(linked: np.ndarray) -> list[tuple[int, int]]:
    """Edges (row, column) of a spanning forest of a bipartite 0/1 matrix."""
    out, free_col = [], np.ones(linked.shape[1], bool)
    seen_row = ~linked.any(1)
    for start in range(len(linked)):
        if seen_row[start]:
            continue
        seen_row[start], todo = True, [start]
        while todo:
            r = todo.pop()
            for c in np.flatnonzero(linked[r] & free_col).tolist():
                free_col[c] = False
                out.append((r, c))
                rows = np.flatnonzero(linked[:, c] & ~seen_row)
                seen_row[rows] = True
                out += [(int(x), c) for x in rows]
                todo += rows.tolist()
    return out
