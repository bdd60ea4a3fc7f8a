"""Near-duplicate vectors by an epsilon grid order join.

Cosine >= t between unit vectors is a distance of at most eps = sqrt(2 - 2t).  Vectors are turned
to principal axes (fitted on a bounded sample; a rotation changes no distance, only how much can be
skipped), put in order of their grid cells of width eps on the leading axes, and cut into blocks.
The sequence of blocks is joined with itself recursively by intervals: sixteen neighbours make an
interval of the next level, with a box on the leading axes; from the whole sequence down, each pair of
intervals is replaced by the pairs of their parts, and pairs farther apart than eps are left out.  One
level is one distributed join on the interval, of at most 16 x 16 parts a pair.  Inside a pair of
blocks the recursion goes on by halving, down to pieces of 256 vectors.  What is left is multiplied in
single precision, and every cosine near the threshold is computed in double, from the values as given
(single or double; scaled by a power of two first, so no square overflows).

Equal vectors are collapsed first and carry their number.  A block pair returns sums of links and a
spanning forest of its links, never the links, so dense groups stay small.

Defined results: a null, empty or zero vector, or one with a null or non-finite component, links
with nothing; vectors of different lengths don't link; a null id has no component and stays; rows
with one id and one vector count as separate vectors; an empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import FloatType

from .common import components, near, spanning_forest, stored

THRESHOLD = 0.9
BLOCK, LEAF, CELL_DIMS = 2048, 256, 6
#: Parts of an interval; axes of its box.
FAN, BOX_DIMS = 16, 8
#: Rows that the rotation is fitted on.
AXES_SAMPLE = 4096


def _packed(vectors: DataFrame, kind: str) -> DataFrame:
    """(vec_id, key, dim, raw): raw is the vector as ``kind`` (f4 or f8), or null if it can't link."""
    width = int(kind[1])

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keys, dims, raws = [], [], []
            for value in batch.column(1):
                v = value.as_py()
                raw = None
                if v and None not in v:
                    x = np.array(v, kind)
                    if np.isfinite(x).all() and x.any():
                        raw = (x + x.dtype.type(0)).tobytes()
                keys.append(None if raw is None else xxhash.xxh3_128_digest(raw))
                dims.append(0 if raw is None else len(raw) // width)
                raws.append(raw)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(keys, pa.binary()), pa.array(dims, pa.int32()), pa.array(raws, pa.binary())], names=["vec_id", "key", "dim", "raw"])

    return vectors.select(F.col("vec_id").cast("long"), F.col("embedding").cast("array<float>" if kind == "f4" else "array<double>").alias("embedding")).mapInArrow(pack, "vec_id long, key binary, dim int, raw binary")


def _scaled(x: np.ndarray) -> np.ndarray:
    """Doubles whose largest component is near 1: the same directions to the last bit."""
    x = x.astype(np.float64)
    return np.ldexp(x, -np.frexp(np.abs(x).max(-1, keepdims=True))[1])


def _axes(reps: DataFrame, kind: str) -> dict[int, bytes]:
    """Principal axes by length of vector, from at most AXES_SAMPLE vectors."""
    by: dict[int, list[np.ndarray]] = {}
    for r in reps.orderBy(F.xxhash64("key")).limit(AXES_SAMPLE).select("dim", "raw").collect():
        x = _scaled(np.frombuffer(r["raw"], kind))
        by.setdefault(r["dim"], []).append(x / np.linalg.norm(x))
    out = {}
    for dim, rows in by.items():
        x = np.array(rows)
        _, axes = np.linalg.eigh(np.cov(x.T) if len(x) > 1 and dim > 1 else np.eye(dim))
        out[dim] = np.ascontiguousarray(axes[:, ::-1]).tobytes()
    return out


def _turned(raw: np.ndarray, axes: bytes | None) -> np.ndarray:
    x = _scaled(raw)
    x /= np.linalg.norm(x, axis=1)[:, None]
    return x @ np.frombuffer(axes, np.float64).reshape(x.shape[1], -1) if axes else x


def _in_order(reps: DataFrame, axes: dict[int, bytes], eps: float, kind: str) -> DataFrame:
    """Add the grid cell on the leading axes, as one string that sorts like the cells."""

    def cells(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for dim, raw in zip(batch.column(2).to_pylist(), batch.column(4).to_pylist(), strict=True):
                x = _turned(np.frombuffer(raw, kind).reshape(1, dim), axes.get(dim))[0, :CELL_DIMS]
                out.append("".join(chr(97 + int(c)) for c in np.floor((x + 1) / eps)))
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(out, pa.string())], names=[*batch.schema.names, "cell"])

    return reps.mapInArrow(cells, "rid long, key binary, dim int, weight long, raw binary, cell string")


def _blocks(ordered: DataFrame, axes: dict[int, bytes], kind: str) -> DataFrame:
    """One row per block of consecutive vectors: ids, weights, raw vectors and the box on all axes."""
    schema = "block long, dim int, n int, lo array<double>, hi array<double>, ids binary, weights binary, raw binary"

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        first, number, dim = TaskContext.get().partitionId() << 32, 0, None
        ids: list[int] = []
        weights: list[int] = []
        raws: list[bytes] = []

        def block() -> pa.RecordBatch:
            x = _turned(np.frombuffer(b"".join(raws), kind).reshape(len(ids), dim), axes.get(dim))
            row = [[first + number], [dim], [len(ids)], [x.min(0).tolist()], [x.max(0).tolist()], [np.array(ids, np.int64).tobytes()], [np.array(weights, np.int64).tobytes()], [b"".join(raws)]]
            kinds = [pa.int64(), pa.int32(), pa.int32(), pa.list_(pa.float64()), pa.list_(pa.float64()), pa.binary(), pa.binary(), pa.binary()]
            return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(row, kinds, strict=True)], names=["block", "dim", "n", "lo", "hi", "ids", "weights", "raw"])

        for batch in batches:
            for rid, d, w, raw in zip(*(batch.column(c).to_pylist() for c in ("rid", "dim", "weight", "raw")), strict=True):
                if ids and (d != dim or len(ids) >= BLOCK):
                    yield block()
                    number += 1
                    ids, weights, raws = [], [], []
                dim = d
                ids.append(rid)
                weights.append(w)
                raws.append(raw)
        if ids:
            yield block()

    return ordered.repartitionByRange("dim", "cell", "rid").sortWithinPartitions("dim", "cell", "rid").mapInArrow(cut, schema)


def _pair_links(a: np.ndarray, b: np.ndarray, same: bool, axes: bytes | None, threshold: float) -> Iterator[tuple[int, int, np.ndarray]]:
    """(row offset, column offset, 0/1 matrix) of the pieces of a block pair that hold links."""
    eps2 = 2 - 2 * threshold + 1e-9
    ta, tb = _turned(a, axes), _turned(b, axes)
    sa, sb = ta.astype(np.float32), tb.astype(np.float32)
    box: dict[tuple[int, int, int], tuple[np.ndarray, np.ndarray]] = {}

    def bounds(which: int, lo: int, hi: int):
        if (which, lo, hi) not in box:
            x = (ta if which == 0 else tb)[lo:hi]
            box[which, lo, hi] = x.min(0), x.max(0)
        return box[which, lo, hi]

    todo = [(0, len(a), 0, len(b))]
    while todo:
        a0, a1, b0, b1 = todo.pop()
        if same and b1 <= a0:
            continue
        (la, ha), (lb, hb) = bounds(0, a0, a1), bounds(1, b0, b1)
        gap = np.maximum(0, np.maximum(la - hb, lb - ha))
        if gap @ gap > eps2:
            continue
        if max(a1 - a0, b1 - b0) > LEAF:
            am, bm = (a0 + a1) // 2, (b0 + b1) // 2
            todo += [(x0, x1, y0, y1) for x0, x1 in (((a0, am), (am, a1)) if a1 - a0 > LEAF else ((a0, a1),)) for y0, y1 in (((b0, bm), (bm, b1)) if b1 - b0 > LEAF else ((b0, b1),))]
            continue
        cos = sa[a0:a1] @ sb[b0:b1].T
        linked = cos >= threshold
        for i, j in zip(*np.nonzero(np.abs(cos - threshold) < 1e-5), strict=True):
            x, y = _scaled(a[a0 + i]), _scaled(b[b0 + j])
            linked[i, j] = (x @ y) / (np.sqrt(x @ x) * np.sqrt(y @ y)) >= threshold
        if same:
            linked &= np.arange(b0, b1)[None, :] > np.arange(a0, a1)[:, None]
        if linked.any():
            yield a0, b0, linked


def _gap(dims: int) -> F.Column:
    """Squared distance of the boxes (lo, hi) and (lo2, hi2) on the leading axes."""
    out = F.lit(0.0)
    for i in range(dims):
        apart = F.greatest(F.get("lo", F.lit(i)) - F.get("hi2", F.lit(i)), F.get("lo2", F.lit(i)) - F.get("hi", F.lit(i)), F.lit(0.0))
        out = out + F.coalesce(apart * apart, F.lit(0.0))
    return out


def _block_pairs(blocks: DataFrame, eps: float) -> DataFrame:
    """(block, block2) of the blocks that are within eps: the sequence joined with itself, from the top down."""
    last = blocks.agg(F.max(F.col("block").bitwiseAND((1 << 32) - 1)).alias("n"), F.max(F.shiftright("block", 32)).alias("p")).first()
    step = (last["n"] or 0) + 1
    at = F.shiftright("block", 32) * step + F.col("block").bitwiseAND((1 << 32) - 1)  # place in the sequence
    sides = [f(F.get(c, F.lit(i))).alias(f"{c}{i}") for c, f in (("lo", F.min), ("hi", F.max)) for i in range(BOX_DIMS)]
    pack = lambda c: F.array(*[F.col(f"{c}{i}") for i in range(BOX_DIMS)]).alias(c)
    levels, size = [blocks.select(at.alias("node"), "dim", "lo", "hi")], ((last["p"] or 0) + 1) * step
    while size > 1:
        up = levels[-1].groupBy(F.floor(F.col("node") / FAN).cast("long").alias("node"), "dim").agg(*sides).select("node", "dim", pack("lo"), pack("hi"))
        levels.append(stored(up, "intervals"))
        size = -(-size // FAN)
    other = lambda df: df.select(F.col("node").alias("node2"), F.col("dim").alias("dim2"), F.col("lo").alias("lo2"), F.col("hi").alias("hi2"))
    pairs = levels[-1].select("node", F.col("node").alias("node2"), "dim")  # one interval for each length of vector
    for level in reversed(levels[:-1]):
        upper = lambda c: F.floor(F.col(c) / FAN).cast("long")
        pairs = pairs.withColumnsRenamed({"node": "up", "node2": "up2", "dim": "of"})
        left = pairs.join(level.withColumn("up", upper("node")), (pairs["up"] == upper("node")) & (pairs["of"] == level["dim"])).drop(pairs["up"]).drop("up", "of")
        both = left.join(other(level).withColumn("_up2", upper("node2")), (F.col("up2") == F.col("_up2")) & (F.col("dim") == F.col("dim2")))
        pairs = stored(both.where((F.col("node") <= F.col("node2")) & (_gap(BOX_DIMS) <= F.lit(eps * eps + 1e-9))).select("node", "node2", "dim"), "interval-pairs")
    block = lambda c: F.shiftleft(F.floor(F.col(c) / step).cast("long"), 32) + F.col(c) % step
    near_ = pairs.select(block("node").alias("block"), block("node2").alias("block2"))
    # at the blocks themselves the boxes on all axes decide
    box = blocks.select("block", "lo", "hi")
    full = near_.join(box, "block").join(box.withColumnsRenamed({"block": "block2", "lo": "lo2", "hi": "hi2"}), "block2")
    gap = F.aggregate(
        F.zip_with(F.zip_with("lo", "hi2", lambda x, y: x - y), F.zip_with("lo2", "hi", lambda x, y: x - y), lambda x, y: F.greatest(x, y, F.lit(0.0))),
        F.lit(0.0), lambda s, g: s + g * g,
    )
    return stored(full.where(gap <= F.lit(eps * eps + 1e-9)).select("block", "block2"), "block-pairs")


def _joined(blocks: DataFrame, axes: dict[int, bytes], threshold: float, kind: str) -> DataFrame:
    """(u, v, links): v null: u has so many links here; else an edge of the forest."""
    pairs = _block_pairs(blocks, (2 - 2 * threshold) ** 0.5)

    def join(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in range(batch.num_rows):
                one = {n: batch.column(n)[row].as_py() for n in batch.schema.names}
                dim = one["dim"]
                a, b = (np.frombuffer(one[c], kind).reshape(-1, dim) for c in ("raw", "raw2"))
                ia, ib, wa, wb = (np.frombuffer(one[c], np.int64) for c in ("ids", "ids2", "weights", "weights2"))
                na, nb = np.zeros(len(a), np.int64), np.zeros(len(b), np.int64)
                u, v = [], []
                for a0, b0, linked in _pair_links(a, b, one["block"] == one["block2"], axes.get(dim), threshold):
                    a1, b1 = a0 + linked.shape[0], b0 + linked.shape[1]
                    na[a0:a1] += linked @ wb[b0:b1]
                    nb[b0:b1] += wa[a0:a1] @ linked
                    for r, c in spanning_forest(linked):
                        u.append(int(ia[a0 + r]))
                        v.append(int(ib[b0 + c]))
                if u:
                    ra, rb = np.flatnonzero(na), np.flatnonzero(nb)
                    us = np.concatenate([ia[ra], ib[rb], np.array(u, np.int64)])
                    vs = [None] * (len(ra) + len(rb)) + v
                    ns = np.concatenate([na[ra], nb[rb], np.zeros(len(u), np.int64)])
                    yield pa.RecordBatch.from_arrays([pa.array(us, pa.int64()), pa.array(vs, pa.int64()), pa.array(ns, pa.int64())], names=["u", "v", "links"])

    second = blocks.select(F.col("block").alias("block2"), F.col("ids").alias("ids2"), F.col("weights").alias("weights2"), F.col("raw").alias("raw2"))
    full = pairs.join(blocks.select("block", "dim", "ids", "weights", "raw"), "block").join(second, "block2")
    return full.mapInArrow(join, "u long, v long, links long")


def near_vectors(vectors: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """(vec_id, n_links, component_id, kept), one row per row of ``vectors``."""
    element = vectors.schema["embedding"].dataType
    kind = "f4" if isinstance(getattr(element, "elementType", None), FloatType) else "f8"
    rows = stored(_packed(vectors, kind), "vectors")
    linked = rows.where("key is not null and vec_id is not null")
    reps = stored(linked.groupBy("key").agg(F.min("vec_id").alias("rid"), F.count("*").alias("weight"), F.first("dim").alias("dim"), F.first("raw").alias("raw")), "distinct").select("rid", "key", "dim", "weight", "raw")
    axes = _axes(reps, kind)
    blocks = stored(_blocks(_in_order(reps, axes, (2 - 2 * threshold) ** 0.5, kind), axes, kind), "blocks")
    found = stored(_joined(blocks, axes, threshold, kind), "links")
    counts = found.where("v is null").groupBy(F.col("u").alias("rid")).agg(F.sum("links").alias("links"))
    labels = components(found.where("v is not null")).withColumnRenamed("node", "rid")
    known = stored(reps.select("key", "rid", "weight").join(counts, "rid", "left").join(labels, "rid", "left").select("key", "rid", "weight", "links", "label"), "classes")
    out = rows.select("vec_id", "key").join(known, "key", "left")
    component = F.when(F.col("vec_id").isNotNull(), F.coalesce("label", "rid", "vec_id"))
    n = F.when(F.col("vec_id").isNull(), F.lit(0)).otherwise(F.coalesce(F.col("links"), F.lit(0)) + F.coalesce(F.col("weight") - 1, F.lit(0)))
    return out.select("vec_id", n.cast("long").alias("n_links"), component.alias("component_id"), F.coalesce(F.col("vec_id") == component, F.lit(True)).alias("kept"))
