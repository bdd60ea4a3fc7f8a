"""Building, keeping and checking the tree as two Parquet tables.

``members`` holds the objects with their page, laid out by group of pages, and ``pages`` the boxes of
all levels.  A sample decides the first splits on the driver; rows are routed by them in one pass
and exchanged once; every group is then split exactly down to its leaves inside one task.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from ...functions.cost import np_log_access_cost
from ...sources.io import kept
from ..identify import matrix
from .split import best, halves, leaves

#: Rows of a group, which one task splits; rows of the sample that decides the first splits.
GROUP_ROWS, SAMPLE_ROWS = 50_000, 200_000
PAGE_BITS = 24
#: Pages of a level that the driver packs into the next; aggregates pack larger levels.
DRIVER_PAGES = 10_000
BOX = ("mu_lo", "mu_hi", "sg_lo", "sg_hi")
PAGES = "page_id long, level int, parent long, n long, mu_lo array<double>, mu_hi array<double>, sg_lo array<double>, sg_hi array<double>"
LEAF = "kind int, page_id long, page_group int, n long, id long, mu array<double>, sigma array<double>, mu_lo array<double>, mu_hi array<double>, sg_lo array<double>, sg_hi array<double>"


@dataclass
class Tree:
    members: DataFrame
    pages: DataFrame
    capacity: int
    size: int
    leaves: int = 1 << 62

    @property
    def leaf_pages(self) -> DataFrame:
        return self.pages.where("level = 0")


def first_splits(sample: pa.Table, groups: int, rule: str) -> list[tuple]:
    """A binary tree as a list: (axis, value, id, left, right) or (group,); equal values are told apart by id."""
    mu, sigma, ids = matrix(sample["mu"]), matrix(sample["sigma"]), sample["id"].to_numpy()
    out: list[tuple] = []
    number = iter(range(groups))

    def part(index: np.ndarray, parts: int) -> int:
        at = len(out)
        out.append(())
        if parts == 1 or len(index) < 4:
            out[at] = (next(number),)
            return at
        axis = best(mu[index], sigma[index], ids[index], rule)
        values = mu[index, axis] if axis < mu.shape[1] else sigma[index, axis - mu.shape[1]]
        lo, hi = halves(values, ids[index])
        first = hi[0]  # halves come in the order of (value, id)
        out[at] = (axis, float(values[first]), int(ids[index][first]), part(index[lo], parts // 2), part(index[hi], parts - parts // 2))
        return at

    part(np.arange(len(ids)), groups)
    return out


def _route(splits: list[tuple]):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if not batch.num_rows:
                continue
            both, ids = np.hstack([matrix(batch.column(1)), matrix(batch.column(2))]), np.asarray(batch.column(0), np.int64)
            group, todo = np.zeros(len(both), np.int32), [(0, np.arange(len(both)))]
            while todo:
                at, index = todo.pop()
                if len(splits[at]) == 1:
                    group[index] = splits[at][0]
                else:
                    axis, value, name, left, right = splits[at]
                    own = both[index, axis]
                    low = (own < value) | ((own == value) & (ids[index] < name))
                    todo += [(left, index[low]), (right, index[~low])]
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(group)], names=["id", "mu", "sigma", "page_group"])

    return run


def _leaf_rows(capacity: int, rule: str):
    lists = lambda x: pa.ListArray.from_arrays(pa.array(np.arange(len(x) + 1, dtype=np.int32) * x.shape[1]), pa.array(x.reshape(-1)))

    def run(rows: pa.Table) -> pa.Table:
        group, ids = rows["page_group"][0].as_py(), rows["id"].to_numpy()
        mu, sigma = matrix(rows["mu"]), matrix(rows["sigma"])
        found = leaves(mu, sigma, ids, capacity, rule)
        size, order = np.array([len(x) for x in found]), np.concatenate(found)
        page, first = (group << PAGE_BITS) + np.arange(len(found)), np.append(0, np.cumsum(size)[:-1])
        mu, sigma, n, p = mu[order], sigma[order], len(order), len(found)
        none = pa.nulls(n, pa.list_(pa.float64()))
        fixed = lambda kind, n: [pa.array(np.full(n, kind, np.int32))]
        members = [*fixed(0, n), pa.array(np.repeat(page, size)), *fixed(group, n), pa.array(np.ones(n, np.int64)), pa.array(ids[order]), lists(mu), lists(sigma), *[none] * 4]
        none = pa.nulls(p, pa.list_(pa.float64()))
        boxes_ = [lists(f.reduceat(x, first, axis=0)) for x in (mu, sigma) for f in (np.minimum, np.maximum)]
        pages = [*fixed(1, p), pa.array(page), *fixed(group, p), pa.array(size.astype(np.int64)), pa.nulls(p, pa.int64()), none, none, *boxes_]
        names = [c.split()[0] for c in LEAF.split(", ")]
        return pa.Table.from_batches([pa.RecordBatch.from_arrays(x, names=names) for x in (pages, members)])

    return run


def pack_levels(leaf: pd.DataFrame, capacity: int, depth: int = 0) -> pd.DataFrame:
    """Levels over the pages of a level in split order: even groups of at most ``capacity`` children."""
    level = leaf.sort_values("page_id").reset_index(drop=True)
    out = []
    while len(level) > 1:
        depth += 1
        up, groups = [], -(-len(level) // capacity)
        parents = np.empty(len(level), np.int64)
        for g, part in enumerate(np.array_split(np.arange(len(level)), groups)):
            page = (depth << 56) + g
            parents[part] = page
            rows = level.iloc[part]
            stack = {c: np.array(rows[c].tolist(), float) for c in BOX}
            up.append((page, depth, rows["n"].sum(), stack["mu_lo"].min(0), stack["mu_hi"].max(0), stack["sg_lo"].min(0), stack["sg_hi"].max(0)))
        level["parent"] = parents
        out.append(level)
        level = pd.DataFrame(up, columns=["page_id", "level", "n", "mu_lo", "mu_hi", "sg_lo", "sg_hi"])
    level["parent"] = -1
    out.append(level)
    return pd.concat(out, ignore_index=True)


def build(db: DataFrame, capacity: int = 32, rule: str = "access_cost", group_rows: int = GROUP_ROWS) -> Tree:
    db = db.select("id", "mu", "sigma")
    n = db.count()
    groups = max(1, -(-n // group_rows))
    if groups > 1:
        share = min(1.0, SAMPLE_ROWS / n)
        # by the id alone, so that vectors are made for the sample only
        sample = db.where(F.pmod(F.xxhash64("id"), F.lit(1 << 20)) < round(share * (1 << 20))).limit(2 * SAMPLE_ROWS).toArrow()
        routed = db.mapInArrow(_route(first_splits(sample, groups, rule)), "id long, mu array<double>, sigma array<double>, page_group int")
    else:
        routed = db.withColumn("page_group", F.lit(0))
    rows = kept(routed.groupBy("page_group").applyInArrow(_leaf_rows(capacity, rule), LEAF), "tree", "kind")
    members = rows.where("kind = 0").select("page_id", "page_group", "id", "mu", "sigma")
    leaf = rows.where("kind = 1").select("page_id", "page_group", F.lit(0).alias("level"), "n", *BOX)
    pages, leaves_ = _with_levels(leaf, capacity)
    return Tree(members, pages, capacity, n, leaves_)


def _with_levels(leaf: DataFrame, capacity: int) -> tuple[DataFrame, int]:
    """Boxes of all levels.  Levels of over ``DRIVER_PAGES`` pages are packed by aggregates, those above on the driver."""
    spark = leaf.sparkSession
    groups = sorted((int(g), int(c)) for g, c in leaf.groupBy("page_group").count().collect())
    leaves_ = size = sum(c for _, c in groups)
    if not size:
        return spark.createDataFrame([], PAGES), 0
    level, depth, below = leaf.drop("page_group"), 0, []
    if size > DRIVER_PAGES:
        d = len(leaf.select("mu_lo").first()[0])
        before = np.cumsum([0, *[c for _, c in groups]]).tolist()
        first = F.broadcast(spark.createDataFrame([(g, at) for (g, _), at in zip(groups, before, strict=False)], "page_group int, first long"))
        number = F.row_number().over(W.partitionBy("page_group").orderBy("page_id"))
        level = leaf.withColumn("_n", number).join(first, "page_group").withColumn("at", F.col("first") + F.col("_n") - 1)
    while size > DRIVER_PAGES:
        depth += 1
        fresh = -(-size // capacity)
        few, more = divmod(size, fresh)  # the first ``more`` pages take one child more
        edge = more * (few + 1)
        up = F.expr(f"CASE WHEN at < {edge} THEN at DIV {few + 1} ELSE {more} + (at - {edge}) DIV {few} END")
        level = kept(level.withColumn("up", up).select("page_id", "level", (F.lit(depth << 56) + F.col("up")).alias("parent"), "n", *BOX, "up"), "level")
        below.append(level.drop("up"))
        aggs = [f(F.get(c, F.lit(i))).alias(f"{c}_{i}") for c, f in zip(BOX, (F.min, F.max, F.min, F.max), strict=True) for i in range(d)]
        packed = level.groupBy("up").agg(F.sum("n").alias("n"), *aggs)
        level = packed.select((F.lit(depth << 56) + F.col("up")).alias("page_id"), F.lit(depth).alias("level"), "n", *[F.array(*[F.col(f"{c}_{i}") for i in range(d)]).alias(c) for c in BOX], F.col("up").alias("at"))
        size = fresh
    full = pack_levels(level.select("page_id", "level", "n", *BOX).toPandas(), capacity, depth)
    cols = ["page_id", "level", "parent", "n", *BOX]
    rows = [(int(r[0]), int(r[1]), int(r[2]), int(r[3]), *[[float(v) for v in x] for x in r[4:]]) for r in full[cols].itertuples(index=False)]
    pages = spark.createDataFrame(rows, PAGES)
    for part in below:
        pages = pages.unionByName(part)
    return pages, leaves_


def save(tree: Tree, path: str) -> None:
    """Members by page group, sorted by page, so that reading some pages skips the other files and row groups."""
    tree.members.repartition("page_group").sortWithinPartitions("page_id").write.partitionBy("page_group").parquet(f"{path}/members")
    tree.pages.write.parquet(f"{path}/pages")
    tree.pages.sparkSession.createDataFrame([(tree.capacity, tree.size)], "capacity int, size long").write.json(f"{path}/meta")


def load(spark, path: str) -> Tree:
    meta = spark.read.json(f"{path}/meta").first()
    members = spark.read.parquet(f"{path}/members").select("page_id", "page_group", "id", "mu", "sigma")
    pages = spark.read.parquet(f"{path}/pages")
    return Tree(members, pages, int(meta["capacity"]), int(meta["size"]), pages.where("level = 0").count())


def boxes(members: DataFrame, d: int) -> DataFrame:
    """Boxes by page as one aggregate."""
    aggs = [f(F.get(c, F.lit(i))).alias(f"{c}_{f.__name__}_{i}") for c in ("mu", "sigma") for f in (F.min, F.max) for i in range(d)]
    rows = members.groupBy("page_id").agg(F.count("*").alias("n"), *aggs)
    pack = lambda c, f: F.array(*[F.col(f"{c}_{f}_{i}") for i in range(d)])
    return rows.select("page_id", "n", pack("mu", "min").alias("mu_lo"), pack("mu", "max").alias("mu_hi"), pack("sigma", "min").alias("sg_lo"), pack("sigma", "max").alias("sg_hi"))


def violations(tree: Tree, d: int) -> DataFrame:
    """(page_id, what): none for a valid tree."""
    m = tree.capacity
    pages, members = tree.pages, tree.members
    real = boxes(members, d).select("page_id", F.col("n").alias("n2"), F.struct("mu_lo", "mu_hi", "sg_lo", "sg_hi").alias("box2"))
    leaf = pages.where("level = 0").join(real, "page_id", "full")
    loose = leaf.where("n is null or n2 is null or n <> n2 or struct(mu_lo, mu_hi, sg_lo, sg_hi) <> box2").select("page_id", F.lit("box or count").alias("what"))
    alone = pages.where("level = 0").count() <= 1
    size = pages.where(f"level = 0 and (n > {2 * m} or ({not alone} and n < {m}))".replace("True", "true").replace("False", "false")).select("page_id", F.lit("leaf size").alias("what"))
    children = pages.where("parent >= 0").groupBy("parent").agg(F.count("*").alias("c"), F.sum("n").alias("cn"), F.min("level").alias("lo"), F.max("level").alias("hi"))
    inner = pages.where("level > 0").alias("p").join(children.alias("c"), F.col("p.page_id") == F.col("c.parent"), "left")
    fan = inner.where((F.col("c") > m) | ((F.col("p.parent") >= 0) & (F.col("c") < m / 2)) | (F.col("cn") != F.col("p.n")) | (F.col("lo") != F.col("level") - 1) | (F.col("hi") != F.col("level") - 1)).select("page_id", F.lit("fan-out, depth or count").alias("what"))
    return loose.unionByName(size).unionByName(fan)


def growth(box: tuple[np.ndarray, ...], mu: np.ndarray, sigma: np.ndarray, enlargement: str) -> np.ndarray:
    """How much each box grows by each vector, as a difference of logs: (vectors, boxes)."""
    m, s = mu[:, None], sigma[:, None]
    new = np.minimum(box[0], m), np.maximum(box[1], m), np.minimum(box[2], s), np.maximum(box[3], s)
    if enlargement == "access_cost":
        return np_log_access_cost(*new).sum(-1) - np_log_access_cost(*box).sum(-1)
    size = lambda b: np.log(np.concatenate([b[1] - b[0], b[3] - b[2]], axis=-1) + 1e-9).sum(-1)
    return size(new) - size(box)


class Paths:
    """The boxes of all levels, for the ways of vectors from the root to a leaf."""

    def __init__(self, pages: pd.DataFrame) -> None:
        pages = pages.sort_values("page_id").reset_index(drop=True)
        self.ids, self.leaf = pages["page_id"].to_numpy(np.int64), (pages["level"] == 0).to_numpy()
        self.box = tuple(np.array(pages[c].tolist(), float) for c in BOX)
        parent = pages["parent"].to_numpy(np.int64)
        self.root = int(np.flatnonzero(parent == -1)[0])
        order = np.argsort(parent, kind="stable")
        first = np.flatnonzero(np.r_[True, np.diff(parent[order]) != 0])
        above = np.searchsorted(self.ids, parent[order[first]])
        self.children = {int(p): c for p, c in zip(above, np.split(order, first[1:]), strict=True) if parent[c[0]] != -1}
        self.fan = max((len(c) for c in self.children.values()), default=1)

    def leaves_for(self, mu: np.ndarray, sigma: np.ndarray, descend: str = "children", enlargement: str = "volume") -> np.ndarray:
        """The leaf of each vector: the only child that it fits, else all that it fits, else the one that grows least
        (``descend="exhaustive"``: all); of the leaves reached, one that it fits before one that grows least."""
        found, outside, grown = np.zeros(len(mu), np.int64), np.full(len(mu), 2), np.full(len(mu), np.inf)
        todo = [(self.root, np.arange(len(mu)))]
        while todo:
            at, index = todo.pop()
            kids = np.array([at]) if self.leaf[at] else self.children[at]
            box, m, s = tuple(b[kids] for b in self.box), mu[index], sigma[index]
            fits = ((box[0] <= m[:, None]) & (m[:, None] <= box[1]) & (box[2] <= s[:, None]) & (s[:, None] <= box[3])).all(-1)
            if self.leaf[at]:
                out, more = 1 - fits[:, 0], growth(box, m, s, enlargement)[:, 0]
                better = (out < outside[index]) | ((out == outside[index]) & (more < grown[index]))
                index = index[better]
                found[index], outside[index], grown[index] = self.ids[at], out[better], more[better]
                continue
            lost = np.flatnonzero(~fits.any(1))
            if len(lost):
                if descend == "exhaustive":
                    fits[lost] = True
                else:
                    fits[lost, growth(box, m[lost], s[lost], enlargement).argmin(1)] = True
            for j in range(len(kids) - 1, -1, -1):  # the first child is followed first
                if fits[:, j].any():
                    todo.append((int(kids[j]), index[fits[:, j]]))
        return found


#: Numbers that one step of insertion compares at once.
STEP = 4_000_000


def insert(tree: Tree, rows: DataFrame, rule: str = "access_cost", enlargement: str = "volume", descend: str = "children") -> Tree:
    """Add objects: lead each from the root to a leaf by the path rules, then split what is too full."""
    boxes_ = tree.pages.toPandas()
    if not len(boxes_):
        return build(rows, tree.capacity, rule)
    paths = Paths(boxes_)

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if not batch.num_rows:
                continue
            mu, sigma = matrix(batch.column(1)), matrix(batch.column(2))
            step = max(1, STEP // (paths.fan * mu.shape[1]))
            to = np.concatenate([paths.leaves_for(mu[i : i + step], sigma[i : i + step], descend, enlargement) for i in range(0, len(mu), step)])
            yield pa.RecordBatch.from_arrays([pa.array(to, pa.int64()), *batch.columns], names=["page_id", "id", "mu", "sigma"])

    delta = rows.select("id", "mu", "sigma").mapInArrow(place, "page_id long, id long, mu array<double>, sigma array<double>")
    delta = delta.withColumn("page_group", F.shiftright("page_id", PAGE_BITS).cast("int"))
    both = tree.members.unionByName(delta.select(*tree.members.columns))
    capacity = tree.capacity

    def resplit(pdf: pd.DataFrame) -> pd.DataFrame:
        group, out, fresh = int(pdf["page_group"].iloc[0]), [], int(pdf["page_id"].max()) + 1
        for old, part in pdf.groupby("page_id", sort=True):
            mu, sigma, ids = np.array(part["mu"].tolist(), float), np.array(part["sigma"].tolist(), float), part["id"].to_numpy()
            for i, index in enumerate(leaves(mu, sigma, ids, capacity, rule)):
                name = int(old)
                if i:
                    name, fresh = fresh, fresh + 1
                m, s = mu[index], sigma[index]
                out.append((1, name, group, len(index), None, None, None, m.min(0), m.max(0), s.min(0), s.max(0)))
                out += [(0, name, group, 1, int(ids[j]), mu[j], sigma[j], None, None, None, None) for j in index]
        frame = pd.DataFrame(out, columns=["kind", "page_id", "page_group", "n", "id", "mu", "sigma", "mu_lo", "mu_hi", "sg_lo", "sg_hi"])
        frame["id"] = frame["id"].astype("Int64")
        return frame

    made = kept(both.groupBy("page_group").applyInPandas(resplit, LEAF), "tree", "kind")
    members = made.where("kind = 0").select("page_id", "page_group", "id", "mu", "sigma")
    pages = made.where("kind = 1").select("page_id", "page_group", F.lit(0).alias("level"), "n", *BOX)
    full, leaves_ = _with_levels(pages, capacity)
    return Tree(members, full, capacity, members.count(), leaves_)
