"""Searching the page layout in rounds: bound all pages, read the promising ones, bound what is left.

A round reads, for all open queries at once, the next pages by upper bound (about 1, 4, 16, ... a
query), scores their members in Arrow batches, and merges candidates and sums.  What is unread is
bounded by its boxes: at least n times the floor, at most n times the hull of every page, summed anew
each round so that no digits are lost to subtraction.  A query leaves when its answer is sure.

Pages are read in the order of their hulls, so one number a query, the hull of the last page read,
tells what has been read.  Boxes therefore stay in their table: tasks bound them block by block and
return sums and the hulls at some ranks; the driver holds those and the candidates, nothing a page.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ...functions.bounds import np_bounds
from ...functions.density import np_log_match
from ...sources.io import kept
from ..identify import Queries, _trim, matrix, mliq_scan, query_batches, tiq_scan
from .build import BOX, PAGE_BITS, Tree

PAIR_LIMIT = 20_000_000
#: Queries that are searched for together; pages whose hulls a task holds at once; numbers that one step of bounds holds.
SEARCH_BATCH, BLOCK, STEP = 512, 8192, 1_000_000
#: Largest list of wanted pages that is broadcast to the members.
BROADCAST_BYTES = 64 << 20
#: Hulls may differ from densities of the same page by rounding.
SLACK = 1e-9
#: With more than this share of the rows still to read, a scan is cheaper.
SCAN_SHARE = 0.5
RESULT = "qid long, id long, log_density double, p double, p_low double, p_high double, rank int, decided boolean, leaf_read long, inner_read long, rows_read long"


def _lse(x: np.ndarray, axis: int = -1) -> np.ndarray:
    if not x.shape[axis]:
        return np.full(x.shape[0], -np.inf)
    top = x.max(axis)
    safe = np.where(np.isfinite(top), top, 0.0)
    with np.errstate(divide="ignore"):
        return safe + np.log(np.exp(x - safe[..., None]).sum(axis))


def _only(q: Queries, index: np.ndarray) -> Queries:
    part = Queries([])
    part.ids, part.mu, part.sigma = [q.ids[i] for i in index], q.mu[index], q.sigma[index]
    return part


def _boxes(tree: Tree) -> DataFrame:
    return tree.leaf_pages.select("page_id", F.col("n").cast("double").alias("n"), *BOX)


def _bounded(batches: Iterator[pa.RecordBatch], q: Queries, combine: str, floors: bool = True) -> Iterator[tuple[np.ndarray, ...]]:
    """Blocks of pages: ids, numbers of rows, hulls and, if asked for, floors (pages, queries)."""
    held: list[tuple[np.ndarray, ...]] = []
    for batch in batches:
        if not batch.num_rows:
            continue
        ids, n, box = np.asarray(batch.column(0), np.int64), np.asarray(batch.column(1), float), [matrix(c) for c in batch.columns[2:]]
        step = min(BLOCK, max(1, STEP // (len(q.ids) * box[0].shape[1])))
        for i in range(0, len(ids), step):
            if sum(len(h[0]) for h in held) + step > BLOCK:
                yield tuple(np.concatenate(x) for x in zip(*held, strict=True))
                held = []
            held.append((ids[i : i + step], n[i : i + step], *np_bounds(tuple(b[i : i + step] for b in box), q.mu, q.sigma, combine, floors)[: 1 + floors]))
    if held:
        yield tuple(np.concatenate(x) for x in zip(*held, strict=True))


def static_cut(tree: Tree, q: Queries, k: int, combine: str = "variance") -> np.ndarray:
    """The bar of each query: k objects are at least as good as that floor, so no page of a lower hull holds one of the k best."""

    def best(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for _, n, _, floor in _bounded(batches, q, combine):
            top = np.argsort(-floor, axis=0, kind="stable")[:k]  # a page holds an object or more, so k pages hold enough
            who = np.tile(np.arange(len(q.ids)), len(top))
            yield pa.RecordBatch.from_arrays([pa.array(who), pa.array(np.take_along_axis(floor, top, 0).reshape(-1)), pa.array(n[top].reshape(-1))], names=["q", "floor", "n"])

    got = _boxes(tree).mapInArrow(best, "q long, floor double, n double").toArrow()
    who, floor, n = (got[c].to_numpy() for c in ("q", "floor", "n"))
    bar = np.full(len(q.ids), -np.inf)
    for i in range(len(q.ids)):
        own = np.flatnonzero(who == i)
        own = own[np.argsort(-floor[own], kind="stable")]
        enough = np.flatnonzero(np.cumsum(n[own]) >= k)
        if len(enough):
            bar[i] = floor[own[enough[0]]]
    return bar - SLACK


def only_pages(tree: Tree, wanted: np.ndarray) -> DataFrame:
    """The members of the pages named; a short list prunes files and row groups, a long one goes as a table."""
    if len(wanted) >= tree.leaves:
        return tree.members
    chosen = tree.members.where(F.col("page_group").isin(np.unique(wanted >> PAGE_BITS).tolist()))
    if len(wanted) <= 1_000:
        return chosen.where(F.col("page_id").isin(wanted.tolist()))
    ids = tree.members.sparkSession.createDataFrame(pa.table({"page_id": wanted.astype(np.int64)}))
    return chosen.join(F.broadcast(ids), "page_id", "left_semi")  # 8 bytes a page, of the pages that the driver holds anyway


LOOK = "kind int, page_id long, who binary, q int, low_m double, low_s double, high_m double, high_s double, pages long, rows long, unread long, hulls array<double>"


def _ranks(top: int) -> np.ndarray:
    """1 to 16, then a quarter more each, up to ``top``."""
    out = [*range(1, 17)]
    while out[-1] < top:
        out.append(out[-1] + out[-1] // 4)
    return np.array([r for r in out if r <= top])


def _look(q: Queries, combine: str, before: np.ndarray, cut: np.ndarray, ranks: np.ndarray, bounds: bool = True):
    """Tasks of a round: the pages of hulls in [cut, before) and who wants them; of the pages below, sums of ``bounds`` and hulls at ranks."""
    names = [c.split()[0] for c in LOOK.split(", ")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for ids, n, hull, *floor in _bounded(batches, q, combine, bounds):
            done = hull >= cut
            take = done & (hull < before)
            some = take.any(1)
            wanted = int(some.sum())
            if wanted:
                who = np.packbits(take[some], axis=1)
                cols = [pa.array(np.zeros(wanted, np.int32)), pa.array(ids[some]), pa.array([w.tobytes() for w in who], pa.binary())]
                yield pa.RecordBatch.from_arrays([*cols, *[pa.nulls(wanted, t) for t in (pa.int32(), *[pa.float64()] * 4, *[pa.int64()] * 3, pa.list_(pa.float64()))]], names=names)
            weight = np.log(n)[:, None]
            sums = [] if bounds else [np.full(len(q.ids), -np.inf), np.zeros(len(q.ids))] * 2
            for bound in (*floor, hull) if bounds else ():
                term = np.where(done, -np.inf, bound + weight)
                top = term.max(0)
                sums += [top, np.exp(term - np.where(np.isfinite(top), top, 0.0)).sum(0)]
            left = np.where(done, -np.inf, hull)
            at = ranks[ranks <= len(left)]
            deepest = int(at[-1])
            if deepest < len(left):
                left = -np.partition(-left, deepest - 1, axis=0)[:deepest]
            left = -np.sort(-left, axis=0)[at - 1]
            m = len(q.ids)
            hulls = pa.ListArray.from_arrays(pa.array(np.arange(0, left.size + 1, len(at), dtype=np.int32)), pa.array(left.T.reshape(-1)))
            counts = done.sum(0), np.where(done, n[:, None], 0.0).sum(0).astype(np.int64), (~done).sum(0)
            yield pa.RecordBatch.from_arrays(
                [pa.array(np.ones(m, np.int32)), pa.nulls(m, pa.int64()), pa.nulls(m, pa.binary()), pa.array(np.arange(m, dtype=np.int32)), *[pa.array(x) for x in sums], *[pa.array(x.astype(np.int64)) for x in counts], hulls], names=names,
            )

    return run


def _read(members: DataFrame, wanted: DataFrame, pages: int, q: Queries, combine: str, k: int | None, least: np.ndarray, log_share: float | None) -> tuple[np.ndarray, ...]:
    """Score the members of the wanted pages (page_id, who): candidates (query number, id, density), sums (m, s), rows."""
    n = len(q.ids)

    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m, s, rows = np.full(n, -np.inf), np.zeros(n), np.zeros(n, np.int64)
        cq, ci, cd = np.empty(0, np.int64), np.empty(0, np.int64), np.empty(0)
        for batch in batches:
            if not batch.num_rows:
                continue
            page, ids = np.asarray(batch.column(0), np.int64), np.asarray(batch.column(1), np.int64)
            mu, sigma, out = matrix(batch.column(2)), matrix(batch.column(3)), []
            order = np.argsort(page, kind="stable")
            for own in np.split(order, np.flatnonzero(np.diff(page[order])) + 1):
                who = np.flatnonzero(np.unpackbits(np.frombuffer(batch.column(4)[int(own[0])].as_py(), np.uint8), count=n))
                ld = np_log_match(mu[own], sigma[own], q.mu[who], q.sigma[who], combine)
                top = ld.max(0)
                new = np.maximum(m[who], top)
                s[who] = s[who] * np.exp(np.where(np.isfinite(m[who]), m[who] - new, -np.inf)) + np.exp(ld - new).sum(0)
                m[who] = new
                rows[who] += len(own)
                bar = least[who] if log_share is None else np.maximum(least[who], log_share + m[who] + np.log(s[who]) - 1e-9)
                r, c = np.nonzero(ld >= bar[None])
                out.append((who[c], ids[own][r], ld[r, c]))
            cq, ci, cd = (np.concatenate(x) for x in zip((cq, ci, cd), *out, strict=True))
            if k is not None:
                cq, ci, cd = _trim(cq, ci, cd, k, None)
        seen = np.flatnonzero(rows)
        none = np.zeros(len(cq))
        yield pa.RecordBatch.from_arrays(
            [pa.array(np.concatenate([cq, seen])), pa.array(np.concatenate([ci, -rows[seen]])), pa.array(np.concatenate([cd, m[seen]])), pa.array(np.concatenate([none, s[seen]])), pa.array(np.arange(len(cq) + len(seen)) >= len(cq))],
            names=["q", "id", "ld", "s", "total"],
        )

    size = pages * (n // 8 + 64)
    if pages <= 1_000:  # a short list prunes files and row groups
        names = np.array([r[0] for r in wanted.select("page_id").collect()], np.int64)
        members = members.where(F.col("page_group").isin(np.unique(names >> PAGE_BITS).tolist()) & F.col("page_id").isin(names.tolist()))
    rows = members.join(F.broadcast(wanted) if size <= BROADCAST_BYTES else wanted, "page_id").select("page_id", "id", "mu", "sigma", "who")
    got = rows.mapInArrow(score, "q long, id long, ld double, s double, total boolean").toArrow()
    who, ids, ld, part, total = (got[c].to_numpy() for c in ("q", "id", "ld", "s", "total"))
    m, s, scored = np.full(n, -np.inf), np.zeros(n), np.zeros(n, np.int64)
    np.maximum.at(m, who[total], ld[total])
    np.add.at(s, who[total], part[total] * np.exp(ld[total] - m[who[total]]))
    np.add.at(scored, who[total], -ids[total])
    return who[~total], ids[~total], ld[~total], m, s, scored


def _kth(ld: np.ndarray, k: int) -> float:
    return float(np.sort(ld)[-k]) if len(ld) >= k else -math.inf


class _State:
    """What the last look told of each query."""

    def __init__(self, n: int) -> None:
        self.floor, self.hull = np.full(n, -np.inf), np.full(n, -np.inf)  # ln of the bounds of the unread sum
        self.pages, self.rows, self.unread = (np.zeros(n, np.int64) for _ in range(3))
        self.hulls: list[np.ndarray] = [np.empty(0)] * n
        self.ranks: list[np.ndarray] = [np.empty(0)] * n

    def take(self, index: np.ndarray, got: pa.Table, ranks: np.ndarray) -> None:
        who = index[got["q"].to_numpy()]
        for name, to in (("low", self.floor), ("high", self.hull)):
            m, s = got[f"{name}_m"].to_numpy(), got[f"{name}_s"].to_numpy()
            top = np.full(len(to), -np.inf)
            np.maximum.at(top, who, m)
            safe = np.where(np.isfinite(top), top, 0.0)
            total = np.zeros(len(to))
            np.add.at(total, who, s * np.exp(m - safe[who]))
            with np.errstate(divide="ignore"):
                to[index] = (safe + np.log(total))[index]
        for name, counts in (("pages", self.pages), ("rows", self.rows), ("unread", self.unread)):
            counts[index] = 0
            np.add.at(counts, who, got[name].to_numpy())
        lists = got["hulls"].combine_chunks()
        values, ends = lists.flatten().to_numpy(), np.asarray(lists.offsets)
        order = np.argsort(who, kind="stable")
        for rows in np.split(order, np.flatnonzero(np.diff(who[order])) + 1):
            v = np.concatenate([values[ends[r] : ends[r + 1]] for r in rows])
            more = np.concatenate([np.diff(ranks[: ends[r + 1] - ends[r]], prepend=0) for r in rows])
            down = np.argsort(-v, kind="stable")
            down = down[v[down] > -np.inf]
            self.hulls[who[rows[0]]], self.ranks[who[rows[0]]] = v[down], np.cumsum(more[down])

    def next(self, i: int) -> float:
        """The highest hull of an unread page."""
        return float(self.hulls[i][0]) if len(self.hulls[i]) else -math.inf

    def cut(self, i: int, batch: int) -> float:
        """A hull that about ``batch`` unread pages reach, one at least."""
        if self.unread[i] <= batch:
            return -math.inf
        return float(self.hulls[i][max(0, int(np.searchsorted(self.ranks[i], batch, "right")) - 1)])


def _search(tree: Tree, inner: int, q: Queries, combine: str, k: int | None, threshold: float | None, digits: int | None, certify: bool, answers: bool = True) -> tuple[list[tuple], list[tuple]]:
    """Answer rows, if asked for, and one row of page counts for every query, answered or not."""
    n, boxes = len(q.ids), _boxes(tree)
    log_t = None if threshold is None else math.log(threshold) if threshold > 0 else -math.inf
    ids: list[np.ndarray] = [np.empty(0, np.int64) for _ in range(n)]
    lds: list[np.ndarray] = [np.empty(0) for _ in range(n)]
    total, scored, state = np.full(n, -np.inf), np.zeros(n, np.int64), _State(n)
    open_, decided = np.ones(n, bool), np.ones(n, bool)
    before, cut, batch = np.full(n, np.inf), np.full(n, np.inf), 1
    bounds = answers or k is None or digits is not None  # else nothing is decided by probabilities
    while open_.any():
        index = np.flatnonzero(open_)
        part, ranks = _only(q, index), _ranks(batch)
        look = kept(boxes.mapInArrow(_look(part, combine, before[index], cut[index], ranks, bounds), LOOK), "look", "kind")
        state.take(index, look.where("kind = 1").drop("kind", "page_id", "who").toArrow(), ranks)
        if batch > 1:
            wanted = look.where("kind = 0").select("page_id", "who")
            least = np.array([_kth(lds[i], k) for i in index]) if k is not None else np.full(len(index), -np.inf)
            who, got, ld, m, s, rows = _read(tree.members, wanted, wanted.count(), part, combine, k, least, log_t)
            scored[index] += rows
            if (scored != state.rows).any():
                raise RuntimeError("pages read and pages bounded differ: the executors compute bounds differently")
            with np.errstate(divide="ignore"):
                total[index] = np.logaddexp(total[index], m + np.log(s))
            order = np.argsort(who, kind="stable")
            for own in np.split(order, np.flatnonzero(np.diff(who[order])) + 1) if len(order) else []:
                i = index[who[own[0]]]
                ids[i], lds[i] = np.concatenate([ids[i], got[own]]), np.concatenate([lds[i], ld[own]])
                if k is not None:
                    keep = lds[i] >= _kth(lds[i], k)
                    ids[i], lds[i] = ids[i][keep], lds[i][keep]
        low, high = np.logaddexp(total, state.floor), np.logaddexp(total, state.hull)
        before[index] = cut[index]
        for i in index:
            if k is not None:
                bar = _kth(lds[i], k)
                wide = digits is not None and len(lds[i]) and math.exp(lds[i].max() - low[i]) - math.exp(lds[i].max() - high[i]) >= 0.5 * 10.0**-digits
            else:
                keep = lds[i] - low[i] >= log_t - 1e-12
                ids[i], lds[i] = ids[i][keep], lds[i][keep]
                bar = low[i] + log_t
                unsure = bool((lds[i] - high[i] < log_t - 1e-12).any())
                wide = certify and unsure or digits is not None and bool((np.exp(lds[i] - low[i]) - np.exp(lds[i] - high[i]) >= 0.5 * 10.0**-digits).any())
                decided[i] = not unsure
            if state.next(i) < bar - SLACK and wide:
                bar = -math.inf
            if not len(state.hulls[i]) or state.next(i) < bar - SLACK:
                open_[i] = False
            else:
                cut[i] = max(state.cut(i, batch), bar - SLACK)
        batch *= 4
    out, costs = [], []
    for i in range(n):
        top = np.argsort(-lds[i], kind="stable")
        cost = int(state.pages[i]), inner, int(state.rows[i])
        costs.append((q.ids[i], *cost))
        for id_, ld in zip(ids[i][top], lds[i][top], strict=True) if answers else ():
            p_low, p_high = math.exp(ld - high[i]), math.exp(ld - low[i])
            sure = p_high - p_low < (0.5 * 10.0**-digits if digits is not None else 1e-12)
            out.append((q.ids[i], int(id_), float(ld), (p_low + p_high) / 2 if sure else None, p_low, p_high, int((lds[i] > ld).sum()) + 1, bool(decided[i]), *cost))
    return out, costs


def _searched(tree: Tree, queries: DataFrame, *options) -> Iterator[tuple[list[tuple], list[tuple]]]:
    inner = tree.pages.where("level > 0").count()
    for q in query_batches(queries, SEARCH_BATCH) if tree.leaves else []:
        yield _search(tree, inner, q, *options)


def _answer(tree: Tree, queries: DataFrame, combine: str, **kind) -> DataFrame:
    rows = [r for found, _ in _searched(tree, queries, combine, *(kind[c] for c in ("k", "threshold", "digits", "certify"))) for r in found]
    return tree.members.sparkSession.createDataFrame(rows, RESULT)


def page_reads(tree: Tree, queries: DataFrame, k: int | None = None, threshold: float | None = None, digits: int | None = None, certify: bool = True, combine: str = "variance") -> DataFrame:
    """(qid, leaf_read, inner_read, rows_read) for every query, also for those without an answer."""
    rows = [r for _, costs in _searched(tree, queries, combine, k, threshold, digits, certify, False) for r in costs]
    return tree.members.sparkSession.createDataFrame(rows, "qid long, leaf_read long, inner_read long, rows_read long")


def mliq(tree: Tree, queries: DataFrame, k: int = 1, digits: int | None = None, combine: str = "variance", plan: str = "tree") -> DataFrame:
    """The k most likely objects; ``digits`` asks for probabilities exact to so many places.

    plan="auto" scans if the static cut leaves too much to read.
    """
    if plan == "auto" and _share(tree, queries, k, combine) > SCAN_SHARE:
        return mliq_scan(tree.members, queries, k, combine, with_probability=digits is not None)
    return _answer(tree, queries, combine, k=k, threshold=None, digits=digits, certify=True)


def tiq(tree: Tree, queries: DataFrame, threshold: float, digits: int | None = None, certify: bool = True, combine: str = "variance", plan: str = "tree") -> DataFrame:
    """The objects of at least the threshold; without ``certify`` it stops once no unread page qualifies."""
    if plan == "auto" and _share(tree, queries, max(1, math.ceil(1 / max(threshold, 1e-3))), combine) > SCAN_SHARE:
        return tiq_scan(tree.members, queries, threshold, combine)
    return _answer(tree, queries, combine, k=None, threshold=threshold, digits=digits, certify=certify)


def _share(tree: Tree, queries: DataFrame, k: int, combine: str) -> float:
    left, asked = 0.0, 0
    for q in query_batches(queries, SEARCH_BATCH) if tree.leaves else []:
        bar, asked = static_cut(tree, q, k, combine), asked + len(q.ids)

        def rows(batches: Iterator[pa.RecordBatch], q: Queries = q, bar: np.ndarray = bar) -> Iterator[pa.RecordBatch]:
            for _, n, hull, _ in _bounded(batches, q, combine):
                yield pa.RecordBatch.from_arrays([pa.array([float(((hull >= bar) * n[:, None]).sum())])], names=["rows"])

        left += _boxes(tree).mapInArrow(rows, "rows double").agg(F.sum("rows")).first()[0] or 0.0
    return left / (asked * tree.size) if asked and tree.size else 1.0


def static_cut_mliq(tree: Tree, queries: DataFrame, k: int, combine: str = "variance") -> DataFrame:
    """One pass without rounds: read every page that the static cut leaves."""
    rows: list[tuple] = []
    for q in query_batches(queries, SEARCH_BATCH) if tree.leaves else []:
        all_ = np.full(len(q.ids), np.inf)
        look = kept(_boxes(tree).mapInArrow(_look(q, combine, all_, static_cut(tree, q, k, combine), _ranks(1), False), LOOK), "look", "kind")
        wanted = look.where("kind = 0").select("page_id", "who")
        who, ids, ld, _, _, _ = _read(tree.members, wanted, wanted.count(), q, combine, k, -all_, None)
        who, ids, ld = _trim(who, ids, ld, k, None)
        for own in np.split(np.arange(len(who)), np.flatnonzero(np.diff(who)) + 1) if len(who) else []:
            rows += [(q.ids[who[j]], int(ids[j]), float(ld[j]), int((ld[own] > ld[j]).sum()) + 1) for j in own]
    return tree.members.sparkSession.createDataFrame(rows, "qid long, id long, log_density double, rank int")


def forest_mliq(db: DataFrame, queries: DataFrame, k: int = 1, capacity: int = 32, combine: str = "variance") -> DataFrame:
    """One in-memory tree per partition, answers merged: (qid, id, log_density, rank)."""
    from pyspark.sql import Window as W

    from .local import ParamTree

    batches = query_batches(queries)

    def grow(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows = [b for b in parts if b.num_rows]
        if not rows:
            return
        ids = np.concatenate([np.asarray(b.column(0), np.int64) for b in rows])
        tree = ParamTree.build(ids, np.vstack([matrix(b.column(1)) for b in rows]), np.vstack([matrix(b.column(2)) for b in rows]), capacity=capacity, combine=combine)
        for q in batches:
            out = [(qid, i, ld) for qid, m, s in zip(q.ids, q.mu, q.sigma, strict=True) for i, ld, _, _ in tree.mliq(m, s, k)[0]]
            yield pa.RecordBatch.from_arrays([pa.array(c) for c in zip(*out, strict=True)], names=["qid", "id", "log_density"])

    got = db.select("id", "mu", "sigma").mapInArrow(grow, "qid long, id long, log_density double")
    return got.withColumn("rank", F.rank().over(W.partitionBy("qid").orderBy(F.desc("log_density")))).where(F.col("rank") <= k)
