"""The tree in memory, one object at a time: the reference for the distributed one, with page counts."""

from __future__ import annotations

import heapq
import itertools
import math

import numpy as np

from ...functions.bounds import np_bounds
from ...functions.density import np_log_match
from .split import best, halves, leaves


class Node:
    def __init__(self, level: int) -> None:
        self.level, self.children, self.rows, self.parent = level, [], [], None
        self.box: tuple[np.ndarray, ...] | None = None
        self.n = 0


class ParamTree:
    """Balanced; leaves hold M to 2M objects, inner nodes M/2 to M children (the root may hold fewer)."""

    def __init__(self, capacity: int = 16, rule: str = "access_cost", combine: str = "variance", descend: str = "children", enlargement: str = "volume") -> None:
        self.capacity, self.rule, self.combine = capacity, rule, combine
        self.descend, self.enlargement = descend, enlargement
        self.ids: list[int] = []
        self.mu: list[np.ndarray] = []
        self.sigma: list[np.ndarray] = []
        self.root = Node(0)

    # -- building -----------------------------------------------------------------------------
    @classmethod
    def build(cls, ids, mu, sigma, **options) -> ParamTree:
        tree = cls(**options)
        tree.ids, tree.mu, tree.sigma = [int(i) for i in ids], list(np.asarray(mu, float)), list(np.asarray(sigma, float))
        if not tree.ids:
            return tree
        level = []
        for index in leaves(np.array(tree.mu), np.array(tree.sigma), np.array(tree.ids), tree.capacity, tree.rule):
            node = Node(0)
            node.rows = index.tolist()
            tree._tighten(node)
            level.append(node)
        while len(level) > 1:
            groups, up = -(-len(level) // tree.capacity), []
            for part in np.array_split(np.arange(len(level)), groups):
                node = Node(level[0].level + 1)
                node.children = [level[i] for i in part]
                for c in node.children:
                    c.parent = node
                tree._tighten(node)
                up.append(node)
            level = up
        tree.root = level[0]
        return tree

    def _tighten(self, node: Node) -> None:
        if node.level == 0:
            mu, sigma = np.array([self.mu[r] for r in node.rows]), np.array([self.sigma[r] for r in node.rows])
            node.box, node.n = (mu.min(0), mu.max(0), sigma.min(0), sigma.max(0)), len(node.rows)
        else:
            boxes = [c.box for c in node.children]
            node.box = tuple(f([b[i] for b in boxes], axis=0) for i, f in enumerate((np.min, np.max, np.min, np.max)))
            node.n = sum(c.n for c in node.children)

    def _grown(self, box, mu, sigma) -> float:
        """How much a box grows by taking a vector in, as a difference of logs."""
        new = np.minimum(box[0], mu), np.maximum(box[1], mu), np.minimum(box[2], sigma), np.maximum(box[3], sigma)
        if self.enlargement == "access_cost":
            from ...functions.cost import np_log_access_cost

            return float((np_log_access_cost(*new) - np_log_access_cost(*box)).sum())
        size = lambda b: float(np.log(np.concatenate([b[1] - b[0], b[3] - b[2]]) + 1e-9).sum())
        return size(new) - size(box)

    @staticmethod
    def _fits(box, mu, sigma) -> bool:
        return bool((box[0] <= mu).all() and (mu <= box[1]).all() and (box[2] <= sigma).all() and (sigma <= box[3]).all())

    def _leaf_for(self, node: Node, mu, sigma) -> Node:
        if node.level == 0:
            return node
        fitting = [c for c in node.children if self._fits(c.box, mu, sigma)]
        if len(fitting) == 1:
            return self._leaf_for(fitting[0], mu, sigma)
        ways = fitting or (node.children if self.descend == "exhaustive" else [min(node.children, key=lambda c: self._grown(c.box, mu, sigma))])
        ends = [self._leaf_for(c, mu, sigma) for c in ways]
        return min(ends, key=lambda leaf: (not self._fits(leaf.box, mu, sigma), self._grown(leaf.box, mu, sigma)))

    def insert(self, id_: int, mu, sigma) -> None:
        row = len(self.ids)
        self.ids.append(int(id_))
        self.mu.append(np.asarray(mu, float))
        self.sigma.append(np.asarray(sigma, float))
        node = self._leaf_for(self.root, self.mu[row], self.sigma[row]) if self.root.box is not None else self.root
        node.rows.append(row)
        self._repair(node)

    def _repair(self, node: Node) -> None:
        while node is not None:
            self._tighten(node)
            over = len(node.rows) > 2 * self.capacity if node.level == 0 else len(node.children) > self.capacity
            if over:
                self._split(node)
            node = node.parent

    def _split(self, node: Node) -> None:
        if node.level == 0:
            index = np.array(node.rows)
            mu, sigma, ids = np.array([self.mu[r] for r in index]), np.array([self.sigma[r] for r in index]), np.array([self.ids[r] for r in index])
        else:  # boxes are split by their centres
            index = np.arange(len(node.children))
            mu = np.array([(c.box[0] + c.box[1]) / 2 for c in node.children])
            sigma = np.array([(c.box[2] + c.box[3]) / 2 for c in node.children])
            ids = index
        axis = best(mu, sigma, ids, self.rule)
        lo, hi = halves(mu[:, axis] if axis < mu.shape[1] else sigma[:, axis - mu.shape[1]], ids)
        twin = Node(node.level)
        if node.level == 0:
            node.rows, twin.rows = index[lo].tolist(), index[hi].tolist()
        else:
            children = node.children
            node.children, twin.children = [children[i] for i in lo], [children[i] for i in hi]
            for c in twin.children:
                c.parent = twin
        self._tighten(node)
        self._tighten(twin)
        if node.parent is None:
            self.root = Node(node.level + 1)
            self.root.children = [node]
            node.parent = self.root
        twin.parent = node.parent
        node.parent.children.append(twin)

    def nodes(self):
        todo = [self.root]
        while todo:
            node = todo.pop()
            yield node
            todo += node.children

    def violations(self) -> list[str]:
        out, depths, m = [], set(), self.capacity
        for node in self.nodes():
            size = len(node.rows) if node.level == 0 else len(node.children)
            if node is not self.root and node.level == 0 and not m <= size <= 2 * m:
                out.append(f"leaf of {size}")
            if node is not self.root and node.level and not m / 2 <= size <= m:
                out.append(f"inner node of {size}")
            if any(c.level != node.level - 1 for c in node.children):
                out.append("depth")
            if node.level and node.n != sum(c.n for c in node.children):
                out.append("count")
            depths.add(node.level)
        return out

    # -- searching ----------------------------------------------------------------------------
    def _bounds(self, nodes: list[Node], q) -> tuple[np.ndarray, np.ndarray]:
        box = tuple(np.array([n.box[i] for n in nodes]) for i in range(4))
        hull, floor = np_bounds(box, q[0][None], q[1][None], self.combine)
        return hull[:, 0], floor[:, 0]

    def _score(self, node: Node, q) -> np.ndarray:
        return np_log_match(np.array([self.mu[r] for r in node.rows]), np.array([self.sigma[r] for r in node.rows]), q[0][None], q[1][None], self.combine)[:, 0]

    def _search(self, q_mu, q_sigma, done, digest) -> dict:
        """Best first; done(next hull, unread) stops, digest(ids, log densities) takes a leaf in."""
        q = np.asarray(q_mu, float), np.asarray(q_sigma, float)
        counter, reads = itertools.count(), {"inner_read": 0, "leaf_read": 0, "rows_read": 0}
        queue = [(-math.inf, next(counter), self.root, math.inf, -math.inf)] if self.ids else []
        while queue and not done(-queue[0][0], queue):
            _, _, node, _, _ = heapq.heappop(queue)
            if node.level == 0:
                reads["leaf_read"] += 1
                reads["rows_read"] += len(node.rows)
                digest([self.ids[r] for r in node.rows], self._score(node, q))
            else:
                reads["inner_read"] += 1
                for child, h, f in zip(node.children, *self._bounds(node.children, q), strict=True):
                    heapq.heappush(queue, (-h, next(counter), child, h, f))
        return reads | {"queue": queue}

    @staticmethod
    def _unread(queue, which: int) -> float:
        """ln of the bound of the unread sum: 3 for the upper, 4 for the lower."""
        terms = [e[which] + math.log(e[2].n) for e in queue if e[which] > -math.inf]
        return _lse(terms)

    def mliq(self, q_mu, q_sigma, k: int = 1, digits: int | None = None) -> tuple[list[tuple], dict]:
        """[(id, log density, p_low, p_high)] of the k most likely, ties included, and page counts."""
        found: list[tuple[float, int]] = []
        read = [-math.inf]

        def kth() -> float:
            return sorted((x[0] for x in found), reverse=True)[k - 1] if len(found) >= k else -math.inf

        def done(head: float, queue) -> bool:
            bar = kth()
            if bar <= head:
                return False
            if digits is None:
                return True
            lo, hi = np.logaddexp(read[0], self._unread(queue, 4)), np.logaddexp(read[0], self._unread(queue, 3))
            top = max(x[0] for x in found)
            return math.exp(top - lo) - math.exp(top - hi) < 0.5 * 10.0**-digits

        def digest(ids, ld) -> None:
            read[0] = float(np.logaddexp(read[0], _lse(ld)))
            found.extend(zip(ld.tolist(), ids, strict=True))
            bar = kth()
            found[:] = [x for x in found if x[0] >= bar]

        reads = self._search(q_mu, q_sigma, done, digest)
        lo, hi = np.logaddexp(read[0], self._unread(reads["queue"], 4)), np.logaddexp(read[0], self._unread(reads["queue"], 3))
        return [(i, ld, math.exp(ld - hi), math.exp(ld - lo)) for ld, i in sorted(found, reverse=True)], reads

    def tiq(self, q_mu, q_sigma, threshold: float, certify: bool = True, digits: int | None = None) -> tuple[list[tuple], dict]:
        """[(id, log density, p_low, p_high)] with probability at least the threshold, and page counts."""
        log_t = math.log(threshold) if threshold > 0 else -math.inf
        kept: list[tuple[float, int]] = []
        read = [-math.inf]

        def bounds(queue) -> tuple[float, float]:
            return float(np.logaddexp(read[0], self._unread(queue, 4))), float(np.logaddexp(read[0], self._unread(queue, 3)))

        def done(head: float, queue) -> bool:
            lo, hi = bounds(queue)
            if head == math.inf or head - lo >= log_t:
                return False
            kept[:] = [x for x in kept if x[0] - lo >= log_t - 1e-12]
            if certify and any(x[0] - hi < log_t - 1e-12 for x in kept):
                return False
            return digits is None or all(math.exp(x[0] - lo) - math.exp(x[0] - hi) < 0.5 * 10.0**-digits for x in kept)

        def digest(ids, ld) -> None:
            read[0] = float(np.logaddexp(read[0], _lse(ld)))
            kept.extend(zip(ld.tolist(), ids, strict=True))

        reads = self._search(q_mu, q_sigma, done, digest)
        lo, hi = bounds(reads["queue"])
        return [(i, ld, math.exp(ld - hi), math.exp(ld - lo)) for ld, i in sorted(kept, reverse=True) if ld - lo >= log_t - 1e-12], reads


def _lse(terms) -> float:
    terms = np.asarray(terms, float)
    if not len(terms) or not math.isfinite(terms.max()):
        return float(terms.max()) if len(terms) else -math.inf
    return float(terms.max() + np.log(np.exp(terms - terms.max()).sum()))
