"""Choice of a split: halves by rank on one of the 2d axes (means, then spreads)."""

from __future__ import annotations

import numpy as np

from ...functions.cost import np_log_access_cost

RULES = ("access_cost", "thumb", "mu_only", "sigma_only", "widest", "random", "boxes")


def halves(values: np.ndarray, ids: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Positions of the lower and the upper half; equal values are told apart by id."""
    order = np.lexsort((ids, values))
    return order[: len(order) // 2], order[len(order) // 2 :]


#: Numbers of the rows that are split at once.
STEP = 1 << 18


def _low_first(values: np.ndarray, ids: np.ndarray) -> np.ndarray:
    """Of each row of values: the positions of its lower half, then those of its upper half, as ``halves`` parts them."""
    half = values.shape[1] // 2
    order = np.argpartition(values, half, axis=1)
    top = np.take_along_axis(values, order[:, :half], 1).max(1, initial=-np.inf)
    for i in np.flatnonzero(~(top < values[np.arange(len(values)), order[:, half]])):  # equal values on both sides
        order[i] = np.concatenate(halves(values[i], ids[i]))
    return order


def _axes(both: np.ndarray, ids: np.ndarray, nodes: np.ndarray, rule: str, sigma_cut: float = 0.05) -> np.ndarray:
    """The axis to split each node on; a node is a row of positions in ``both`` (means, then spreads)."""
    d = both.shape[1] // 2
    if rule == "random":
        return np.array([np.random.RandomState(int(i) % (1 << 31)).randint(2 * d) for i in ids[nodes].min(1)])
    own = both.take(nodes.T, axis=0)
    if rule == "widest":
        return (own.max(0) - own.min(0)).argmax(1)
    if rule == "boxes":  # the widest side of the objects' 95 % boxes
        return ((own[..., :d] + 1.96 * own[..., d:]).max(0) - (own[..., :d] - 1.96 * own[..., d:]).min(0)).argmax(1)
    low, high = own.min(0), own.max(0)
    if rule == "thumb":  # steep densities: part the means, else part the spreads
        steep = high[:, d:] <= sigma_cut
        wide = np.where(steep, (high[:, :d] - low[:, :d]) / high[:, d:], -np.inf).argmax(1)
        return np.where(steep.any(1), wide, d + np.log(high[:, d:] / low[:, d:]).argmax(1))
    found, least = np.zeros(len(nodes), np.int64), np.full(len(nodes), np.inf)
    half = nodes.shape[1] // 2
    for axis in range(d) if rule == "mu_only" else range(d, 2 * d) if rule == "sigma_only" else range(2 * d):
        parted = np.take_along_axis(nodes, _low_first(both[nodes, axis], ids[nodes]), 1)
        costs = []
        for part in (parted[:, :half], parted[:, half:]):
            own = both.take(part.T, axis=0)  # rows first: the least and the largest are then taken over long runs
            lo, hi = own.min(0), own.max(0)
            costs.append(np_log_access_cost(lo[:, :d], hi[:, :d], lo[:, d:], hi[:, d:]).sum(1))
        cost = np.logaddexp(*costs)
        better = (low[:, axis] < high[:, axis]) & (cost < least)
        found[better], least[better] = axis, cost[better]
    return found


def best(mu: np.ndarray, sigma: np.ndarray, ids: np.ndarray, rule: str = "access_cost", sigma_cut: float = 0.05) -> int:
    """The axis to split on: 0..d-1 for means, d..2d-1 for spreads."""
    return int(_axes(np.hstack([mu, sigma]), ids, np.arange(len(ids))[None], rule, sigma_cut)[0])


def leaves(mu: np.ndarray, sigma: np.ndarray, ids: np.ndarray, capacity: int, rule: str = "access_cost") -> list[np.ndarray]:
    """Positions by leaf in split order, the lower half first, halving while a leaf holds more than 2 * capacity rows.

    Nodes of a level have two sizes at most; those of one size are split together.
    """
    both, nodes = np.hstack([mu, sigma]), [np.arange(len(ids))]
    while True:
        sizes = np.array([len(x) for x in nodes])
        large = np.flatnonzero(sizes > 2 * capacity)
        if not len(large):
            return nodes
        parts: list[tuple[np.ndarray, ...]] = [(x,) for x in nodes]
        for size in np.unique(sizes[large]):
            same, step = np.flatnonzero(sizes == size), max(1, STEP // (int(size) * both.shape[1]))
            for i in range(0, len(same), step):
                some = np.stack([nodes[j] for j in same[i : i + step]])
                values = both[some, _axes(both, ids, some, rule)[:, None]]
                some = np.take_along_axis(some, _low_first(values, ids[some]), 1)
                for j, x in zip(same[i : i + step], some, strict=True):
                    parts[j] = x[: size // 2], x[size // 2 :]
        nodes = [x for part in parts for x in part]
