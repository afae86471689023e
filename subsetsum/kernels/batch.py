"""Batch addition: a reservoir that grows above k for a whole batch of points and is reduced once, in array operations."""

from __future__ import annotations

import numpy as np


def threshold(weights: np.ndarray, k: int) -> float:
    """The tau with sum(min(1, w / tau)) = k of positive weights; 0 if there are k or fewer."""
    if len(weights) <= k:
        return 0.0
    top = -np.partition(-weights, k - 1)[:k]
    top[::-1].sort()
    rest = weights.sum() - np.concatenate([[0.0], np.cumsum(top)[:-1]])
    tau = rest / (k - np.arange(k))
    # The first number of certain keys whose next weight is not above what is left for each.
    fits = top <= tau * (1 + 1e-12)
    return float(tau[fits.argmax()] if fits.any() else rest[-1])


def settle(chances: np.ndarray, rng: np.random.Generator) -> tuple[np.ndarray, int, float]:
    """Which of the items stay for sure, with these chances (below 1) and as many as they add up to, and the item whose chance is open in the end (-1 for none).

    Neighbours play against each other, round by round: of two open chances one becomes 0 or 1 and the other takes what is left, so each round halves what is open.
    Each pair keeps its sum and its means; sizes are fixed and no two items are positively correlated."""
    p = chances.astype(np.float64).copy()
    keep = np.zeros(len(p), bool)
    at = np.arange(len(p))
    while len(at) > 1:
        n = len(at) // 2 * 2
        a, b = at[:n:2], at[1:n:2]
        x, y = p[a], p[b]
        total = x + y
        draw = rng.random(len(a))
        low = total < 1
        # Below 1 one of them leaves and the other takes the sum; from 1 on one stays for sure and the other takes the rest.
        first = np.where(low, draw * total < x, draw * (2 - total) < 1 - y)
        winner, loser = np.where(first, a, b), np.where(first, b, a)
        sure = ~low
        keep[winner[sure]] = True
        still = np.where(low, winner, loser)
        left = np.where(low, total, total - 1)
        p[still] = left
        done = left >= 1 - 1e-12
        keep[still[done]] = True
        open_ = still[~done & (left > 1e-12)]
        at = np.concatenate([open_, at[n:]])
    return (keep, int(at[0]), float(p[at[0]])) if len(at) else (keep, -1, 0.0)


class BatchReservoir:
    """Keys are whole numbers. Holds sorted ``ids``, their ``weights`` and ``more`` (one row for each secondary weight)."""

    def __init__(self, k: int, rng: np.random.Generator, secondary: int = 0):
        if k < 1:
            raise ValueError("k must be 1 or more")
        self.k, self.rng = k, rng
        self.ids = np.zeros(0, np.int64)
        self.weights = np.zeros(0)
        self.more = np.zeros((secondary, 0))
        self.tau = 0.0

    def __len__(self) -> int:
        return len(self.ids)

    def extend(self, ids: np.ndarray, weights: np.ndarray, more: np.ndarray | None = None) -> None:
        """Add a batch up by key, merge it with what is held, and reduce once."""
        good = weights > 0
        if not good.all():
            ids, weights, more = ids[good], weights[good], None if more is None else more[:, good]
        both, place = np.unique(np.concatenate([self.ids, ids]), return_inverse=True)
        total = np.bincount(place, np.concatenate([self.weights, weights]), len(both))
        rows = np.stack([np.bincount(place, np.concatenate([old, new]), len(both)) for old, new in zip(self.more, more)]) if len(self.more) else np.zeros((0, len(both)))
        self.ids, self.weights, self.more = both, total, rows
        self.reduce()

    def reduce(self) -> None:
        tau = threshold(self.weights, self.k)
        if not tau:
            return
        small = np.flatnonzero(self.weights < tau)
        stays = np.ones(len(self.ids), bool)
        stays[small], last, chance = settle(self.weights[small] / tau, self.rng)
        # Chances add up to a whole number, so what is open in the end is 0 or 1 but for rounding.
        if last >= 0 and self.rng.random() < chance:
            stays[small[last]] = True
        lift = np.maximum(self.weights, tau) / self.weights
        self.ids, self.weights, self.more, self.tau = self.ids[stays], np.maximum(self.weights, tau)[stays], (self.more * lift)[:, stays], tau

    def items(self) -> list[tuple[int, float, bool]]:
        return [(int(i), float(w), bool(w > self.tau)) for i, w in zip(self.ids, self.weights)]
