"""The stream reservoir on chunks of points: the law of ``StreamReservoir``, at a cost of the points that change it.

Many reservoirs over the same points share what a ``Chunk`` knows of them. A point of a new key up to the threshold moves the
threshold by its weight over the number of small keys, whatever comes of it, so the threshold between two events follows from
cumulative weights. Events are points of held keys, points above half the threshold, the point that brings the threshold to the
smallest large key, and candidates: a point of weight w is one with probability 1 - exp(-rate w), which is at least the
probability w / tau that it stays, and the rest is settled by a second draw.
"""

from __future__ import annotations

import heapq
import math
import random
from collections.abc import Hashable, Iterator

import numpy as np

from subsetsum.kernels.reservoir import StreamReservoir

#: Candidates are drawn for weights up to half the threshold: there 1 - exp(-RATE w / tau) is w / tau or more.
RATE = 2 * math.log(2)
#: Large keys at this many thresholds or more are left out of the events if they hold such a share of a chunk's points.
FAR, SHARE = 1.5, 0.05
#: From this share of events on points are taken in one by one for a while.
DENSE, PLAIN = 0.12, 16_384


class Chunk:
    """Points in order, with the places of each key and cumulative weights; points of weight 0 or less are left out.

    ``more`` has a row for each further weight."""

    def __init__(self, ids: np.ndarray, weights: np.ndarray, more: np.ndarray | None = None):
        self.seen = len(ids)
        good = weights > 0
        if not good.all():
            ids, weights, more = ids[good], weights[good], None if more is None else more[:, good]
        self.more = more
        n = self.n = len(ids)
        self.ids, self.weights = ids, weights
        self.most = float(weights.max()) if n else 0.0
        self.sums = np.cumsum(weights)
        self.total = float(self.sums[-1]) if n else 0.0
        self.order = np.argsort(ids, kind="stable")
        sorted_ids = ids[self.order]
        fresh = np.concatenate([[True], np.diff(sorted_ids) != 0])[:n]
        self.starts = np.append(np.flatnonzero(fresh), n)
        #: Distinct keys; the places of the i-th are order[starts[i]:starts[i + 1]], and ``ranked`` grows over all of ``order``.
        self.keys = sorted_ids[self.starts[:-1]]
        self.ranked = (np.cumsum(fresh) - 1) * n + self.order
        self.after = np.full(n, n, np.int64)
        same = np.flatnonzero(~fresh)
        self.after[self.order[same - 1]] = self.order[same]

    def spans(self, keys: np.ndarray, at: int) -> tuple[np.ndarray, np.ndarray]:
        """For each key from and to which of ``order`` its places from ``at`` on are."""
        i = np.searchsorted(self.keys, keys)
        known = i < len(self.keys)
        known[known] = self.keys[i[known]] == keys[known]
        lo, hi = np.zeros(len(keys), np.int64), np.zeros(len(keys), np.int64)
        lo[known], hi[known] = np.searchsorted(self.ranked, i[known] * self.n + at), self.starts[i[known] + 1]
        return lo, hi


class SkipReservoir(StreamReservoir):
    def __init__(self, k: int, rng: random.Random, secondary: int = 0):
        super().__init__(k, rng, secondary)
        self.events = 0

    def take(self, chunk: Chunk) -> None:
        """All points of the chunk, one after the other."""
        self._points(chunk)
        self.points += chunk.seen - chunk.n  # those without weight

    def _plain(self, chunk: Chunk, at: int, stop: int) -> None:
        """Point by point."""
        if self.ratios is None:
            self.extend(zip(chunk.ids[at:stop].tolist(), chunk.weights[at:stop].tolist()))
        else:
            for key, w, more in zip(chunk.ids[at:stop].tolist(), chunk.weights[at:stop].tolist(), chunk.more[:, at:stop].T.tolist()):
                self.add(key, w, more)

    def _mix(self, key: Hashable, had: float, weight: float, more: list[float]) -> None:
        """A held key of weight ``had`` grows: its ratios move to those of the sums."""
        self.ratios[key] = [(r * had + h) / (had + weight) for r, h in zip(self.ratios[key], more)]

    def _points(self, chunk: Chunk) -> None:
        n, at, plain = chunk.n, 0, False
        while at < n:
            if not self.small or len(self) < self.k:
                # Some at a time until the closed form holds.
                stop = min(n, at + 1024)
                self._plain(chunk, at, stop)
                at, plain = stop, False
            else:
                begun, at = at, self._skip(chunk, at, plain)
                plain = at == begun
                if self.events > DENSE * (at - begun + 512):
                    # So many events are cheaper point by point.
                    stop = min(n, at + PLAIN)
                    self._plain(chunk, at, stop)
                    at, plain = stop, False

    def _far(self, chunk: Chunk, lo: np.ndarray, hi: np.ndarray, at: int, plain: bool) -> np.ndarray:
        """Which of the large keys, of given spans from ``at`` on, are far above the threshold and left out of the events."""
        far = np.fromiter(self.large.values(), np.float64, len(self.large)) > FAR * self.tau
        far &= lo < hi
        many = int((hi - lo)[far].sum())
        if plain or many < SHARE * (chunk.n - at) or many < 256:
            far[:] = False
        return far

    def _skip(self, chunk: Chunk, at: int, plain: bool) -> int:
        """From ``at`` on, as far as what is known of the chunk at ``at`` goes; returns the first place that is not taken in."""
        n, ids, weights, after = chunk.n, chunk.ids.item, chunk.weights.item, chunk.after.item
        large, place, small, k, draw, ratios = self.large, self.place, self.small, self.k, self.rng.random, self.ratios
        held = np.fromiter((*large, *small), np.int64, len(large) + len(small))
        lo, hi = chunk.spans(held, at)
        off = np.zeros(len(held), bool)
        off[: len(large)] = self._far(chunk, lo[: len(large)], hi[: len(large)], at, plain)
        far = dict(zip(held[off].tolist(), zip(lo[off].tolist(), hi[off].tolist())))
        sums = chunk.sums
        if far:
            # Cumulative weights without them.
            counted = chunk.weights.copy()
            counted[chunk.order[np.concatenate([np.arange(*span) for span in far.values()])]] = 0.0
            sums = np.cumsum(counted)
        reach = min((large[key] for key in far), default=math.inf)
        find = sums.searchsorted
        hits = chunk.order[lo[(lo < hi) & ~off]].tolist()
        heapq.heapify(hits)
        heavy: list[int] = []
        if chunk.most > self.tau / 2:
            heavy = (np.flatnonzero(chunk.weights[at:] > self.tau / 2)[::-1] + at).tolist()
        stale, begun, self.events = 0, at, 0
        # The mass of all points that count and came before ``at``, and where the next candidate lies.
        base = float(sums[at - 1]) if at else 0.0
        low = self._smallest()
        low = math.inf if low is None else low
        rate = RATE / self.tau
        candidate = int(find(base - math.log(1.0 - draw()) / rate, "left"))
        while at < n:
            event = max(candidate, at) if candidate < n else n
            while hits and (hits[0] < at or ((key := ids(hits[0])) not in large and key not in place)):
                # Taken in already, or of a key that has left.
                heapq.heappop(hits)
            if hits and hits[0] < event:
                event = hits[0]
            while heavy and heavy[-1] < at:
                heavy.pop()
            if heavy and heavy[-1] < event:
                event = heavy[-1]
            self.events += 1
            s = len(small)
            room = base + (low - self.tau) * s
            if event == n:
                cross = int(find(room, "right")) if sums[n - 1] > room else n
            else:
                cross = int(find(room, "right")) if sums[event] > room else n
            # Rounding must not lead back to a point that is taken in.
            cross = max(cross, at)
            if cross < event:
                event = cross
            # What lies before the event only moves the threshold.
            before = float(sums[event - 1]) if event else 0.0
            if event > at:
                self.tau += (before - base) / s
                base, at = before, event
            if event >= n:
                break
            key, w = ids(event), weights(event)
            if key in far:
                # Only where rounding brings a crossing or a candidate to a point that does not count.
                base = float(sums[event])
                at = event + 1
                if candidate <= event:
                    candidate = self._candidate(find, base, rate)
                continue
            if hits and hits[0] == event:
                heapq.heappop(hits)
                if ratios is not None:
                    self._mix(key, large.get(key, self.tau), w, chunk.more[:, event].tolist())
                if key in large:
                    large[key] += w
                else:
                    self._leave_small(key)
                    self._push(key, self.tau + w)
                    low = min(low, self.tau + w)
                if after(event) < n:
                    heapq.heappush(hits, after(event))
            elif event == cross or w > self.tau / 2 or (heavy and heavy[-1] == event):
                stale += w <= self.tau / 2 and event != cross
                if far and (s < 2 or max(self.tau + w / s, self.tau * s / (s - 1)) >= reach):
                    # The threshold may reach what a far key weighed at the beginning: their weights are brought up to date first.
                    break
                self._plain(chunk, event, event + 1)
                self.points -= 1
                self.total -= w
                if (key in large or key in place) and after(event) < n:
                    heapq.heappush(hits, after(event))
                now = self._smallest()
                low = math.inf if now is None else now
            else:
                up = self.tau + w / s
                # It is a candidate: what is left to draw is whether it stays.
                if draw() * -math.expm1(-rate * w) < w / up:
                    i = min(int(draw() * s), s - 1)
                    del place[small[i]]
                    if ratios is not None:
                        del ratios[small[i]]
                        ratios[key] = (chunk.more[:, event] / w).tolist()
                    small[i] = key
                    place[key] = i
                    if after(event) < n:
                        heapq.heappush(hits, after(event))
                self.tau = up
            base = float(sums[event])
            at = event + 1
            if candidate <= event:
                rate = RATE / self.tau
                candidate = self._candidate(find, base, rate)
            if not small or len(large) + len(small) < k or stale > 64 or self.events > 1024 and self.events > DENSE * (at - begun):
                break
        for key, (lo, hi) in far.items():
            stop = lo + int(chunk.order[lo:hi].searchsorted(at))
            if stop > lo and key in large:
                taken = chunk.order[lo:stop]
                grown = float(chunk.weights[taken].sum())
                if ratios is not None:
                    self._mix(key, large[key], grown, chunk.more[:, taken].sum(axis=1).tolist())
                large[key] += grown
        self.points += at - begun
        self.total += float(chunk.sums[at - 1]) - (float(chunk.sums[begun - 1]) if begun else 0.0) if at > begun else 0.0
        return at

    def _candidate(self, find, base: float, rate: float) -> int:
        return int(find(base - math.log(1.0 - self.rng.random()) / rate, "left"))


def chunks(ids: np.ndarray, weights: np.ndarray, size: int) -> Iterator[Chunk]:
    for start in range(0, len(ids), size):
        yield Chunk(ids[start : start + size], weights[start : start + size])
