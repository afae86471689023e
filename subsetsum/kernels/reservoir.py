"""Fixed-size variance-optimal reservoirs over weighted points whose keys may repeat.

All give unbiased adjusted weights whose sum is exactly the weight seen. ``StreamReservoir`` keeps keys whose weight is certain
in a heap and all others at one shared threshold, so a point costs O(log k) amortized and most cost O(1); ``SimpleReservoir`` recomputes
everything at each drop and is what the other is tested against. ``BatchReservoir`` (kernels.batch) goes above k for a batch and reduces once.
"""

from __future__ import annotations

import heapq
import random
import zlib
from collections.abc import Hashable, Iterable, Sequence


def seeded(*parts: object) -> random.Random:
    """Independent stream of random numbers for each combination of seed, run, node and level; the same on every retry."""
    text = "\x1f".join(map(str, parts)).encode()
    return random.Random(zlib.crc32(text) << 32 | zlib.crc32(text[::-1] + b"!"))


def threshold(weights: Iterable[float], k: int) -> float:
    """The tau with sum(min(1, w / tau)) = k; 0 if there are k weights or fewer."""
    ordered = sorted(w for w in weights if w > 0)
    if len(ordered) <= k:
        return 0.0
    rest = 0.0
    total = sum(ordered)
    for sure in range(k):
        # The ``sure`` largest are certain if what is left fits below the next one.
        tau = (total - rest) / (k - sure)
        if ordered[-1 - sure] <= tau:
            return tau
        rest += ordered[-1 - sure]
    return total - rest


def drop_one(keys: Sequence[Hashable], weights: Sequence[float], r: float) -> tuple[int, float]:
    """Of k + 1 keys: the index of the one that leaves for a uniform number ``r``, and the threshold of the k that stay."""
    tau = threshold(weights, len(keys) - 1)
    at, last = 0.0, -1
    for i, w in enumerate(weights):
        if w < tau:
            at += 1 - w / tau
            last = i
            if at > r:
                return i, tau
    if last >= 0:
        return last, tau
    # Equal weights at the threshold leave no mass to rounding: any of them may go.
    return min(int(r * len(keys)), len(keys) - 1), tau


class SimpleReservoir:
    """Adds a point, then drops one key if there are more than ``k``: O(k) each."""

    def __init__(self, k: int, rng: random.Random):
        if k < 1:
            raise ValueError("k must be 1 or more")
        self.k, self.rng, self.kept, self.tau = k, rng, {}, 0.0

    def add(self, key: Hashable, weight: float) -> None:
        if weight <= 0:
            return
        self.kept[key] = self.kept.get(key, 0.0) + weight
        if len(self.kept) > self.k:
            keys = list(self.kept)
            gone, self.tau = drop_one(keys, list(self.kept.values()), self.rng.random())
            del self.kept[keys[gone]]
            for key, w in self.kept.items():
                if w < self.tau:
                    self.kept[key] = self.tau

    def __len__(self) -> int:
        return len(self.kept)

    def extend(self, points: Iterable[tuple[Hashable, float]]) -> None:
        for key, weight in points:
            self.add(key, weight)

    def items(self) -> list[tuple[Hashable, float, bool]]:
        return [(key, w, w > self.tau) for key, w in self.kept.items()]


class StreamReservoir:
    """Large keys with their weights in a heap, small keys at the shared threshold ``tau``.

    With ``k`` keys held, s of them small, a new key of weight w up to ``tau`` solves the threshold equation in closed form: the
    threshold moves to tau + w / s, and the key itself leaves with probability 1 - w / (tau + w / s). Most points of a long stream end there, so
    ``extend`` settles them with two additions and one random number. Only where that threshold reaches the smallest large key, or the
    new key is above ``tau``, is the equation solved anew (``_settle``).

    Each key may carry further weights: only their ratios to the key's weight are kept. Dropping leaves the ratios of the others
    as they are, and a point moves its key's ratio to that of the sums, so small keys need no update when ``tau`` rises.
    """

    def __init__(self, k: int, rng: random.Random, secondary: int = 0):
        if k < 1:
            raise ValueError("k must be 1 or more")
        self.k, self.rng = k, rng
        self.tau = self.total = 0.0
        self.points = 0
        self.large: dict[Hashable, float] = {}
        self.heap: list[tuple[float, int, Hashable]] = []
        self.small: list[Hashable] = []
        self.place: dict[Hashable, int] = {}
        self.ratios: dict[Hashable, list[float]] | None = {} if secondary else None
        self.ticket = 0

    def __len__(self) -> int:
        return len(self.large) + len(self.small)

    def _push(self, key: Hashable, weight: float) -> None:
        self.large[key] = weight
        self.ticket += 1
        heapq.heappush(self.heap, (weight, self.ticket, key))

    def _smallest(self) -> float | None:
        """Smallest large weight; entries that grew or left since they were pushed are put right on the way."""
        while self.heap:
            weight, _, key = self.heap[0]
            now = self.large.get(key)
            if now == weight:
                return weight
            heapq.heappop(self.heap)
            if now is not None and now > weight:
                self.ticket += 1
                heapq.heappush(self.heap, (now, self.ticket, key))
        return None

    def _leave_small(self, key: Hashable) -> None:
        at = self.place.pop(key)
        last = self.small.pop()
        if last is not key and last != key:
            self.small[at] = last
            self.place[last] = at

    def _settle(self) -> None:
        """Go from k + 1 keys to k. The open keys are those below the threshold that they alone determine: their sum over their number less one.

        Large keys join them from the smallest on. Each open key loses 1 - weight / threshold; these add up to 1, and one number picks who leaves."""
        fallen: list[tuple[Hashable, float]] = []
        n, mass = len(self.small), self.tau * len(self.small)
        while (low := self._smallest()) is not None and (n < 2 or low * (n - 1) < mass):
            key = heapq.heappop(self.heap)[2]
            del self.large[key]
            fallen.append((key, low))
            n, mass = n + 1, mass + low
        tau = mass / (n - 1)
        at, gone = self.rng.random(), None
        for i in range(len(fallen) - 1, -1, -1):
            at -= 1 - fallen[i][1] / tau
            if at < 0:
                gone = fallen.pop(i)[0]
                break
        else:
            # What is left of the number points to a small key, all alike; with none, to the one that loses most.
            if self.small:
                share = len(self.small) * max(0.0, 1 - self.tau / tau)
                gone = self.small[min(int(at / share * len(self.small)) if share > 0 else 0, len(self.small) - 1)]
                self._leave_small(gone)
            else:
                gone = fallen.pop(0)[0]
        if self.ratios is not None:
            self.ratios.pop(gone, None)
        for key, _ in fallen:
            self.place[key] = len(self.small)
            self.small.append(key)
        self.tau = tau

    def add(self, key: Hashable, weight: float, secondary: Sequence[float] | None = None) -> None:
        if self.ratios is not None and weight > 0:
            had = self.large.get(key, self.tau if key in self.place else 0.0)
            before = self.ratios.get(key) or [0.0] * len(secondary)
            self.ratios[key] = [(r * had + h) / (had + weight) for r, h in zip(before, secondary)]
        self.extend(((key, weight),))
        if self.ratios is not None and key not in self.large and key not in self.place:
            self.ratios.pop(key, None)

    def extend(self, points: Iterable[tuple[Hashable, float]]) -> None:
        """Points one after the other; the same as adding each, at a fraction of the cost."""
        large, place, small, ratios = self.large, self.place, self.small, self.ratios
        draw, k, tau = self.rng.random, self.k, self.tau
        low = self._smallest()
        low = float("inf") if low is None else low
        seen, total = 0, 0.0
        for key, weight in points:
            seen += 1
            if weight <= 0:
                continue
            total += weight
            if key in large:
                large[key] += weight
                continue
            if key in place:
                self._leave_small(key)
                self._push(key, tau + weight)
                low = min(low, tau + weight)
                continue
            s = len(small)
            if s and weight <= tau and s + len(large) >= k:
                up = tau + weight / s
                if up > low:
                    # Large keys have grown since.
                    low = self._smallest() or float("inf")
                if up <= low:
                    at = draw() * up
                    tau = up
                    if at < weight:
                        # It stays, in the place of any small key.
                        i = min(int(at / weight * s), s - 1)
                        gone = small[i]
                        del place[gone]
                        if ratios is not None:
                            ratios.pop(gone, None)
                        small[i] = key
                        place[key] = i
                    continue
            self._push(key, weight)
            if len(small) + len(large) > k:
                self.tau = tau
                self._settle()
                tau = self.tau
            low = self._smallest()
            low = float("inf") if low is None else low
        self.tau = tau
        self.points += seen
        self.total += total

    def absorb(self, other: StreamReservoir) -> None:
        """Take in another summary, merging before reducing: keys they share first, then the others one by one."""
        rows = other.items()
        for shared in (True, False):
            for key, weight, _ in rows:
                if (key in self.large or key in self.place) is shared:
                    ratio = None if self.ratios is None else [x * weight for x in other.ratios[key]]
                    self.add(key, weight, ratio)
                    self.points -= 1
        self.points += other.points

    def items(self) -> list[tuple[Hashable, float, bool]]:
        """(key, adjusted weight, whether the weight is above the threshold)"""
        return [*((key, w, True) for key, w in self.large.items()), *((key, self.tau, False) for key in self.small)]

    def secondary(self, key: Hashable, adjusted: float) -> list[float]:
        return [] if self.ratios is None else [r * adjusted for r in self.ratios[key]]


class PriorityReservoir:
    """The k largest priorities weight / u of keys that each come once; the next priority is the threshold. Unbiased, but totals are not kept."""

    def __init__(self, k: int, rng: random.Random):
        self.k, self.rng, self.heap, self.tau, self.points = k, rng, [], 0.0, 0

    def __len__(self) -> int:
        return len(self.heap)

    def extend(self, points: Iterable[tuple[Hashable, float]]) -> None:
        for key, weight in points:
            self.points += 1
            if weight <= 0:
                continue
            entry = (weight / max(self.rng.random(), 2.0**-53), self.points, key, weight)
            if len(self.heap) < self.k:
                heapq.heappush(self.heap, entry)
            else:
                self.tau = max(self.tau, heapq.heappushpop(self.heap, entry)[0])

    def items(self) -> list[tuple[Hashable, float, bool]]:
        return [(key, max(w, self.tau), w > self.tau) for _, _, key, w in self.heap]


class SignedReservoir:
    """Net weights of either sign (heuristic): keys carry their net weight, drops go by its absolute value, survivors keep the sign.

    A point of the opposite sign may shrink a key below the threshold, so weights are kept one by one, but for those at the threshold:
    while no weight is below it, a new key of weight w up to tau moves it to tau + w / s as in ``StreamReservoir``, and the point costs O(1). Points of
    keys that are held cost O(1) too unless they change ``edge``; larger ones, and those that bring the threshold to a larger weight, take the step in full, which is O(k).
    """

    def __init__(self, k: int, rng: random.Random):
        self.k, self.rng, self.tau = k, rng, 0.0
        #: Keys at the threshold with their signs, the place of each, and net weights of all others, of which ``edge`` is the smallest size.
        self.small: list[Hashable] = []
        self.signs: list[float] = []
        self.place: dict[Hashable, int] = {}
        self.others: dict[Hashable, float] = {}
        self.edge = float("inf")

    def __len__(self) -> int:
        return len(self.small) + len(self.others)

    def add(self, key: Hashable, weight: float) -> None:
        self.extend(((key, weight),))

    def extend(self, points: Iterable[tuple[Hashable, float]]) -> None:
        small, signs, place, others, draw, k = self.small, self.signs, self.place, self.others, self.rng.random, self.k
        for key, weight in points:
            s = len(small)
            if not s and (key in others or len(others) < k):
                # Nothing is at the threshold and nothing leaves.
                if now := others.pop(key, 0.0) + weight:
                    others[key] = now
                continue
            if s and key not in place and key not in others and s + len(others) == k:
                size = weight if weight > 0 else -weight
                up = self.tau + size / s
                if size <= self.tau <= self.edge and up <= self.edge:
                    at = draw() * up
                    self.tau = up
                    if at < size:
                        i = min(int(at / size * s), s - 1)
                        del place[small[i]]
                        small[i], signs[i] = key, 1.0 if weight > 0 else -1.0
                        place[key] = i
                    continue
            self._step(key, weight)

    def _step(self, key: Hashable, weight: float) -> None:
        small, signs, place, others = self.small, self.signs, self.place, self.others
        at = place.pop(key, None)
        before = others.pop(key, 0.0)
        # Whether the smallest of the others may have left.
        stale = bool(before) and abs(before) <= self.edge
        if at is not None:
            before = signs[at] * self.tau
            last, sign = small.pop(), signs.pop()
            if at < len(small):
                small[at], signs[at] = last, sign
                place[last] = at
        now = before + weight
        if now:
            others[key] = now
        if len(small) + len(others) > self.k:
            kept = {**others, **{x: sign * self.tau for x, sign in zip(small, signs)}}
            keys = list(kept)
            gone, self.tau = drop_one(keys, [abs(w) for w in kept.values()], self.rng.random())
            del kept[keys[gone]]
            for table in (small, signs, place, others):
                table.clear()
            for x, w in kept.items():
                if abs(w) <= self.tau:
                    place[x] = len(small)
                    small.append(x)
                    signs.append(1.0 if w > 0 else -1.0)
                else:
                    others[x] = w
            stale = True
        if stale:
            self.edge = min(map(abs, others.values()), default=float("inf"))
        elif now:
            self.edge = min(self.edge, abs(now))

    def items(self) -> list[tuple[Hashable, float, bool]]:
        return [*((key, w, False) for key, w in self.others.items()), *((key, sign * self.tau, False) for key, sign in zip(self.small, self.signs))]


class ExpiringReservoir:
    """Keys that had no point for longer than ``timeout`` leave with their adjusted weight; what left and what stays add up to all weight."""

    def __init__(self, k: int, rng: random.Random, timeout: float):
        self.inner, self.timeout = StreamReservoir(k, rng), timeout
        self.seen: dict[Hashable, float] = {}
        self.now = float("-inf")

    def add(self, key: Hashable, weight: float, at: float) -> list[tuple[Hashable, float, float]]:
        """Takes a point in order of time; returns what expires at it, as (key, adjusted weight, time of its last point)."""
        out = self.expire(at)
        self.inner.add(key, weight)
        self.seen[key] = at
        if len(self.seen) > 2 * self.inner.k:
            self.seen = {x: t for x, t in self.seen.items() if x in self.inner.large or x in self.inner.place}
        return out

    def expire(self, at: float) -> list[tuple[Hashable, float, float]]:
        if at <= self.now:
            return []
        self.now = at
        inner, out = self.inner, []
        for key, adjusted, _ in inner.items():
            last = self.seen.get(key, at)
            if at - last > self.timeout:
                out.append((key, adjusted, last))
        for key, adjusted, _ in out:
            if key in inner.large:
                del inner.large[key]
            else:
                inner._leave_small(key)
            self.seen.pop(key, None)
            inner.total -= adjusted
        if out and not inner.small:
            inner.tau = inner.tau if inner.large else 0.0
        return out


def pivotal(weights: Sequence[float], tau: float, rng: random.Random) -> list[int]:
    """Indices kept when each has inclusion probability min(1, w / tau): pairs of open probabilities are settled one against the other.

    Fixed size (up to the one probability that stays open, settled by a last draw), no positive covariances.
    """
    kept = [i for i, w in enumerate(weights) if w >= tau]
    open_at, open_p = -1, 0.0
    for i, w in enumerate(weights):
        if w >= tau:
            continue
        p = w / tau
        if open_at < 0:
            open_at, open_p = i, p
            continue
        total = open_p + p
        if total < 1:
            if rng.random() * total < p:
                open_at = i
            open_p = total
        else:
            rest = total - 1
            # One of the two is kept for sure; the other stays open with what is left.
            first_kept = rng.random() * (2 - total) < 1 - p
            kept.append(open_at if first_kept else i)
            open_at, open_p = (i if first_kept else open_at), rest
            if rest <= 1e-12:
                open_at, open_p = -1, 0.0
    if open_at >= 0 and rng.random() < open_p:
        kept.append(open_at)
    return kept
