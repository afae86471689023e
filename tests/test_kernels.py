import itertools
import math
import random
from collections import Counter
from fractions import Fraction as Q

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from subsetsum import exact
from subsetsum.kernels import batch
from subsetsum.kernels.batch import BatchReservoir
from subsetsum.kernels.reservoir import ExpiringReservoir, PriorityReservoir, SignedReservoir, SimpleReservoir, StreamReservoir, drop_one, pivotal, seeded, threshold

POINTS = [("a", 1), ("b", 1), ("a", 2), ("c", 1), ("b", 1)]
REPEAT = [("c", 1), ("b", 1), ("a", 1), ("b", 1)]


def test_two_key_sample_of_three():
    dist = exact.enumerate_optimal({"a": 3, "b": 2, "c": 1}, 2)
    assert dist == {(("a", 3), ("b", 3)): Q(2, 3), (("a", 3), ("c", 3)): Q(1, 3)}
    mean, cov = exact.moments(dist)
    assert mean == {"a": 3, "b": 2, "c": 1} and exact.sum_var(dist) == 4 == exact.optimal_sum_var({"a": 3, "b": 2, "c": 1}, 2)
    assert cov["a", "b"] == 0 and cov["b", "c"] == -2
    assert exact.sum_var({(("a", Q(5)), ("c", Q(1))): Q(3, 5), (("b", Q(5)), ("c", Q(1))): Q(2, 5)}) == 12


def test_one_key_sample():
    dist = exact.enumerate_optimal({"a": 3, "b": 2, "c": 1}, 1)
    assert dist == {(("a", 6),): Q(1, 2), (("b", 6),): Q(1, 3), (("c", 6),): Q(1, 6)}
    _, cov = exact.moments(dist)
    assert exact.sum_var(dist) == 22 and (cov["a", "b"], cov["b", "c"], cov["a", "c"]) == (-6, -2, -3)


def test_stream_against_aggregated():
    assert exact.enumerate_optimal({"a": 1, "b": 2, "c": 1}, 2) == {(("a", 2), ("b", 2)): Q(1, 2), (("b", 2), ("c", 2)): Q(1, 2)}
    dist = exact.enumerate_stream(REPEAT, 2)
    assert {tuple(f"{k}{float(v):g}" for k, v in o): p for o, p in dist.items()} == {
        ("a1.5", "b2.5"): Q(1, 3), ("b2.5", "c1.5"): Q(1, 3), ("a2", "c2"): Q(1, 6), ("a2", "b2"): Q(1, 12), ("b2", "c2"): Q(1, 12),
    }
    mean, cov = exact.moments(dist)
    assert exact.sum_var(dist) == Q(7, 3) and mean == {"a": 1, "b": 2, "c": 1}
    assert (cov["a", "b"], cov["b", "c"], cov["a", "c"]) == (Q(-5, 12), Q(-5, 12), Q(-1, 3))
    assert exact.sum_var(exact.enumerate_stream(POINTS, 2)) == 4 and exact.sum_var(exact.enumerate_stream(POINTS, 1)) == 22


def test_no_prefix_is_best_for_all_continuations():
    first = {(("q", Q(2)), ("r", Q(1))): Q(1, 2), (("p", Q(2)), ("r", Q(1))): Q(1, 2)}
    even = exact.enumerate_stream([("p", 1), ("q", 1), ("r", 1)], 2)
    got = [[exact.sum_var(exact.enumerate_stream([(key, 1)], 2, start)) for key in "pqrx"] for start in (first, even)]
    assert got == [[3, 3, 2, 4], [Q(7, 3), Q(7, 3), Q(7, 3), 4]]


@pytest.mark.parametrize(("m", "want"), [(1, Q(7, 3)), (3, Q(101, 30)), (6, Q(1207, 280))])
def test_repeats_of_one_key(m, want):
    assert exact.sum_var(exact.enumerate_stream([("p", 1), ("q", 1), ("r", 1)] + [("q", 1)] * m, 2)) == want


def test_drop_one_covariance_is_negative():
    for ps in itertools.product([Q(1, 4), Q(1, 2), Q(3, 4), Q(1)], repeat=3):
        if sum(ps) == 2:
            assert exact.drop_one_covariance(Q(2), Q(3), ps[0], ps[1]) <= 0


@settings(max_examples=200, deadline=None)
@given(st.lists(st.tuples(st.integers(0, 12), st.floats(0.01, 1e6)), max_size=120), st.integers(1, 8), st.integers(0, 99))
def test_invariants(points, k, seed):
    s = StreamReservoir(k, random.Random(seed))
    tau = 0.0
    for key, w in points:
        s.add(key, w)
        assert s.tau >= tau * (1 - 1e-12)
        tau = s.tau
    total = sum(w for _, w in points)
    n = len({key for key, _ in points})
    assert len(s) == min(k, n)
    assert abs(sum(a for _, a, _ in s.items()) - total) <= 1e-9 * max(1, total)
    assert all(a >= s.tau * (1 - 1e-9) for _, a, _ in s.items())
    if n <= k:
        want = Counter()
        for key, w in points:
            want[key] += w
        assert {key: pytest.approx(a) for key, a, _ in s.items()} == dict(want)


class Fixed(random.Random):
    def __init__(self, values):
        self.values = iter(values)

    def random(self):
        return next(self.values)


def test_both_kernels_have_the_exact_distribution():
    want = exact.enumerate_stream(REPEAT, 2)
    for kind in (SimpleReservoir, StreamReservoir):
        got = Counter()
        n = 60
        for i, j in itertools.product(range(n), repeat=2):
            s = kind(2, Fixed([(i + 0.5) / n, (j + 0.5) / n]))
            for key, w in REPEAT:
                s.add(key, w)
            got[tuple(sorted((key, round(a, 9)) for key, a, _ in s.items()))] += Q(1, n * n)
        assert {tuple((k, float(v)) for k, v in o): float(p) for o, p in want.items()} == {o: pytest.approx(float(p), abs=0.02) for o, p in got.items()}


def test_threshold_and_drop():
    assert threshold([3, 2, 1], 2) == 3 and threshold([3, 2, 1], 1) == 6 and threshold([3, 2], 2) == 0
    assert [drop_one("abc", [3, 2, 1], r)[0] for r in (0.0, 0.3, 0.34, 0.99)] == [1, 1, 2, 2]
    rng = random.Random(1)
    for _ in range(300):
        w = [rng.random() ** -1.5 for _ in range(30)]
        k = rng.randint(1, 29)
        assert sum(min(1, x / threshold(w, k)) for x in w) == pytest.approx(k)


def test_secondary_weights_are_unbiased_and_proportional():
    total = Counter()
    for run in range(4000):
        s = StreamReservoir(2, seeded(7, run), secondary=2)
        for key, w in POINTS:
            s.add(key, w, [3 * w, 1])
        for key, a, _ in s.items():
            three, count = s.secondary(key, a)
            assert three == pytest.approx(3 * a)
            total[key] += count / 4000
    assert total == {"a": pytest.approx(2, abs=0.15), "b": pytest.approx(2, abs=0.15), "c": pytest.approx(1, abs=0.15)}


def test_signed_and_expiring():
    s = SignedReservoir(2, random.Random(0))
    for key, w in [("a", 5), ("b", 2), ("a", -5), ("c", -1)]:
        s.add(key, w)
    assert dict((key, w) for key, w, _ in s.items()) == {"b": 2, "c": -1}
    mean = Counter()
    for run in range(6000):
        s = SignedReservoir(2, seeded("signed", run))
        for key, w in [("a", 3), ("b", -2), ("c", 1)]:
            s.add(key, w)
        for key, w, _ in s.items():
            mean[key] += w / 6000
    assert mean == {"a": pytest.approx(3, abs=0.1), "b": pytest.approx(-2, abs=0.1), "c": pytest.approx(1, abs=0.1)}
    x = ExpiringReservoir(3, random.Random(0), timeout=10)
    out = [r for t, key in enumerate("abcdabaccdeeef" * 10) for r in x.add(key, 1.0, t * 3)]
    assert sum(a for _, a, _ in out) + sum(a for _, a, _ in x.inner.items()) == pytest.approx(140)


def test_net_weights_of_held_keys_do_not_look_at_all_keys(monkeypatch):
    from subsetsum.kernels import reservoir

    looked = 0

    def smallest(*args, **options):
        nonlocal looked
        looked += len(args) == 1
        return min(*args, **options)

    monkeypatch.setattr(reservoir, "min", smallest, raising=False)
    s, want = SignedReservoir(1000, random.Random(0)), Counter()
    for i in range(20_000):
        s.add(i * 7 % 1000, i % 13 - 4.0)
        want[i * 7 % 1000] += i % 13 - 4
    assert looked == 0 and {key: w for key, w, _ in s.items()} == {key: w for key, w in want.items() if w}
    # Once keys have left, only those that may be the smallest.
    s = SignedReservoir(200, random.Random(0))
    s.extend((i, 1000.0 + i) for i in range(150))
    s.extend((i, 1.0) for i in range(1000, 1100))
    before = looked
    s.extend((i % 150, 5.0) for i in range(10_000))
    assert s.small and looked - before < 1000 and s.edge == min(abs(w) for w in s.others.values())


def test_absorb_is_unbiased():
    mean = Counter()
    for run in range(4000):
        a, b = StreamReservoir(2, seeded(1, run)), StreamReservoir(2, seeded(2, run))
        a.extend(POINTS)
        b.extend([("c", 2), ("d", 1), ("a", 1)])
        a.absorb(b)
        assert len(a) == 2 and a.points == 8
        for key, w, _ in a.items():
            mean[key] += w / 4000
    assert mean == {"a": pytest.approx(4, abs=0.2), "b": pytest.approx(2, abs=0.2), "c": pytest.approx(3, abs=0.2), "d": pytest.approx(1, abs=0.2)}


def test_pivotal_size_and_probabilities():
    weights = [5, 4, 1, 1, 2, 3, 0.5]
    tau = threshold(weights, 3)
    hits = Counter()
    for run in range(6000):
        kept = pivotal(weights, tau, seeded("pivot", run))
        assert len(kept) == 3 == len(set(kept))
        hits.update(kept)
    for i, w in enumerate(weights):
        assert hits[i] / 6000 == pytest.approx(min(1, w / tau), abs=0.03)


def test_extend_equals_adding_one_by_one():
    rng = random.Random(4)
    points = [(rng.randrange(60) if rng.random() < 0.7 else rng.randrange(5), rng.choice([1, 1, 1, 7, 40])) for _ in range(4000)]
    one, many = StreamReservoir(9, seeded("same")), StreamReservoir(9, seeded("same"))
    for key, w in points:
        one.add(key, w)
    for at in range(0, 4000, 333):
        many.extend(points[at : at + 333])
    assert sorted(one.items()) == sorted(many.items()) and one.points == many.points == 4000 and one.total == pytest.approx(many.total)


@settings(max_examples=100, deadline=None)
@given(st.lists(st.tuples(st.integers(0, 12), st.floats(0.01, 1e6)), max_size=120), st.integers(1, 8), st.integers(0, 99), st.integers(1, 50))
def test_batch_invariants(points, k, seed, step):
    b = BatchReservoir(k, np.random.default_rng(seed), 1)
    for at in range(0, len(points), step):
        ids, w = (np.array(c) for c in zip(*points[at : at + step]))
        b.extend(ids, w, 2 * w[None])
    total = sum(w for _, w in points)
    assert len(b) == min(k, len({key for key, _ in points}))
    assert sum(a for _, a, _ in b.items()) == pytest.approx(total) and b.more.sum() == pytest.approx(2 * total)
    assert all(a >= b.tau * (1 - 1e-9) for _, a, _ in b.items()) and np.allclose(b.more, 2 * b.weights)


def test_batches_have_the_exact_distribution():
    """One batch is an optimal sample; batches of one point are the stream method."""
    code = {"a": 0, "b": 1, "c": 2}
    n = 6000
    for size, want in ((4, exact.enumerate_optimal({"a": 1, "b": 2, "c": 1}, 2)), (1, exact.enumerate_stream(REPEAT, 2))):
        got = Counter()
        for run in range(n):
            b = BatchReservoir(2, np.random.default_rng([run, size]))
            for at in range(0, 4, size):
                part = REPEAT[at : at + size]
                b.extend(np.array([code[x] for x, _ in part]), np.array([float(w) for _, w in part]))
            got[tuple(("abc"[i], round(a, 9)) for i, a, _ in b.items())] += 1 / n
        assert {o: pytest.approx(p, abs=0.03) for o, p in got.items()} == {tuple((k, round(float(v), 9)) for k, v in o): float(p) for o, p in want.items()}


def test_batch_threshold_and_uniform_reservoir():
    rng = np.random.default_rng(0)
    for _ in range(200):
        w = rng.random(40) ** -1.5
        k = int(rng.integers(1, 40))
        assert np.minimum(1, w / batch.threshold(w, k)).sum() == pytest.approx(k)
    hits = np.zeros(30)
    for run in range(3000):
        b = BatchReservoir(6, np.random.default_rng(run))
        b.extend(np.arange(30), np.ones(30))
        assert len(b) == 6 and np.allclose(b.weights, 5)
        hits[b.ids] += 1 / 3000
    assert np.allclose(hits, 0.2, atol=0.04)


def test_priority_is_unbiased():
    mean = Counter()
    for run in range(6000):
        s = PriorityReservoir(2, seeded("priority", run))
        s.extend([("a", 5), ("b", 2), ("c", 1), ("d", 1)])
        assert len(s) == 2
        for key, w, _ in s.items():
            mean[key] += w / 6000
    assert mean == {"a": pytest.approx(5, rel=0.08), "b": pytest.approx(2, rel=0.08), "c": pytest.approx(1, rel=0.15), "d": pytest.approx(1, rel=0.15)}


def test_covariances_of_independent_summaries_add_up():
    one, two = exact.enumerate_stream(REPEAT, 2), exact.enumerate_optimal({"a": 3, "b": 2, "c": 1}, 2)
    merged = exact.independent(one, two)
    parts = [exact.moments(d) for d in (one, two, merged)]
    for a, b in itertools.product("abc", repeat=2):
        assert parts[2][1][a, b] == parts[0][1][a, b] + parts[1][1][a, b]
    assert parts[2][0] == {k: parts[0][0][k] + parts[1][0][k] for k in "abc"}
    assert exact.sum_var(merged) == exact.sum_var(one) + exact.sum_var(two)
    assert exact.subset_variance(merged, {"a", "b", "c"}) == 0 and exact.subset_variance(two, {"b"}) == 2


def test_totals_and_signs_survive_composition():
    """A stream sample of three keys reduced to two, and that to one: the total stays, no covariance is positive."""
    three = exact.enumerate_stream([("a", 1), ("b", 3), ("c", 1), ("a", 1), ("d", 2), ("e", 1)], 3)
    two = exact.then(three, lambda kept: exact.drop_outcomes(kept, 2))
    one = exact.then(two, lambda kept: exact.drop_outcomes(kept, 1))
    for dist in (three, two, one):
        assert {sum(w for _, w in o) for o in dist} == {9}
        mean, cov = exact.moments(dist)
        assert mean == {"a": 2, "b": 3, "c": 1, "d": 2, "e": 1}
        assert all(c <= 0 for (a, b), c in cov.items() if a != b)


def test_secondary_covariances_are_not_positive():
    """Secondary weights of one sign: ratios to the primary weight scale covariances, so none is positive; totals need not stay."""
    dist = exact.enumerate_stream(REPEAT, 2)
    ratio = {"a": Q(2), "b": Q(1, 3), "c": Q(5)}
    _, cov = exact.moments(dist)
    assert all(ratio[a] * ratio[b] * c <= 0 for (a, b), c in cov.items() if a != b)
    totals = {sum(ratio[k] * w for k, w in o) for o in dist}
    assert len(totals) > 1


def test_signed_reservoir_settles_most_points_without_looking_at_all_keys(monkeypatch):
    """The same law as going through all keys at each point, and few points that do so."""
    from subsetsum.kernels import reservoir

    steps = 0
    drop = reservoir.drop_one

    def counted(*given):
        nonlocal steps
        steps += 1
        return drop(*given)

    rng = random.Random(5)
    points = [(rng.randrange(300), rng.choice((1.0, 2.0, 3.0)) * (-1 if rng.random() < 0.3 else 1)) for _ in range(400)]
    truth: dict[int, float] = {}
    for key, w in points:
        truth[key] = truth.get(key, 0.0) + w
    watched = [sum(w for key, w in truth.items() if key % 3 == i) for i in range(3)]

    def through_all(k, draw):
        kept: dict[int, float] = {}
        for key, w in points:
            kept[key] = kept.get(key, 0.0) + w
            if not kept[key]:
                del kept[key]
            if len(kept) > k:
                keys = list(kept)
                gone, tau = drop(keys, [abs(x) for x in kept.values()], draw.random())
                del kept[keys[gone]]
                kept = {x: w if abs(w) >= tau else math.copysign(tau, w) for x, w in kept.items()}
        return kept

    runs, k = 1500, 20
    monkeypatch.setattr(reservoir, "drop_one", counted)
    sums = [[], []]
    for r in range(runs):
        held = reservoir.SignedReservoir(k, random.Random(r))
        held.extend(points)
        assert len(held) <= k
        sums[0].append([sum(w for key, w, _ in held.items() if key % 3 == i) for i in range(3)])
        old = through_all(k, random.Random(-r - 1))
        sums[1].append([sum(w for key, w in old.items() if key % 3 == i) for i in range(3)])
    assert steps < 0.5 * runs * len(points)
    for i in range(3):
        a, b = ([x[i] for x in s] for s in sums)
        mean = [sum(x) / runs for x in (a, b)]
        var = [sum((y - m) ** 2 for y in x) / runs for x, m in zip((a, b), mean)]
        assert abs(mean[0] - mean[1]) < 5 * math.sqrt(sum(var) / runs), (watched, mean)
        assert 0.7 < var[0] / var[1] < 1.4
