from fractions import Fraction as Q

import pytest

from subsetsum import exact
from subsetsum.operators.schemes import compose, optimal, pivotal, poisson, total


def test_composition(spark):
    ws = spark.createDataFrame([(i, float(1 + i % 9)) for i in range(90)], "k int, adjusted double")
    for s in (compose(optimal(10), optimal(30)), compose(optimal(10), pivotal(40)), optimal(10)):
        out = s.reduce(ws, ["k"])
        assert out.count() == 10 and total(out) == pytest.approx(total(ws))
    assert compose(optimal(5), poisson(30)).reduce(ws, ["k"]).count() == 5


def test_law_of_total_covariance():
    start = exact.enumerate_stream([("a", 1), ("b", 1), ("c", 1), ("d", 2)], 3)
    step = lambda kept: exact.drop_outcomes(kept, 2)
    for a in "abcd":
        for b in "abcd":
            after, before, inner = exact.conditional_parts(start, step, a, b)
            assert after == before + inner
            assert a == b or after <= 0
    mean, _ = exact.moments(exact.then(start, step))
    assert mean == {"a": 1, "b": 1, "c": 1, "d": 2} and sum(mean.values()) == Q(5)
