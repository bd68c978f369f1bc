from fractions import Fraction

import pytest

from heavyfreq.params import Params
from heavyfreq.plans.bounds import bounds, deterministic_entries, sampling_entries, uniform_sample


def test_thresholds():
    p = Params("0.001", "0.0001")
    assert (p.width, p.report_at(1_000_000), p.floor_at(1_000_000)) == (10_000, 900, 100)
    assert Params("0.01").error == Fraction(1, 1000)


def test_bad_values():
    for s, e, d in (("0.1", "0.1", None), ("0.1", "0.2", None), ("1", "0.1", None), ("0.1", "0", None), ("0.1", "0.01", "1")):
        with pytest.raises(ValueError):
            Params(s, e, d)
    with pytest.raises(ValueError):
        Params("0.1", "0.01").report_at(100, "0.01")


def test_published_bounds():
    p = Params("0.01", "0.001", "0.0001")
    assert p.sticky_t == 13_816
    assert [2 * p.sticky_t * 2**i for i in range(4)] == [27_632, 55_264, 110_528, 221_056]
    assert round(sampling_entries(p)) == 27_631 and round(deterministic_entries(p, 10_000_000)) == 9_210
    assert uniform_sample(Params("0.001", "0.0001", "0.3")) > 1e8
    assert dict(bounds(p, 10_000_000))["fixed triple counters"] == 120_000
