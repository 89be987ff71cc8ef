import math

import pytest

from walkpush.params import Guarantee, delta_prime, injection_rounds, sweep_bound


@pytest.mark.parametrize("n, m, each, walks, omega, power", [(350, 10764, 30, 32, 21401, 30), (3500, 118782, 33, 36, 289220, 40), (34999, 1198702, 34, 36, 3644262, 50), (4, 5, 1, 4, 78, None)])
def test_golden_values(n, m, each, walks, omega, power):
    q = Guarantee.of(n, m)
    assert m // n == each and q.walks_each == walks and q.omega == omega
    if power:
        assert q.power_rounds == power


def test_published_sizes():
    """Constants of the published graph sizes (a part for each executor: p = 1 leaves the rounding out)."""
    for n, m, walks, sweeps, batched, power, inject in ((1_600_000, 30_600_000, 19, 73, 50, 68, 37), (41_700_000, 1_500_000_000, 35, 86, 62, 82, 24)):
        q = Guarantee.of(n, m, p=1)
        assert q.walks_each == walks and sweep_bound(q) == sweeps and q.power_rounds == power and injection_rounds(q) == inject
        assert sweep_bound(q.scaled(200)) == batched


def test_fewer_edges_than_vertices_still_walks():
    assert Guarantee.of(305, 279).walks_each >= 1


def test_threshold_rules_agree_roughly():
    half = Guarantee.of(3500, 118782).for_top_k()
    a, b = delta_prime(half, 0.01, "printed"), delta_prime(half, 0.01, "smooth")
    assert a >= b and math.isclose(a, b, rel_tol=0.05)
    with pytest.raises(ValueError):
        delta_prime(half, 0.01, "other")
