"""The analytic model against its published and recomputed figures."""

import math

import pytest

from spacejoin.plans import costmodel as M


def test_hits_sum_to_one_and_agree():
    for eps in (1e-4, 1e-2, 1e-1):
        for level in range(M.deepest_level(eps)):
            assert sum(M.p_hits(q, level, eps, 10) for q in range(11)) == pytest.approx(1)
            assert M.p_tail(0, level, eps, 10) == pytest.approx(M.p_hit(level, eps, 10))


def test_level_probabilities():
    shares = M.level_probabilities(1e-2, 10)
    assert shares == pytest.approx([0.0965, 0.168, 0.255, 0.287, 0.170, 0.0233, 4.0e-5], abs=6e-4)
    want = [0.0010, 0.0020, 0.0040, 0.0079, 0.0157, 0.0307, 0.0587, 0.1077, 0.1805, 0.2520, 0.2386, 0.0961, 0.0052, 0.0]
    assert M.level_probabilities(1e-4, 10) == pytest.approx(want, abs=6e-5)
    assert sum(shares) == pytest.approx(1)


@pytest.mark.parametrize(
    "msl,eps,k,f,gain,memory",
    [
        (2, 1e-4, 1, 1.0070, 2.20e3, 4.5e-7),
        (2, 1e-4, 2, 1.0070, 7.74e6, 1.3e-10),
        (2, 1e-4, 3, 1.0070, 1.33e8, 7.5e-12),
        (2, 1e-3, 1, 1.070, 206, 4.5e-5),
        (2, 1e-2, 2, 1.95, 399, 1.2e-4),
        (2, 1e-1, 3, 10.7, 2.24, 0.019),
        (0, 1e-4, 3, 1.0010, 511, 1.96e-6),
        (0, 1e-3, 3, 1.010, 506, 2.0e-5),
        (0, 1e-2, 3, 1.106, 450, 2.0e-4),
        (0, 1e-1, 5, 2.85, 96, 2.9e-3),
    ],
)
def test_model_points(msl, eps, k, f, gain, memory):
    m = M.model_point(eps, 10, k, msl)
    assert m.replication == pytest.approx(f, rel=0.01)
    assert m.improvement == pytest.approx(gain, rel=0.02)
    assert m.memory == pytest.approx(memory, rel=0.05)


def test_monotone_in_k_without_deep_splits():
    for eps in (1e-4, 1e-3, 1e-2):
        gains = [M.model_point(eps, 10, k, 0).improvement for k in range(6)]
        assert all(a <= b * (1 + 1e-9) for a, b in zip(gains, gains[1:], strict=False))


def test_published_headlines():
    assert 400 < M.model_point(1e-3, 10, 3, 0).improvement < 600
    assert M.model_point(1e-2, 10, 3, 0).replication < 1.11
    assert M.model_point(1e-2, 10, 3, 2).replication < 2.1
    assert M.model_point(1e-4, 10, 1, 2).memory == pytest.approx(1e-6, rel=0.9)


def test_poisson_tail():
    rate, exact, leading = M.p_tail_poisson(1, 0, 1e-3, 10)
    assert exact == pytest.approx(4.97e-5, rel=0.02) and leading == pytest.approx(5.01e-5, rel=0.01) and rate < 1
    assert M.p_tail(1, 0, 1e-3, 10) == pytest.approx(4.485e-5, rel=0.01)
    assert M.p_tail_poisson(1, 7, 1e-3, 10)[0] > 1


def test_pages():
    shares = M.level_probabilities(1e-4, 10)
    pages = [10_000 * s for s in shares]
    gain = {share: M.io_improvement(pages, pages, int(10_000 * share)) for share in (0.05, 0.1, 0.2, 0.5)}
    assert gain[0.5] == pytest.approx(2.0, abs=0.01) and gain[0.1] == pytest.approx(2.78, abs=0.05) and gain[0.05] >= 2.7
    assert M.io_rqj(100, 100, 10, 1.5)[1] > M.io_rqj(100, 100, 10, 1.5)[0]
    assert M.max_sortable(512) * 4 == 692_224
    assert M.merge_passes(90, 10) == 1 and M.merge_passes(10, 10) == 0


def test_small_formulas():
    assert M.eps_for_volume(1e-3, 50) == pytest.approx(0.871, abs=1e-3)
    assert M.expected_per_cell(1_312_173, 1e-3, 16) == pytest.approx(1.312e-42, rel=0.01)
    assert M.expected_pairs_uniform(10, 10, 0.05, 1) == pytest.approx(10)
    assert M.distance_computations([4.0, 8.0], None, 4) == 4 * 4 + 2 * 4 * 8 + 64 / 4
    assert M.memory_estimate([4.0, 8.0], [1.0], 4) == 4 + 2 + 1
    assert math.isclose(sum(M.expected_level_counts(100, 1e-2, 10)), 100)
