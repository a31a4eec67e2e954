import math

import numpy as np
import pytest

from rankstream import schedule
from rankstream import sizing as S
from rankstream.buffers import Sketch
from rankstream.workloads import _T1, _T1_BK, _T2, LIMITS


def test_published_sizes():
    assert [(x.b, x.k) for e, d in _T1 for x in [S.solve(e, d, 1, "tabulated")]] == _T1_BK
    for e, row in _T2.items():
        assert [round(S.solve(e, 1e-4, p, "tabulated").elements / 1024, 2) for p in (1, 4, 16, 64)] == list(row[:4])
        assert round(S.grid_layout(e, 1e-4, "tabulated").elements / 1024, 2) == row[4]


@pytest.mark.parametrize("eps", [0.1, 0.05, 0.01, 0.005, 0.001])
@pytest.mark.parametrize("delta", [1e-3, 1e-4, 1e-5])
def test_guaranteed_layouts_satisfy_every_condition(eps, delta):
    x = S.solve(eps, delta)
    direct, step = S.leaves_closed(x.b, x.h)
    assert S.sampling_ok(direct, step, x.k, eps, delta, x.alpha - 1e-6)
    assert S.tree_ok(x.h, S.extra_height(direct, step), x.k, eps, x.alpha + 1e-6)
    assert S.presample_ok(x.h, x.k, eps)
    assert x.elements <= S.solve(eps, delta, 1, "tabulated").elements


@pytest.mark.parametrize("b", [3, 4, 5, 6])
@pytest.mark.parametrize("h", [2, 3, 4, 5])
def test_leaf_counts_equal_closed_form(b, h):
    assert S.leaf_counts("lowest", b, h) == S.leaves_closed(b, h)


def test_pairwise_eager_leaves():
    assert [S.leaf_counts("pairwise", b, b - 1)[0] >= 2 ** (b - 1) for b in (3, 4, 5)] == [True] * 3


def test_min_x_is_the_minimum():
    for top in range(1, 6):
        grid = min(S.effective_x(100, 40, 10, top, leaves) for leaves in range(2000))
        assert S.min_x(100, 40, 10, top) <= grid * (1 + 1e-9)
        assert S.min_x(100, 40, 10, top) >= min(100, 8 / 3 * 40) * 10 - 1e-6


def test_target_rank_uses_integers():
    assert math.ceil(0.07 * 100) == 8 and S.target_rank("0.07", 100) == 7 and S.target_rank(0.07, 100) == 7
    assert S.target_rank((1, 3), 3) == 1 and S.target_rank(1, 9) == 9


def test_tail_sizes():
    assert [S.tail_kl(p, e, 1e-4) for p, e in ((0.01, 0.005), (0.01, 0.009), (0.05, 0.01), (0.05, 0.04))] == [(9615, 97), (3512, 36), (9900, 495), (803, 41)]
    assert S.tail_failure(0.01, 0.001, *S.tail_closed_form(0.01, 0.001, 1e-4)) == pytest.approx(0.229, abs=1e-3)
    assert S.tail_failure(0.05, 0.04, *S.tail_kl(0.05, 0.04, 1e-4)) < 1e-4
    s, k = S.tail_binomial(0.05, 0.04, 1e-4)
    assert s < 803 and S.tail_failure(0.05, 0.04, s, k) <= 1e-4
    assert S.kl_divergence(0.3, 0.3) == 0 and S.likelihood_choice(9, 10, 0.2, 0.8) == 0.8


def test_modes_and_merge_height():
    assert S.choose_mode(None, 0.01, 1e-4) == "grid" and S.choose_mode(4, 0.01, 1e-4) == "direct"
    assert S.merge_height(64) == 1 and S.merge_height(2080) == 2
    assert [(x.b, x.h, x.k) for x in (S.parallel_solve(0.01, 1e-4, h_merge=m) for m in (0, 1, 2, 4))] == [(6, 7, 714), (6, 7, 773), (5, 8, 990), (5, 8, 1110)]


def test_memory_does_not_depend_on_length_but_known_length_does():
    curve = S.space_curve([10**3, 10**5, 10**7], 0.01, 1e-4)
    assert len({x["unknown_n"] for x in curve}) == 1
    assert curve[0]["known_n"] < curve[0]["unknown_n"] <= 2.1 * curve[-1]["known_n"]


def test_schedules():
    good = schedule.AllocationSchedule((0, 1, 4, 5, 34, 35, 335, 336, 337, 338), 600, 6)
    assert schedule.is_valid(good, 0.01, 1e-4)[0]
    assert all(good.memory_at(int(n)) <= e for n, e in LIMITS[:-1])
    late = schedule.AllocationSchedule((0, 1, 3000, 3001), 30, 4)
    ok, where = schedule.is_valid(late, 0.01, 1e-4)
    assert not ok and where
    made = schedule.fit([(2_000.0, 700), (20_000.0, 1_400), (math.inf, 2_000)], 0.05, 1e-4)
    assert made and schedule.is_valid(made, 0.05, 1e-4)[0] and all(made.memory_at(n) <= e for n, e in ((2000, 700), (20000, 1400)))
    assert schedule.fit([(1000.0, 60), (math.inf, 200)], 0.05, 1e-4) is None


def test_known_length_sizes_at_any_length():
    """Memory grows with the logarithm of N, near the published sizes, and trees keep within eps N."""
    from rankstream.workloads import _T1_KNOWN

    for (e, d), known in zip(_T1, _T1_KNOWN, strict=True):
        b, k, r, alpha = S.known_n_random(10**12, e, d)
        assert known <= b * k / 1024 <= 1.12 * known + 0.005 and r > 1
    sizes = [b * k for n in (10**6, 10**8, 10**9, 10**12) for b, k in [S.known_n_det(n, 0.1)]]
    assert sizes == sorted(sizes) and sizes[-1] < 5 * sizes[0]
    for n, e in ((10**9, 0.1), (10**9, 0.01), (3 * 10**8, 2e-4)):
        b, k = S.known_n_det(n, e)
        assert S.tree_term(b, -(-n // k)) <= e * n
    for policy in ("pairwise", "onelevel"):
        b, k = S.known_n_det(10**8, 0.05, policy)
        assert S.tree_term(b, -(-(10**8) // k), policy) <= 0.05 * 10**8


@pytest.mark.parametrize("policy", ["lowest", "pairwise", "onelevel"])
def test_closed_forms_bound_the_kernels_trees(policy, monkeypatch):
    monkeypatch.setattr(S, "tree_curve", lambda b, policy: np.zeros(0))
    for b in (4, 6):
        kernel = Sketch(b, 1, None, policy=policy)
        for leaves in range(1, 300):
            if S.tree_term(b, leaves, policy) == math.inf:
                break
            kernel.update(np.array([float(leaves * 7 % 101)]))
            assert S.tree_term(b, leaves, policy) >= kernel.certificate() - 1e-9
        assert leaves >= (b // 2) ** 2


def test_simulated_layouts_leave_room_for_merging():
    alone, merged = (S.solve(0.05, 1e-4, 1, "simulated", m) for m in (0, 4))
    assert merged.elements > alone.elements
    assert S.simulated_ok(merged.b, merged.k, merged.h, 0.05, 1e-4, h_merge=4) and not S.simulated_ok(alone.b, alone.k, alone.h, 0.05, 1e-4, h_merge=4)


def test_schedule_near_known_lengths():
    s = schedule.choose("near_known", 0.05, 1e-4)
    assert schedule.is_valid(s, 0.05, 1e-4)[0]
