import random

import numpy as np
import pytest
from brute import min_changes as brute

from conform import kernels as k
from conform import repair
from conform.model import Limits
from conform.queries.methods import F1, WORKED


def cases(n, seed, size=8):
    r = random.Random(seed)
    for _ in range(n):
        m = r.randint(1, size)
        t = sorted(r.sample(range(40), m))
        x = [r.randint(0, 12) for _ in range(m)]
        lim = Limits(r.choice([None, 0, 2]), r.choice([None, 9, 12]), r.choice([None, 0, -1, -3]), r.choice([None, 0, 1, 2]), r.choice([1, 1, 3]))
        yield np.array(t), np.array(x), lim


def test_kernels_equal_exhaustive_search():
    for t, x, lim in cases(300, 1):
        want = brute(t.tolist(), x.tolist(), lim)
        for name in k.ENDS:
            assert k.min_changes(t, x, lim, name)[1] == want, (name, t, x, lim)


def test_border_costs_equal_exhaustive_search():
    for t, x, lim in cases(200, 2, 7):
        n = len(t)
        _, cost, first, last, both = k.border_costs(t, x, lim)
        tl, xl = t.tolist(), x.tolist()
        assert (cost, first, last, both) == (brute(tl, xl, lim), brute(tl, xl, lim, (0,)), brute(tl, xl, lim, (n - 1,)), brute(tl, xl, lim, (0, n - 1)))


def test_worked_example():
    t, x = np.arange(12, 23), np.array(F1) * 2
    assert k.min_changes(t, x, WORKED) == (1, 3)
    assert k.prefix_costs(t, x, WORKED)[:7] == [0, 0, 1, 1, None, 2, 2]
    assert k.suffix_costs(t, x, WORKED)[6] == 1


def test_split_and_witness_agree_with_total():
    for t, x, lim in cases(100, 3):
        total = k.min_changes(t, x, lim)[1]
        left, right = k.prefix_costs(t, x, lim), k.suffix_costs(t, x, lim)
        both = [a + b for a, b in zip(left, right) if a is not None]
        assert (min(both) if both else len(t)) == total
        keep = k.witness(t, x, lim)
        assert len(t) - keep.sum() == total
        assert k.quiet(t[keep], x[keep], lim)


def test_symmetries():
    for t, x, lim in cases(60, 4):
        cost = k.min_changes(t, x, lim)[1]
        assert k.min_changes(*k._turned(t, x, lim))[1] == cost
        loose = Limits(None, None, lim.s_min, lim.s_max, lim.scale)
        assert k.min_changes(t, x, loose)[1] <= cost
        cut = len(t) // 2
        if cut:
            assert k.min_changes(t[:cut], x[:cut], lim)[1] + k.min_changes(t[cut:], x[cut:], lim)[1] <= cost


def test_wide_numbers_do_not_wrap():
    lim = Limits(None, None, -(10**12), 10**12, 10**9)
    t, x = np.array([0, 10**9, 2 * 10**9]), np.array([0, 10**15, 3])
    assert k.min_changes(t, x, lim)[1] == brute(t.tolist(), x.tolist(), lim)


def test_repair_is_least_and_conforms():
    for t, x, lim in cases(120, 5, 6):
        new, far = repair.repaired(t, x, lim)
        s = lim.scale
        for i in range(len(t)):
            assert (lim.x_min is None or new[i] >= lim.x_min * s) and (lim.x_max is None or new[i] <= lim.x_max * s)
            if i:
                dt = int(t[i] - t[i - 1])
                assert (lim.s_min is None or new[i] - new[i - 1] >= lim.s_min * dt) and (lim.s_max is None or new[i] - new[i - 1] <= lim.s_max * dt)
        low, high = -15 * s, 30 * s
        best = {v: abs(v - int(x[0]) * s) for v in range(low, high + 1) if (lim.x_min is None or v >= lim.x_min * s) and (lim.x_max is None or v <= lim.x_max * s)}
        for i in range(1, len(t)):
            dt = int(t[i] - t[i - 1])
            best = {v: abs(v - int(x[i]) * s) + min((c for u, c in best.items() if (lim.s_min is None or v - u >= lim.s_min * dt) and (lim.s_max is None or v - u <= lim.s_max * dt)), default=10**9)
                    for v in range(low, high + 1) if (lim.x_min is None or v >= lim.x_min * s) and (lim.x_max is None or v <= lim.x_max * s)}
        assert far == min(best.values())
        assert k.min_changes(t, x, lim)[1] <= sum(p != q * s for p, q in zip(new, x.tolist()))


def test_dense_program_agrees():
    for t, x, _ in cases(12, 6, 6):
        lim = Limits(0, 12, -1, 2)
        assert abs(repair.dense_program(t, x, lim) - repair.repaired(t, x, lim)[1]) < 1e-6


def test_inconsistent_limits_are_refused():
    for lim in (Limits(3, 1), Limits(0, 1, 1, 2), Limits(0, 1, -2, -1)):
        with pytest.raises(ValueError):
            lim.checked()
