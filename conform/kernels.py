"""Longest chains of points that may stay, on arrays of one series or segment.

Points in range i before j are compatible if the slope between them is within the speed limits. That is a partial order:
with a = x * scale - s_min * t and b = s_max * t - x * scale, i goes before j exactly if a_i <= a_j and b_i <= b_j. The
fewest changes are the points less the longest chain. Three kernels give the lengths of the longest chains ending at
each point: 'chain' (sorted by a, longest non-decreasing run of b by bisection), 'quadratic' (all earlier points of each
point) and 'horizon' (earlier points nearer than the time after which any two points in range are compatible, and the
running maximum of the older ones). All take times in order without repeats and values in range.
"""

from __future__ import annotations

from bisect import bisect_right

import numpy as np

from .model import SAFE, Limits


def in_range(x: np.ndarray, lim: Limits) -> np.ndarray:
    ok = np.ones(len(x), bool)
    if lim.x_min is not None:
        ok &= x >= lim.x_min
    if lim.x_max is not None:
        ok &= x <= lim.x_max
    return ok


def _wide(t: np.ndarray, x: np.ndarray, lim: Limits) -> tuple[np.ndarray, np.ndarray]:
    """Times from the first on and scaled values, as Python numbers where 64 bits could overflow."""
    if not len(t):
        return t, x
    t = t - t[0]
    reach = max(abs(int(x.min())), abs(int(x.max()))) * lim.scale + max(abs(lim.s_min or 0), abs(lim.s_max or 0)) * max(1, abs(int(t[-1])))
    if reach >= SAFE // 2:
        t, x = t.astype(object), x.astype(object)
    return t, x * lim.scale


def _turned(t: np.ndarray, x: np.ndarray, lim: Limits) -> tuple[np.ndarray, np.ndarray, Limits]:
    """The series read backwards, with the limits that then hold."""
    neg = lambda v: None if v is None else -v
    return -t[::-1], x[::-1], Limits(lim.x_min, lim.x_max, neg(lim.s_max), neg(lim.s_min), lim.scale)


def compatible(t: np.ndarray, x: np.ndarray, i, j, lim: Limits) -> np.ndarray:
    """t and x as from _wide; i before j."""
    dt, dx = t[j] - t[i], x[j] - x[i]
    ok = np.ones(np.shape(dx), bool)
    if lim.s_min is not None:
        ok &= (dx >= dt * lim.s_min).astype(bool)
    if lim.s_max is not None:
        ok &= (dx <= dt * lim.s_max).astype(bool)
    return ok


def _runs(keys: list, back: list | None = None) -> list[int]:
    """Length of the longest non-decreasing run that ends at each key."""
    tails, at, out = [], [], []
    for i, k in enumerate(keys):
        p = bisect_right(tails, k)
        if p == len(tails):
            tails.append(k)
            at.append(i)
        else:
            tails[p] = k
            at[p] = i
        if back is not None:
            back.append(at[p - 1] if p else -1)
        out.append(p + 1)
    return out


def _order(t: np.ndarray, x: np.ndarray, lim: Limits) -> tuple[np.ndarray, list]:
    """Points in the order of the chain kernel, and the key that may not fall along a chain."""
    n = np.arange(len(t))
    if lim.s_min is None and lim.s_max is None:
        return n, n.tolist()
    if lim.s_max is None:
        return n, (x - lim.s_min * t).tolist()
    if lim.s_min is None:
        return n, (lim.s_max * t - x).tolist()
    a, b = x - lim.s_min * t, lim.s_max * t - x
    order = np.array(sorted(range(len(t)), key=lambda i: (a[i], b[i])), np.int64) if a.dtype == object else np.lexsort((b, a))
    return order, b[order].tolist()


def _same_values(x: np.ndarray, back: list | None = None) -> np.ndarray:
    seen: dict = {}
    out = np.zeros(len(x), np.int64)
    for i, v in enumerate(x.tolist()):
        n, j = seen.get(v, (0, -1))
        seen[v] = (n + 1, i)
        out[i] = n + 1
        if back is not None:
            back.append(j)
    return out


def chain_ends(t: np.ndarray, x: np.ndarray, lim: Limits) -> np.ndarray:
    t, x = _wide(t, x, lim)
    if lim.s_min == 0 and lim.s_max == 0:
        return _same_values(x)
    order, keys = _order(t, x, lim)
    out = np.zeros(len(t), np.int64)
    out[order] = _runs(keys)
    return out


def quadratic_ends(t: np.ndarray, x: np.ndarray, lim: Limits) -> np.ndarray:
    t, x = _wide(t, x, lim)
    out = np.ones(len(t), np.int64)
    for m in range(1, len(t)):
        ok = compatible(t, x, slice(0, m), m, lim)
        if ok.any():
            out[m] += out[:m][ok].max()
    return out


def horizon(lim: Limits) -> int | None:
    """Time from which any two points in range are compatible; None if there is none."""
    if None in (lim.x_min, lim.x_max) or 0 in (lim.s_min, lim.s_max):
        return None
    reach = (lim.x_max - lim.x_min) * lim.scale
    return max([0, *(-(-reach // abs(s)) for s in (lim.s_min, lim.s_max) if s is not None)])


def horizon_ends(t: np.ndarray, x: np.ndarray, lim: Limits) -> np.ndarray:
    h = horizon(lim)
    if h is None:
        return quadratic_ends(t, x, lim)
    t, x = _wide(t, x, lim)
    first = np.searchsorted(t.astype(np.int64), t.astype(np.int64) - h, "right")
    out, old, done = np.ones(len(t), np.int64), 0, 0
    for m in range(len(t)):
        while done < first[m]:
            old = max(old, int(out[done]))
            done += 1
        best = old
        if done < m:
            ok = compatible(t, x, slice(done, m), m, lim)
            if ok.any():
                best = max(best, int(out[done:m][ok].max()))
        out[m] = 1 + best
    return out


ENDS = {"chain": chain_ends, "quadratic": quadratic_ends, "horizon": horizon_ends}


def starts(t: np.ndarray, x: np.ndarray, lim: Limits, kernel: str = "chain") -> np.ndarray:
    """Length of the longest chain that starts at each point."""
    return ENDS[kernel](*_turned(t, x, lim))[::-1]


def longest(t: np.ndarray, x: np.ndarray, lim: Limits, kernel: str = "chain") -> int:
    return int(ENDS[kernel](t, x, lim).max()) if len(t) else 0


def quiet(t: np.ndarray, x: np.ndarray, lim: Limits) -> bool:
    """No two neighbours violate the speed limits, so that all pairs obey them."""
    t, x = _wide(t, x, lim)
    return len(t) < 2 or bool(compatible(t, x, slice(0, len(t) - 1), slice(1, len(t)), lim).all())


def min_changes(t: np.ndarray, x: np.ndarray, lim: Limits, kernel: str = "chain") -> tuple[int, int]:
    """Points out of range and fewest changes; any values, times in order without repeats."""
    ok = in_range(x, lim)
    n_out = int(len(x) - ok.sum())
    t, x = t[ok], x[ok]
    if not len(t) or quiet(t, x, lim):
        return n_out, n_out
    return n_out, n_out + len(t) - longest(t, x, lim, kernel)


def _bad_pairs(t: np.ndarray, x: np.ndarray, there: np.ndarray, lim: Limits) -> np.ndarray:
    if len(t) < 2:
        return np.zeros(0, bool)
    tw, xw = _wide(t, x, lim)
    return ~compatible(tw, xw, slice(0, len(t) - 1), slice(1, len(t)), lim) & there[1:] & there[:-1]


def violating(t: np.ndarray, x: np.ndarray, there: np.ndarray, lim: Limits) -> np.ndarray:
    """Points in any violation; there: values that aren't null."""
    bad, pair = ~there | ~in_range(x, lim), _bad_pairs(t, x, there, lim)
    bad[1:] |= pair
    bad[:-1] |= pair
    return bad


def violations(t: np.ndarray, x: np.ndarray, there: np.ndarray, lim: Limits) -> tuple[int, int, int]:
    """Points out of range, pairs of neighbours that violate the speed limits, and points in any violation."""
    return int((~there | ~in_range(x, lim)).sum()), int(_bad_pairs(t, x, there, lim).sum()), int(violating(t, x, there, lim).sum())


def prefix_costs(t: np.ndarray, x: np.ndarray, lim: Limits, kernel: str = "chain") -> list[int | None]:
    """For each point in range the fewest changes of the series up to it with the point itself kept."""
    ok = in_range(x, lim)
    out: list[int | None] = [None] * len(t)
    for m, n in zip(np.flatnonzero(ok).tolist(), ENDS[kernel](t[ok], x[ok], lim).tolist(), strict=True):
        out[m] = m + 1 - n
    return out


def suffix_costs(t: np.ndarray, x: np.ndarray, lim: Limits, kernel: str = "chain") -> list[int | None]:
    return prefix_costs(*_turned(t, x, lim), kernel)[::-1]


def border_costs(t: np.ndarray, x: np.ndarray, lim: Limits) -> tuple[int, int, int | None, int | None, int | None]:
    """Points out of range; fewest changes; the same with the first, the last, and both kept (None: out of range)."""
    n, ok = len(t), in_range(x, lim)
    n_out = n - int(ok.sum())
    first, last = bool(ok[0]), bool(ok[-1])
    ti, xi = t[ok], x[ok]
    if n_out == n or quiet(ti, xi, lim):
        return n_out, n_out, n_out if first else None, n_out if last else None, n_out if first and last else None
    ends = chain_ends(ti, xi, lim)
    keep_last = n - int(ends[-1]) if last else None
    keep_first = n - int(starts(ti, xi, lim)[0]) if first else None
    both = None
    if first and last:
        tw, xw = _wide(ti, xi, lim)
        above = compatible(tw, xw, 0, slice(0, len(tw)), lim)
        if above[-1]:
            both = n - int(chain_ends(ti[above], xi[above], lim)[-1])
        if n == 1:
            both = 0
    return n_out, n - int(ends.max()), keep_first, keep_last, both


def witness(t: np.ndarray, x: np.ndarray, lim: Limits) -> np.ndarray:
    """Which points stay in one best solution."""
    ok = np.flatnonzero(in_range(x, lim))
    keep = np.zeros(len(t), bool)
    if not len(ok):
        return keep
    tw, xw = _wide(t[ok], x[ok], lim)
    back: list[int] = []
    if lim.s_min == 0 and lim.s_max == 0:
        size, order = _same_values(xw, back), np.arange(len(ok))
    else:
        order, keys = _order(tw, xw, lim)
        size = np.array(_runs(keys, back))
    i = int(np.flatnonzero(size == size.max())[-1])
    while i >= 0:
        keep[ok[order[i]]] = True
        i = back[i]
    return keep
