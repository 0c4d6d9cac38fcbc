"""Ground truth by trying every set of kept points (up to about 9 points)."""

from itertools import combinations


def ok(p, q, lim):
    dx, dt = (q[1] - p[1]) * lim.scale, q[0] - p[0]
    return (lim.s_min is None or dx >= lim.s_min * dt) and (lim.s_max is None or dx <= lim.s_max * dt)


def min_changes(t, x, lim, must=()):
    pts = [(a, b) for a, b in zip(t, x)]
    good = [i for i, (_, v) in enumerate(pts) if (lim.x_min is None or v >= lim.x_min) and (lim.x_max is None or v <= lim.x_max)]
    if any(m not in good for m in must):
        return None
    for size in range(len(good), -1, -1):
        for keep in combinations(good, size):
            if all(m in keep for m in must) and all(ok(pts[i], pts[j], lim) for i, j in zip(keep, keep[1:])):
                return len(pts) - size
    return None
