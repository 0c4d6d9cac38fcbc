"""The repair of least total distance, by a convex piecewise-linear recurrence over two heaps; and a small dense program.

Values are first put into the value band (the distance for that is paid in any repair). Let f(v) be the least distance of
a prefix that ends at v: its falling part moves by s_min * dt and its rising part by s_max * dt from point to point, and
each point adds |v - x|, so both parts are heaps of break points with a lazy shift. Going back, a point keeps its value if
that is within the optimal interval and else takes the end farther from it, so that earlier points can stay.
"""

from __future__ import annotations

import heapq

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .functions.grouped import over_groups
from .model import Limits
from .single import _key_columns, arrays, types

INF = float("inf")


def repaired(t: np.ndarray, x: np.ndarray, lim: Limits) -> tuple[list[int], int]:
    """Repaired values and total distance, both times scale (whole numbers)."""
    n = len(t)
    own = [int(v) * lim.scale for v in x]
    low = -INF if lim.x_min is None else lim.x_min * lim.scale
    high = INF if lim.x_max is None else lim.x_max * lim.scale
    put = [min(max(v, low), high) for v in own]
    left: list = []  # falling break points, negated
    right: list = []
    dl = dr = 0
    spans, opt = [], []
    for i in range(n):
        if i:
            dt = int(t[i] - t[i - 1])
            lo = -INF if lim.s_min is None else lim.s_min * dt
            hi = INF if lim.s_max is None else lim.s_max * dt
            spans.append((lo, hi))
            if lo == -INF:
                left, dl = [], 0
            else:
                dl += lo
            if hi == INF:
                right, dr = [], 0
            else:
                dr += hi
        v = put[i]
        heapq.heappush(left, -(v - dl))
        heapq.heappush(right, -heapq.heappop(left) + dl - dr)
        heapq.heappush(right, v - dr)
        heapq.heappush(left, -(heapq.heappop(right) + dr - dl))
        opt.append((-left[0] + dl if left else -INF, right[0] + dr if right else INF))
    out = [0] * n

    def chosen(i: int, a, b):
        if a <= own[i] <= b:
            return own[i]
        if a == -INF or b == INF:
            return b if a == -INF else a
        return b if abs(b - own[i]) > abs(a - own[i]) else a

    for i in range(n - 1, -1, -1):
        a, b = opt[i]
        if i < n - 1:
            lo, hi = spans[i]
            c, d = out[i + 1] - hi, out[i + 1] - lo
            a, b = (max(a, c), min(b, d)) if max(a, c) <= min(b, d) else (c, c) if c > b else (d, d)
        out[i] = chosen(i, a, b)
    return out, sum(abs(p - q) for p, q in zip(out, own, strict=True))


def distance_cost(points: DataFrame, lim: Limits, keys: tuple[str, ...] = ("series_id",)) -> DataFrame:
    """keys, n, distance (in value units), changed: how many points the repair moves."""
    keys = list(keys)

    def made(t: pa.Table, at) -> pa.RecordBatch:
        out = []
        for i, j in zip(at[:-1].tolist(), at[1:].tolist(), strict=True):
            ts, xs, _ = arrays(t, i, j)
            new, far = repaired(ts, xs, lim)
            out.append((j - i, far / lim.scale, sum(p != q * lim.scale for p, q in zip(new, xs.tolist(), strict=True))))
        return pa.RecordBatch.from_arrays([*_key_columns(t, at, keys), pa.array([o[0] for o in out], pa.int64()),
            pa.array([o[1] for o in out], pa.float64()), pa.array([o[2] for o in out], pa.int64())],
                                          [*keys, "n", "distance", "changed"])

    return over_groups(points.where("x IS NOT NULL").select(*keys, "t", "x"), keys, ["t"], made,
        f"{types(points, keys)}, n long, distance double, changed long")


def dense_program(t: np.ndarray, x: np.ndarray, lim: Limits, max_points: int = 1000) -> float:
    """The same least distance by a dense simplex tableau; the baseline whose cost grows steeply. Refuses longer series."""
    n = len(t)
    if n > max_points:
        raise ValueError(f"more than {max_points} points")
    if n == 0:
        return 0.0
    x = np.asarray(x, float)
    base = np.full(n, float(min(max(0, lim.x_min if lim.x_min is not None else 0), lim.x_max if lim.x_max is not None else 0)))
    if lim.x_min is not None:
        base[:] = lim.x_min
    # change of each point from a constant start that obeys all limits: v = base + p - q; |v - x| = u, p, q, u >= 0
    rows, rhs = [], []
    eye = np.eye(n)

    def add(v: np.ndarray, u: np.ndarray, r: float) -> None:
        rows.append(np.concatenate([v, -v, u]))
        rhs.append(r)

    for i in range(n):
        if lim.x_max is not None:
            add(eye[i], np.zeros(n), lim.x_max - base[i])
        if lim.x_min is not None:
            add(-eye[i], np.zeros(n), base[i] - lim.x_min)
    for i in range(1, n):
        dt = float(t[i] - t[i - 1]) / lim.scale
        if lim.s_max is not None:
            add(eye[i] - eye[i - 1], np.zeros(n), lim.s_max * dt)
        if lim.s_min is not None:
            add(eye[i - 1] - eye[i], np.zeros(n), -lim.s_min * dt)
    # minimise sum |v - x| = sum (x - base) sign parts: u >= |v - x| with u = far - w, w >= 0 kept feasible by far
    far = np.abs(x - base).max() * 2 + (abs((lim.x_max or 0) - (lim.x_min or 0))) + 1
    for i in range(n):
        add(eye[i], eye[i], far + x[i] - base[i])
        add(-eye[i], eye[i], far - x[i] + base[i])
    a, b = np.array(rows), np.array(rhs)
    m, k = a.shape
    table = np.zeros((m + 1, k + m + 1))
    table[:m, :k], table[:m, k : k + m], table[:m, -1] = a, np.eye(m), b
    table[m, 2 * n : 3 * n] = -1.0  # maximise sum w
    basis = list(range(k, k + m))
    while True:
        j = int(np.argmax(table[m, :-1] < -1e-9))
        if table[m, j] >= -1e-9:
            break
        col = table[:m, j]
        ratio = np.where(col > 1e-9, table[:m, -1] / np.where(col > 1e-9, col, 1), np.inf)
        best = ratio.min()
        ties = np.flatnonzero(ratio <= best + 1e-12)
        i = int(min(ties, key=lambda r: basis[r]))
        table[i] /= table[i, j]
        others = np.arange(m + 1) != i
        table[others] -= np.outer(table[others, j], table[i])
        basis[i] = j
    return float(far * n - table[m, -1])
