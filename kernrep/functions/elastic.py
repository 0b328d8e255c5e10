"""Elastic measures by dynamic programming over anti-diagonals, for many pairs at once.

Every function takes two blocks of as many rows and returns one number a pair. A measure states its cell and its edges;
``_sweep`` walks the anti-diagonals, so Python's loop has 2m steps whatever the number of pairs.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from functools import lru_cache
from threading import get_ident

import numpy as np


@dataclass(frozen=True)
class Diagonal:
    """Cells (i, k - i) of anti-diagonal k for i from low to high."""

    k: int
    low: int
    high: int

    def x(self, a: np.ndarray, off: int) -> np.ndarray:
        """Rows i + off of a, as a view."""
        return a[self.low + off : self.high + off + 1]

    def y(self, b: np.ndarray, off: int) -> np.ndarray:
        """Rows k - i + off of what b holds from its last row to its first, as a view without gaps."""
        start = len(b) - 1 - (self.k - self.low + off)
        return b[start : start + self.high - self.low + 1]

    @property
    def gap(self) -> np.ndarray:
        """abs(i - j), a row a cell."""
        return np.abs(2 * np.arange(self.low, self.high + 1) - self.k)


#: (diagonal, corner, above, before, out, two scratch arrays of its size): writes the cells into out, which is none of the others.
Cell = Callable[[Diagonal, np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray], None]


def band(m: int, n: int, window: float | None) -> int:
    """Largest abs(i - j): a part of the length, rounded up."""
    return max(m, n) if window is None else max(int(np.ceil(window * max(m, n) - 1e-9)), abs(m - n))


def _sweep(pairs: int, m: int, n: int, cell: Cell, top: np.ndarray, side: np.ndarray, outside: float, width: int) -> np.ndarray:
    """Value at (m, n). top[j] and side[i] are row 0 and column 0 of all pairs; cell fills the rest.

    Points run along the first axis and pairs along the second, so that a diagonal's neighbours are views and no rows are copied.
    Three diagonals are held and overwritten in turn; of an older one only the rows beside the new cells can be read again.
    """
    if m == 0 or n == 0:
        return top[n] if m == 0 else side[m]
    prev2, prev, now = (np.full((m + 1, pairs), outside) for _ in range(3))
    work = np.empty((2, m, pairs))
    prev2[0], prev[0], prev[1] = side[0], top[1], side[1]
    for k in range(2, m + n + 1):
        # abs(i - j) = abs(2i - k) stays within the width
        low, high = max(1, k - n, -((width - k) // 2)), min(m, k - 1, (k + width) // 2)
        now[low - 1] = outside
        if high < m:
            now[high + 1] = outside
        if k <= n:
            now[0] = top[k]
        if k <= m:
            now[k] = side[k]
        if low <= high:
            cell(Diagonal(k, low, high), prev2[low - 1 : high], prev[low - 1 : high], prev[low : high + 1], now[low : high + 1], work[:, : high - low + 1])
        prev2, prev, now = prev, now, prev2
    return prev[m]


def _turned(y: np.ndarray) -> np.ndarray:
    """Rows from the last to the first, as Diagonal.y takes them."""
    return np.ascontiguousarray(y[::-1])


def _points(x: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """A row a point; y's from the last to the first."""
    return np.ascontiguousarray(x.T), _turned(y.T)


def _edges(pairs: int, m: int, n: int, first: float, rest: float) -> tuple[np.ndarray, np.ndarray]:
    top, side = np.full((n + 1, pairs), rest), np.full((m + 1, pairs), rest)
    top[0] = side[0] = first
    return top, side


def dtw(x: np.ndarray, y: np.ndarray, window: float | None = None, penalty: np.ndarray | None = None) -> np.ndarray:
    """Dynamic time warping: root of the least sum of squared gaps. penalty[abs(i - j)] weights the gaps."""
    (p, m), n = x.shape, y.shape[1]
    x, y = _points(x, y)
    top, side = _edges(p, m, n, 0.0, np.inf)

    def cell(at, corner, above, before, out, work):
        gap = np.subtract(at.x(x, -1), at.y(y, -1), out=work[0])
        gap *= gap
        if penalty is not None:
            gap *= penalty[at.gap][:, None]
        np.minimum(corner, above, out=out)
        np.minimum(out, before, out=out)
        out += gap

    return np.sqrt(_sweep(p, m, n, cell, top, side, np.inf, band(m, n, window)))


def derivative(x: np.ndarray) -> np.ndarray:
    """Slope at inner points: mean of the step behind and the half step across; ends repeat their neighbours."""
    if x.shape[1] < 3:
        return np.zeros_like(x)
    d = ((x[:, 1:-1] - x[:, :-2]) + (x[:, 2:] - x[:, :-2]) / 2) / 2
    return np.concatenate([d[:, :1], d, d[:, -1:]], axis=1)


def logistic_penalty(m: int, steepness: float = 0.05) -> np.ndarray:
    return 1 / (1 + np.exp(-steepness * (np.arange(m) - m / 2)))


def ddtw(x, y, window=None):
    return dtw(derivative(x), derivative(y), window)


def wdtw(x, y, steepness=0.05):
    return dtw(x, y, None, logistic_penalty(x.shape[1], steepness))


def wddtw(x, y, steepness=0.05):
    return wdtw(derivative(x), derivative(y), steepness)


def lcss(x: np.ndarray, y: np.ndarray, epsilon: float = 0.5, window: float | None = 0.1) -> np.ndarray:
    """1 - longest common subsequence of values within epsilon, as a part of the length."""
    (p, m), n = x.shape, y.shape[1]
    x, y = _points(x, y)
    top, side = _edges(p, m, n, 0.0, 0.0)

    def cell(at, corner, above, before, out, work):
        out[:] = np.where(np.abs(at.x(x, -1) - at.y(y, -1)) <= epsilon, corner + 1, np.maximum(above, before))

    return 1 - _sweep(p, m, n, cell, top, side, 0.0, band(m, n, window)) / max(1, min(m, n))


#: Points of pairs up to which a sweep's arrays are kept for the next one.
KEPT = 1 << 17


@lru_cache(maxsize=4)
def _room(m: int, n: int, pairs: int, inputs: int, kept: int, work: int, thread: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, list[list[np.ndarray]]]:
    """(inputs of x by point, of y from the last point to the first, kept values, views of each anti-diagonal's cells): arrays of a sweep.

    Kept values stand by i - j, even and odd ones (from -n on) apart, so that a cell overwrites its corner and only the row or column 0 that a
    line begins at has to be filled in before. The views are of each input of x and y, of each kept value the own place, before and above, of each
    scratch array. They are taken once and serve all sweeps of one form, as taking them costs as much as a short diagonal's numbers.
    thread: whose arrays they are.
    """
    xs, ys, held, scratch = np.empty((inputs, m, pairs)), np.empty((inputs, n, pairs)), np.empty((kept, 2, (m + n) // 2 + 1, pairs)), np.empty((work, min(m, n), pairs))
    steps = []
    for k in range(2, m + n + 1):
        at = Diagonal(k, max(1, k - n), min(m, k - 1))
        size, (start, odd) = at.high - at.low + 1, divmod(2 * at.low - k + n, 2)
        views = [*(at.x(x, -1) for x in xs), *(at.y(y, -1) for y in ys)]
        for v in held:
            before = start + odd - 1
            views += [v[odd, start : start + size], v[1 - odd, before : before + size], v[1 - odd, before + 1 : before + 1 + size]]
        steps.append([*views, *(w[:size] for w in scratch)])
    return xs, ys, held, steps


def _quick_sweep(xs: list[np.ndarray], ys: list[np.ndarray], cell: Callable[..., None], work: int, first: tuple[float, ...], rest: float) -> np.ndarray:
    """What _sweep() gives of the first kept value, without a window, for a cell that takes a step's views; xs and ys hold as many inputs [p, point].

    Row and column 0 are rest, and first (a number a kept value) where they meet.
    """
    (p, m), n = xs[0].shape, ys[0].shape[1]
    room = _room if p * (m + n) <= KEPT else _room.__wrapped__
    a, b, held, steps = room(m, n, p, len(xs), len(first), work, get_ident())
    for to, x in zip(a, xs, strict=True):
        to[:] = x.T
    for to, y in zip(b, ys, strict=True):
        to[:] = y.T[::-1]
    held.fill(rest)
    held[:, n % 2, n // 2] = np.array(first)[:, None]
    for views in steps:
        cell(*views)
    return held[0, m % 2, m // 2].copy()


def erp(x: np.ndarray, y: np.ndarray, gap: float = 0.0, window: float | None = None) -> np.ndarray:
    """Edit distance with real penalty: squared costs against a constant gap value, rooted.

    Counted against leaving out all points of both, a left out point costs nothing and a matched pair gains twice the product of
    its points, so the sweep is for the largest gain. Its rounding shows where nearly all is gained; such pairs are swept by costs.
    """
    (p, m), n = x.shape, y.shape[1]
    x, y = (x - gap, y - gap) if gap else (x, y)
    every = np.einsum("pm,pm->p", x, x) + np.einsum("pm,pm->p", y, y)
    if m == 0 or n == 0:
        return np.sqrt(every)

    def cell(a, b, own, before, above, both):
        np.multiply(a, b, out=both)
        np.add(both, own, out=both)
        np.maximum(above, before, out=own)
        np.maximum(own, both, out=own)

    width = band(m, n, window)
    if width < max(m, n):
        top, side = _edges(p, m, n, 0.0, 0.0)
        a, b = _points(x, y)

        def banded(at, corner, above, before, out, work):
            out[:] = corner
            cell(at.x(a, -1), at.y(b, -1), out, before, above, work[0])

        gain = _sweep(p, m, n, banded, top, side, -np.inf, width)
    else:
        gain = _quick_sweep([x], [y], cell, 1, (0.0,), 0.0)
    out = every - 2 * gain
    near = np.flatnonzero(~(out > 1e-6 * every))
    if m == n and len(near):
        same = (x[near] == y[near]).all(1)
        out[near[same]] = 0
        near = near[~same]
    if len(near):
        out[near] = _erp_costs(x[near], y[near], window)
    return np.sqrt(out)


def _erp_costs(x: np.ndarray, y: np.ndarray, window: float | None) -> np.ndarray:
    """Squared costs against gap value 0."""
    (p, m), n = x.shape, y.shape[1]
    gone_x, gone_y, zero = np.ascontiguousarray((x * x).T), (y * y).T, np.zeros((1, p))
    top, side = (np.concatenate([zero, np.cumsum(g, axis=0)]) for g in (gone_y, gone_x))
    (x, y), gone_y = _points(x, y), _turned(gone_y)

    def cell(at, corner, above, before, out, work):
        np.subtract(at.x(x, -1), at.y(y, -1), out=out)
        out *= out
        out += corner
        np.minimum(out, np.add(above, at.x(gone_x, -1), out=work[0]), out=out)
        np.minimum(out, np.add(before, at.y(gone_y, -1), out=work[0]), out=out)

    return _sweep(p, m, n, cell, top, side, np.inf, band(m, n, window))


def msm(x: np.ndarray, y: np.ndarray, cost: float = 0.5) -> np.ndarray:
    """Move-split-merge with a constant cost.

    A split or merge costs, beside the constant, 0 where the new point lies between the one before it and the other series' point,
    else the distance to the nearer of them: half of what the step to the new point and its gap to the other series exceed the
    gap before by. So less half the gap of each cell and the half steps and constants on the way to it, splits and merges
    cost nothing and a move costs half the gaps of both its cells, less the half steps and constants of its row and column. These are dealt
    to the two cells (two neighbours' shares make up a row's), which leaves one number r a cell; kept are a value and its sum with r.
    """
    (p, m), n = x.shape, y.shape[1]
    if m == 0 or n == 0:
        return np.full(p, 0.0 if m == n else np.inf)

    def shares(v):
        steps = cost + np.abs(np.diff(v, axis=1)) / 2
        out = np.zeros_like(v)
        for i in range(1, v.shape[1]):
            out[:, i] = steps[:, i - 1] - out[:, i - 1]
        return v / 2, out, steps.sum(1)

    def cell(x_less, x_more, y_more, y_less, own, before, above, moved, _, __, r, other):
        np.subtract(x_less, y_more, out=r)
        np.subtract(y_less, x_more, out=other)
        np.maximum(r, other, out=r)
        np.add(moved, r, out=moved)
        np.minimum(above, before, out=own)
        np.minimum(own, moved, out=own)
        np.add(own, r, out=moved)

    (a, r, way), (b, s, across) = shares(x), shares(y)
    out = _quick_sweep([a - r, a + r], [b + s, b - s], cell, 2, (np.inf, 0.0), np.inf)
    return np.maximum(out + way + across + np.abs(a[:, -1] - b[:, -1]), 0)


def twe(x: np.ndarray, y: np.ndarray, stiffness: float = 0.001, deletion: float = 1.0) -> np.ndarray:
    """Time-warp edit distance on zero-padded series with unit time steps."""
    (p, m), n = x.shape, y.shape[1]
    a, b = (np.pad(np.ascontiguousarray(v.T), ((1, 0), (0, 0))) for v in (x, y))
    step_a, step_b = ((np.diff(v, axis=0, prepend=0.0) ** 2 + stiffness + deletion) for v in (a, b))
    b, step_b = _turned(b), _turned(step_b)
    top, side = _edges(p, m, n, 0.0, np.inf)
    # squared gaps of three diagonals: those of the points before stand two back. Beside the walls, which are infinite, they don't matter
    held = [np.zeros((m + 1, p)) for _ in range(3)]

    def cell(at, corner, above, before, out, work):
        square = at.x(held[at.k % 3], 0)
        np.subtract(at.x(a, 0), at.y(b, 0), out=square)
        square *= square
        np.add(square, at.x(held[(at.k - 2) % 3], -1), out=out)
        out += (2 * stiffness * at.gap)[:, None]
        out += corner
        np.minimum(out, np.add(above, at.x(step_a, 0), out=work[0]), out=out)
        np.minimum(out, np.add(before, at.y(step_b, 0), out=work[0]), out=out)

    return _sweep(p, m, n, cell, top, side, np.inf, max(m, n))


def ga_log(x: np.ndarray, y: np.ndarray, sigma: float) -> np.ndarray:
    """Logarithm of the global alignment kernel: the soft sum over all alignments.

    Short series are summed without logarithms. A partial sum that underflows there is under 1e-300 and grows by less than a
    factor of 3 a step, so it is lost on no result over 1e-180; pairs with smaller or infinite results are summed by logarithms.
    """
    (p, m), n = x.shape, y.shape[1]
    if m + n > 200:
        return _ga_by_logs(x, y, sigma)
    xs, ys = _points(x / (np.sqrt(2) * sigma), y / (np.sqrt(2) * sigma))
    top, side = _edges(p, m, n, 1.0, 0.0)

    def cell(at, corner, above, before, out, work):
        e = np.subtract(at.x(xs, -1), at.y(ys, -1), out=work[0])
        e *= e
        np.negative(e, out=e)
        np.exp(e, out=e)
        np.add(corner, above, out=out)
        out += before
        out *= e
        np.subtract(2, e, out=e)
        out /= e

    with np.errstate(over="ignore", invalid="ignore", divide="ignore"):
        sums = _sweep(p, m, n, cell, top, side, 0.0, max(m, n))
        out, far = np.log(sums), ~((sums > 1e-180) & (sums < np.inf))
    if far.any():
        out[far] = _ga_by_logs(x[far], y[far], sigma)
    return out


def _ga_by_logs(x: np.ndarray, y: np.ndarray, sigma: float) -> np.ndarray:
    (p, m), n = x.shape, y.shape[1]
    x, y = _points(x, y)
    top, side = _edges(p, m, n, 0.0, -np.inf)

    def cell(at, corner, above, before, out, work):
        t = (at.x(x, -1) - at.y(y, -1)) ** 2 / (2 * sigma**2)
        local = -t - np.log(2 - np.exp(-t))
        high = np.maximum(np.maximum(corner, above), before)
        safe = np.where(np.isfinite(high), high, 0.0)
        with np.errstate(divide="ignore"):
            total = np.log(np.exp(corner - safe) + np.exp(above - safe) + np.exp(before - safe))
        out[:] = local + safe + total

    return _sweep(p, m, n, cell, top, side, -np.inf, max(m, n))


def some_pairs(f: Callable[..., np.ndarray], x: np.ndarray, i: np.ndarray, y: np.ndarray, j: np.ndarray, step: int = 1024, **params) -> np.ndarray:
    """[p] of a pairwise measure between x_i[p] and y_j[p], in runs of bounded size."""
    out = np.empty(len(i))
    for s in range(0, len(i), step):
        at = slice(s, s + step)
        out[at] = f(x[i[at]], y[j[at]], **params)
    return out


def all_pairs(f: Callable[..., np.ndarray], x: np.ndarray, y: np.ndarray, step: int = 1024, **params) -> np.ndarray:
    """[i, j] of a pairwise measure, in runs of bounded size."""
    out = np.empty(len(x) * len(y))
    for s in range(0, len(out), step):
        k = np.arange(s, min(len(out), s + step))
        out[k] = f(x[k // len(y)], y[k % len(y)], **params)
    return out.reshape(len(x), len(y))
