"""Shape-based clustering: assignment by shape distance, centroids by shape extraction.

One pass over the rows assigns every series to its nearest centroid, aligns it and adds it to that cluster's partial sums;
only sums leave the tasks. Refinement ``gram`` sums m x m Gram matrices, ``fd`` keeps a sketch of the aligned rows, and
``power`` (for long series) improves the last eigenvector with one matrix-free power step a pass.
A bounded sample on the driver runs through the same step function.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
from pyspark.sql import DataFrame

from ..functions import spectral
from ..functions.linalg import FrequentDirections, eigh_down, uniforms
from .blocks import fold


class Sums:
    """A cluster's partial sums."""

    def __init__(self, c: int, m: int, refine: str):
        self.refine, self.n, self.mean = refine, np.zeros(c), np.zeros((c, m))
        self.inner = np.zeros((c, m, m)) if refine == "gram" else np.zeros((c, m))
        self.sketch = [FrequentDirections(min(2 * m, 64), m) for _ in range(c)] if refine == "fd" else []
        self.cost, self.far = 0.0, (-1.0, np.zeros(m))

    def pack(self) -> list[bytes]:
        head = np.concatenate([[self.cost, self.far[0]], self.far[1], self.n, self.mean.ravel(), self.inner.ravel()])
        return [head.tobytes(), *(s.pack() for s in self.sketch)]

    def add_packed(self, parts: list[bytes]) -> None:
        x, (c, m) = np.frombuffer(parts[0]), self.mean.shape
        self.cost += x[0]
        if x[1] > self.far[0]:
            self.far = (float(x[1]), x[2 : 2 + m].copy())
        at = 2 + m
        for a in (self.n, self.mean, self.inner):
            a += x[at : at + a.size].reshape(a.shape)
            at += a.size
        for s, p in zip(self.sketch, parts[1:], strict=True):
            s.merge(FrequentDirections.unpack(p))


def assign(x: np.ndarray, centroids: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(cluster, distance, lag) of each row; ties go to the smaller cluster."""
    d, lag = spectral.shape_distance(spectral.spectra(centroids), spectral.spectra(x))
    k = d.argmin(0)
    i = np.arange(len(x))
    # the lag that moves the row onto its centroid
    return k, d[k, i], lag[k, i]


def step(x: np.ndarray, centroids: np.ndarray, sums: Sums, labels: np.ndarray | None = None) -> np.ndarray:
    """Add the rows to the sums, aligned to their centroid; a zero centroid moves nothing. Returns the labels."""
    if labels is None:
        labels, dist, lag = assign(x, centroids)
        sums.cost += float(dist.sum())
        far = int(dist.argmax())
        if dist[far] > sums.far[0]:
            sums.far = (float(dist[far]), x[far])
        lag = np.where(np.abs(centroids[labels]).sum(1) > 0, lag, 0)
        x = spectral.shifted(x, lag)
    for c in np.unique(labels):
        a = x[labels == c]
        sums.n[c] += len(a)
        sums.mean[c] += a.sum(0)
        if sums.refine == "gram":
            sums.inner[c] += a.T @ a
        elif sums.refine == "fd":
            sums.sketch[c].add(a - a.mean(1, keepdims=True))
        else:
            v = centroids[c] - centroids[c].mean() if np.any(centroids[c]) else np.ones(a.shape[1]) + np.arange(a.shape[1])
            sums.inner[c] += a.T @ (a @ (v - v.mean()))
    return labels


def extract(sums: Sums) -> np.ndarray:
    """Centroids: top eigenvector of the centred Gram of the aligned rows, its sign towards the members, z-normalised."""
    c, m = sums.mean.shape
    out = np.zeros((c, m))
    for k in range(c):
        if not sums.n[k]:
            continue
        if sums.refine == "gram":
            g = sums.inner[k]
            g = g - g.mean(0, keepdims=True) - g.mean(1, keepdims=True) + g.mean()
            v = eigh_down(g)[1][:, 0]
        elif sums.refine == "fd":
            v = np.linalg.svd(sums.sketch[k].b, full_matrices=False)[2][0]
        else:
            v = sums.inner[k]
        v = v - v.mean()
        out[k] = v * (1 if v @ sums.mean[k] >= 0 else -1)
    return spectral.znorm(out)


def _refilled(centroids: np.ndarray, sums: Sums) -> np.ndarray:
    """Empty clusters start anew from the row farthest from its centroid."""
    for k in np.flatnonzero(sums.n == 0)[:1]:
        centroids[k] = sums.far[1]
    return centroids


#: Numbers that a task's Gram sums may have; beyond them sketches take their place.
MOST_NUMBERS = 1 << 24


def refinement(c: int, m: int) -> str:
    """How centroids are refined when that isn't said: by exact Gram sums where c of them are small, else by sketches of the aligned rows."""
    return "gram" if c * m * m <= MOST_NUMBERS else "fd"


def fit_block(x: np.ndarray, c: int, max_iter: int = 20, seed: int = 0, refine: str = "gram", ids: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray, float]:
    """(centroids, labels, cost) of a block."""
    c = min(c, len(x))
    labels = (uniforms(seed, range(len(x)) if ids is None else ids) * c).astype(int) if c else np.zeros(0, int)
    centroids, cost = np.zeros((c, x.shape[1])), 0.0
    for it in range(max_iter):
        sums = Sums(c, x.shape[1], refine)
        new = step(x, centroids, sums, labels if it == 0 else None)
        if it and (new == labels).all() and refine != "power":
            cost = sums.cost
            break
        labels, cost = new, sums.cost
        old, centroids = centroids, _refilled(extract(sums), sums)
        if it and refine == "power" and np.abs(old - centroids).max() < 1e-6:
            break
    if c:
        labels, dist, _ = assign(x, centroids)
        cost = float(dist.sum())
    return centroids, labels, cost


def fit(x: DataFrame, c: int, max_iter: int = 20, seed: int = 0, refine: str | None = None, tol: float = 1e-6) -> np.ndarray:
    """Centroids from all rows of x, one pass an iteration; centroids that no longer move end it."""
    m = len(x.select("values").first()["values"])
    refine = refine or refinement(c, m)
    centroids = np.zeros((c, m))

    def sum_up(first: bool, given: np.ndarray) -> Sums:
        def part(blocks: Iterator) -> list[bytes]:
            s = Sums(c, m, refine)
            for values, ids in blocks:
                if first:
                    step(values, given, s, (uniforms(seed, ids) * c).astype(int))
                else:
                    for i in range(0, len(values), 1024):
                        step(values[i : i + 1024], given, s)
            return s.pack()

        def merge(parts: list[list[bytes]]) -> list[bytes]:
            s = Sums(c, m, refine)
            for p in parts:
                s.add_packed(p)
            return s.pack()

        s = Sums(c, m, refine)
        s.add_packed(fold(x, part, merge, carry=("series_id",)))
        return s

    for it in range(max_iter):
        sums = sum_up(it == 0, centroids)
        new = _refilled(extract(sums), sums)
        moved = float(np.abs(new - centroids).max())
        centroids = new
        if moved < tol:
            break
    return centroids
