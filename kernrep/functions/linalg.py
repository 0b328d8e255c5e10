"""Small dense algebra of the pipeline: inverse root, eigen systems with fixed signs, sketches, uniforms by hash."""

from __future__ import annotations

import hashlib

import numpy as np


def signed(v: np.ndarray) -> np.ndarray:
    """Columns with their largest entry positive, so that results don't depend on the solver's choice."""
    if not v.size:
        return v
    at = np.abs(v).argmax(0)
    s = np.sign(v[at, np.arange(v.shape[1])])
    return v * np.where(s == 0, 1, s)


def eigh_down(c: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Eigenvalues, largest first, and their vectors."""
    w, v = np.linalg.eigh((c + c.T) / 2)
    return w[::-1].copy(), signed(v[:, ::-1])


def inv_sqrt(w: np.ndarray, tau: float = 1e-10) -> np.ndarray:
    """d x d' with M Mᵀ = pseudo-inverse of w; eigenvalues up to tau times the largest are dropped, which is a projection."""
    e, v = eigh_down(w)
    keep = e > tau * max(e[0], 0) if len(e) else np.zeros(0, bool)
    return v[:, keep] / np.sqrt(e[keep])


class FrequentDirections:
    """A mergeable sketch: ``rows`` rows B with 0 <= ZᵀZ - BᵀB <= shed, shed <= 2 |Z|² / rows."""

    def __init__(self, rows: int, width: int):
        self.b, self.used = np.zeros((rows, width)), 0
        self.shed, self.total, self.count = 0.0, 0.0, 0

    def add(self, z: np.ndarray, fresh: bool = True) -> FrequentDirections:
        if fresh:
            self.total += float((z * z).sum())
            self.count += len(z)
        while len(z):
            free = len(self.b) - self.used
            if not free:
                self._shrink()
                continue
            take = z[:free]
            self.b[self.used : self.used + len(take)] = take
            self.used += len(take)
            z = z[free:]
        return self

    def _shrink(self) -> None:
        _, s, v = np.linalg.svd(self.b, full_matrices=False)
        half = len(self.b) // 2
        cut = s[half] ** 2 if half < len(s) else 0.0
        s = np.sqrt(np.maximum(s**2 - cut, 0))
        self.b[:] = 0
        self.b[: len(s)] = s[:, None] * v
        self.used = int(np.count_nonzero(s > 0))
        self.shed += float(cut)
        if self.used == len(self.b):  # fewer columns than rows: nothing was cut
            self.used = len(s)

    def merge(self, other: FrequentDirections) -> FrequentDirections:
        self.add(other.b[: other.used], fresh=False)
        self.shed += other.shed
        self.total += other.total
        self.count += other.count
        return self

    def pack(self) -> bytes:
        return np.concatenate([[len(self.b), self.b.shape[1], self.used, self.shed, self.total, self.count], self.b.ravel()]).tobytes()

    @classmethod
    def unpack(cls, data: bytes) -> FrequentDirections:
        x = np.frombuffer(data)
        s = cls(int(x[0]), int(x[1]))
        s.used, s.shed, s.total, s.count = int(x[2]), float(x[3]), float(x[4]), int(x[5])
        s.b = x[6:].reshape(s.b.shape).copy()
        return s


def choose_k(values: np.ndarray, f: float, total: float | None = None) -> int:
    """First number of columns whose cumulative share exceeds f; the rank if none does. total: base of the share."""
    v = np.maximum(values, 0)
    base = v.sum() if total is None else total
    rank = int(np.count_nonzero(v > 1e-12 * max(v[0] if len(v) else 0, 1e-300)))
    over = np.flatnonzero(np.cumsum(v) > f * base)
    return min(int(over[0]) + 1, rank) if len(over) else rank


def uniform(*key) -> float:
    """A number in (0, 1) from the md5 of the key's parts joined by colons: the same in SQL."""
    return (int(hashlib.md5(":".join(map(str, key)).encode()).hexdigest()[:13], 16) + 0.5) / 2**52


def uniforms(seed, ids, step=0) -> np.ndarray:
    return np.array([uniform(seed, i, step) for i in ids])


def gumbel(u: np.ndarray) -> np.ndarray:
    return -np.log(-np.log(u))
