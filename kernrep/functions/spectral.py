"""Cross-correlation and the shift-invariant kernel on blocks of rows (numpy; one call works on many pairs).

Conventions: rows are series of one length m. Lags run over a cyclic group of L points into which rows are zero-padded:
``pow2`` (least power of two >= 2m-1, the default), ``linear`` (2m-1) and ``cyclic`` (m). All three give positive
semi-definite kernels. Lags that never overlap stay in the sum with correlation 0.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np

#: Bytes that one temporary of pairwise correlations may take.
BUDGET = 64 << 20
#: Points up to which all correlations of a row with so many rows are taken by products, and bytes of those that are worked on at a time.
SHORT, MANY, CACHE = 128, 32, 256 << 10


def znorm(x: np.ndarray, ddof: int = 0) -> np.ndarray:
    """Rows with mean 0 and standard deviation 1; constant rows become zeros."""
    x = np.asarray(x, dtype=np.float64)
    c = x - x.mean(1, keepdims=True)
    s = np.sqrt((c * c).sum(1, keepdims=True) / max(1, x.shape[1] - ddof))
    flat = s <= 1e-12 * np.maximum(1.0, np.abs(x).max(1, keepdims=True, initial=0))
    return np.where(flat, 0.0, c / np.where(flat, 1.0, s))


def padded(m: int, lags: str = "pow2") -> int:
    if lags == "cyclic":
        return m
    return 2 * m - 1 if lags == "linear" else 1 << (2 * m - 2).bit_length()


@dataclass
class Spectra:
    """Half-spectra of padded rows, cut to each row's own number of bins; norms are those of the whole rows."""

    f: np.ndarray
    norm: np.ndarray
    bins: np.ndarray
    m: int
    length: int

    def __len__(self) -> int:
        return len(self.f)

    def __getitem__(self, at) -> Spectra:
        return Spectra(self.f[at], self.norm[at], self.bins[at], self.m, self.length)


def two_sided_power(f: np.ndarray, length: int) -> np.ndarray:
    """Power of each half-spectrum bin, and the total over both sides."""
    p = np.abs(f) ** 2
    both = 2 * p.sum(1) - p[:, 0] - (p[:, -1] if length % 2 == 0 else 0)
    return p, both


def spectra(x: np.ndarray, lags: str = "pow2", energy: float = 1.0) -> Spectra:
    """energy < 1 keeps the fewest low bins that hold this part of the power (each with its conjugate)."""
    x = np.asarray(x, dtype=np.float64)
    length = padded(x.shape[1], lags)
    f = np.fft.rfft(x, length)
    bins = np.full(len(x), f.shape[1])
    if energy < 1:
        p, both = two_sided_power(f, length)
        enough = np.cumsum(p, axis=1) >= (energy / 2 * both)[:, None] - 1e-12 * both[:, None]
        bins = np.where(enough.any(1), enough.argmax(1) + 1, f.shape[1])
        f = np.where(np.arange(f.shape[1]) < bins[:, None], f, 0)
    return Spectra(f, np.linalg.norm(x, axis=1), bins, x.shape[1], length)


def ncc(a: Spectra, b: Spectra) -> np.ndarray:
    """[i, j, lag]: normalised cross-correlation of a_i with b_j; lag s stands at s mod L. Zero rows correlate 0."""
    width = max(1, min(a.f.shape[1], int(max(a.bins.max(initial=1), 1)), int(max(b.bins.max(initial=1), 1))))
    prod = a.f[:, None, :width] * np.conj(b.f[None, :, :width])
    if width < a.f.shape[1]:
        prod = np.concatenate([prod, np.zeros((*prod.shape[:2], a.f.shape[1] - width), complex)], axis=2)
    c = np.fft.irfft(prod, a.length)
    n = a.norm[:, None] * b.norm[None, :]
    return c / np.where(n > 0, n, 1)[:, :, None] * (n > 0)[:, :, None]


def unit(x: np.ndarray) -> np.ndarray:
    """Rows of length 1; zero rows stay."""
    n = np.linalg.norm(x, axis=1, keepdims=True)
    return x / np.where(n > 0, n, 1)


def lagged(x: np.ndarray) -> np.ndarray:
    """[lag, point]: a row moved left by each lag from -(m - 1) to m - 1, zeros moving in; times columns of rows these are their correlations."""
    m = len(x)
    return np.lib.stride_tricks.sliding_window_view(np.pad(x, m - 1), m).copy()


def rounded(x: np.ndarray, k: int) -> np.ndarray:
    """x, overwritten: to k decimals, halves away from 0; no negative zero."""
    x *= 10.0**k
    half = np.copysign(0.5, x)
    half += x
    np.trunc(half, out=x)
    x /= 10.0**k
    x += 0.0
    return x


def blocks(n: int, d: int, length: int):
    step = max(1, BUDGET // max(1, d * length * 24))
    for i in range(0, n, step):
        yield slice(i, i + step)


def _turns(a: Spectra) -> np.ndarray:
    """[i, s, p]: point p + s of each row of length 1 on the cyclic group, for the points p that rows have, as a view."""
    x = np.fft.irfft(a.f, a.length)
    x /= np.where(a.norm > 0, a.norm, np.inf)[:, None]
    return np.lib.stride_tricks.sliding_window_view(np.concatenate([x, x[:, : a.m - 1]], axis=1), a.m, axis=1)


def raw_kernel(a: Spectra, b: Spectra, gammas: np.ndarray) -> np.ndarray:
    """[gamma, i, j]: sums over all lags of exp(gamma (ncc - 1)); the correlations are computed once for all gammas."""
    out = np.empty((len(gammas), len(a), len(b)))
    whole = a.f.shape[1]
    if min(len(a), len(b)) and max(len(a), len(b)) >= MANY and a.m <= SHORT and a.bins.min() == whole and b.bins.min() == whole:
        # a short row's correlations at all lags with many rows are one product, which costs less than their transforms
        if len(b) < min(len(a), MANY):  # turned round, the lags change their signs and the sum stays
            return np.ascontiguousarray(raw_kernel(b, a, gammas).transpose(0, 2, 1))
        other = np.fft.irfft(b.f, b.length)[:, : b.m].T / np.where(b.norm > 0, b.norm, np.inf)
        step = max(1, CACHE // (8 * a.length))
        for i, turns in enumerate(_turns(a)):
            turns = turns.copy()
            for s in range(0, len(b), step):
                c = turns @ other[:, s : s + step]
                for k, g in enumerate(gammas):
                    e = np.multiply(c, g, out=c if k == len(gammas) - 1 else None)
                    out[k, i, s : s + step] = np.exp(e, out=e).sum(0)
        return out * np.exp(-np.asarray(gammas, dtype=float))[:, None, None]
    for s in blocks(len(a), len(b), a.length):
        c = ncc(a[s], b) - 1
        for k, g in enumerate(gammas):
            out[k, s] = np.exp(g * c).sum(2)
    return out


def raw_pairs(a: Spectra, i: np.ndarray, b: Spectra, j: np.ndarray, gamma: float) -> np.ndarray:
    """[p]: the raw kernel of a_i[p] with b_j[p], pair by pair."""
    out = np.empty(len(i))
    norm = a.norm[i] * b.norm[j]
    for s in blocks(len(i), 1, a.length):
        c = np.fft.irfft(a.f[i[s]] * np.conj(b.f[j[s]]), a.length)
        n = norm[s][:, None]
        out[s] = np.exp(gamma * (c / np.where(n > 0, n, 1) * (n > 0) - 1)).sum(1)
    return out


def self_kernel(a: Spectra, gammas: np.ndarray) -> np.ndarray:
    """[gamma, i]: the raw kernel of each row with itself."""
    out = np.empty((len(gammas), len(a)))
    n = a.norm**2
    for s in blocks(len(a), 1, a.length):
        c = np.fft.irfft(np.abs(a.f[s]) ** 2, a.length) / np.where(n[s] > 0, n[s], 1)[:, None] * (n[s] > 0)[:, None] - 1
        for k, g in enumerate(gammas):
            out[k, s] = np.exp(g * c).sum(1)
    return out


def shift_kernel(a: Spectra, b: Spectra, gamma: float) -> np.ndarray:
    """[i, j] in (0, 1], 1 for a row with itself."""
    g = np.array([gamma])
    return raw_kernel(a, b, g)[0] / np.sqrt(self_kernel(a, g)[0][:, None] * self_kernel(b, g)[0][None, :])


def shape_distance(a: Spectra, b: Spectra) -> tuple[np.ndarray, np.ndarray]:
    """(distance, lag) [i, j]: 1 - the largest correlation, and by how much b_j has to move right to fit a_i.

    Correlations equal to nine decimals tie; the smallest lag wins.
    """
    m, length = a.m, a.length
    order = np.arange(-(m - 1), m) if length >= 2 * m - 1 else np.arange(length)
    dist, lag = np.empty((len(a), len(b))), np.empty((len(a), len(b)), dtype=np.int64)
    for s in blocks(len(a), len(b), length):
        c = np.round(ncc(a[s], b)[:, :, order % length], 9)
        k = c.argmax(2)
        dist[s], lag[s] = 1 - np.take_along_axis(c, k[:, :, None], 2)[:, :, 0], order[k]
    return dist, lag


def shifted(x: np.ndarray, lag: np.ndarray) -> np.ndarray:
    """Each row moved right by its lag, zeros moving in."""
    m = x.shape[1]
    at = np.arange(m)[None, :] - np.asarray(lag)[:, None]
    ok = (at >= 0) & (at < m)
    return np.where(ok, np.take_along_axis(x, np.clip(at, 0, m - 1), 1), 0.0)
