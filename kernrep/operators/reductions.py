"""Classic reductions of series, as block functions; reduce_rows() applies one to a DataFrame by name."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.linalg import eigh_down
from .blocks import fold, map_rows, sample


def dft(x: np.ndarray, k: int) -> np.ndarray:
    """First k real numbers of the unitary transform (real and imaginary parts by turns), scaled so that distances bound from below."""
    f = np.fft.rfft(x) / np.sqrt(x.shape[1])
    m = x.shape[1]
    twice = np.full(f.shape[1], np.sqrt(2.0))
    twice[0] = 1
    if m % 2 == 0:
        twice[-1] = 1
    parts = np.stack([f.real * twice, f.imag * twice], axis=2).reshape(len(x), -1)
    useful = [0, *range(2, parts.shape[1])]  # the imaginary part of bin 0 is nothing
    return parts[:, useful][:, :k]


def dct(x: np.ndarray, k: int) -> np.ndarray:
    """Orthonormal cosine coefficients."""
    m = x.shape[1]
    n, j = np.arange(m), np.arange(min(k, m))
    basis = np.cos(np.pi * (2 * n[:, None] + 1) * j[None, :] / (2 * m)) * np.sqrt(2 / m)
    basis[:, 0] /= np.sqrt(2)
    return x @ basis


#: Low-pass taps of the orthonormal wavelets (4 and 6 taps).
TAPS = {
    "haar": [0.7071067811865476, 0.7071067811865476],
    "db4": [0.48296291314469025, 0.836516303737469, 0.22414386804185735, -0.12940952255092145],
    "coif6": [-0.07273261951252645, 0.3378976624574818, 0.8525720202116004, 0.38486484686485784, -0.07273296070424735, -0.01565572813579199],
}


def dwt(x: np.ndarray, family: str, k: int) -> np.ndarray:
    """Coefficients of a periodic filter bank, coarse ones first; rows are zero-padded to a power of two."""
    low = np.array(TAPS[family])
    high = low[::-1] * (-1.0) ** np.arange(len(low))
    n = 1 << max(0, (x.shape[1] - 1).bit_length())
    a, out = np.pad(x, ((0, 0), (0, n - x.shape[1]))), []
    while a.shape[1] > 1:
        at = (2 * np.arange(a.shape[1] // 2)[:, None] + np.arange(len(low))[None, :]) % a.shape[1]
        window = a[:, at]
        out.append(window @ high)
        a = window @ low
    return np.concatenate([a, *out[::-1]], axis=1)[:, :k]


def chebyshev(x: np.ndarray, k: int) -> np.ndarray:
    """Coefficients of the Chebyshev expansion through values interpolated at the cosine nodes."""
    m = x.shape[1]
    theta = np.pi * (np.arange(m) + 0.5) / m
    at = (np.cos(theta) + 1) / 2 * (m - 1)
    low = np.minimum(np.floor(at).astype(int), max(0, m - 2))
    v = x[:, low] + (x[:, np.minimum(low + 1, m - 1)] - x[:, low]) * (at - low)
    c = v @ np.cos(theta[:, None] * np.arange(k)[None, :]) * 2 / m
    c[:, 0] /= 2
    return c


def paa(x: np.ndarray, k: int) -> np.ndarray:
    m = x.shape[1]
    w = m / k
    lo, hi = np.arange(k)[None, :] * w, (np.arange(k)[None, :] + 1) * w
    p = np.arange(m)[:, None]
    return x @ np.maximum(0, np.minimum(p + 1, hi) - np.maximum(p, lo)) / w


def _segments(m: int, k: int) -> list[np.ndarray]:
    return [s for s in np.array_split(np.arange(m), k) if len(s)]


def pla(x: np.ndarray, k: int) -> np.ndarray:
    """Slope and value at the start of the least-squares line of each of k segments."""
    out = []
    for s in _segments(x.shape[1], k):
        t = np.arange(len(s)) - (len(s) - 1) / 2
        slope = x[:, s] @ t / max((t * t).sum(), 1e-300) if len(s) > 1 else np.zeros(len(x))
        out += [slope, x[:, s].mean(1) - slope * (len(s) - 1) / 2]
    return np.stack(out, axis=1)


def apca(x: np.ndarray, k: int) -> np.ndarray:
    """Means and right ends of k segments of unequal length, by merging the pair of neighbours that costs least."""
    out = np.zeros((len(x), 2 * k))
    for r, row in enumerate(x):
        segs = [[i, i + 1, v, 0.0] for i, v in enumerate(row)]
        total = np.concatenate([[0], np.cumsum(row)])
        square = np.concatenate([[0], np.cumsum(row * row)])

        def error(a: int, b: int) -> float:
            return square[b] - square[a] - (total[b] - total[a]) ** 2 / (b - a)

        ends = [s[1] for s in segs]
        while len(ends) > k:
            starts = [0, *ends[:-1]]
            cost = [error(starts[i], ends[i + 1]) - error(starts[i], ends[i]) - error(starts[i + 1], ends[i + 1]) for i in range(len(ends) - 1)]
            ends.pop(int(np.argmin(cost)))
        starts = [0, *ends[:-1]]
        for i, (a, b) in enumerate(zip(starts, ends, strict=True)):
            out[r, 2 * i : 2 * i + 2] = (total[b] - total[a]) / (b - a), b
    return out


def rff(x: np.ndarray, d: int, sigma: float = 1.0, seed: int = 0) -> np.ndarray:
    """Random Fourier features of the Gaussian kernel; the same numbers for any partitioning."""
    rng = np.random.default_rng([seed, x.shape[1], d])
    w, b = rng.standard_normal((x.shape[1], d)) / sigma, rng.uniform(0, 2 * np.pi, d)
    return np.sqrt(2 / d) * np.cos(x @ w + b)


BY_NAME = {
    "dft": dft, "dct": dct, "chebyshev": chebyshev, "paa": paa, "pla": pla, "apca": apca, "rff": rff,
    **{f: (lambda x, k, f=f: dwt(x, f, k)) for f in TAPS},
}


def reduce_rows(x: DataFrame, name: str, k: int, column: str = "values", out: str = "z", **params) -> DataFrame:
    """(series_id, z) by a reduction of BY_NAME."""
    return map_rows(x, lambda v: {out: BY_NAME[name](v, k, **params)}, {out: "array<double>"}, column=column)


def svd_basis(x: DataFrame, k: int) -> np.ndarray:
    """Right singular vectors of all rows, from the m x m Gram matrix summed in the cluster."""

    def part(blocks):
        total = 0
        for v in blocks:
            total = total + v.T @ v
        return [np.asarray(total, dtype=float).tobytes()]

    g = np.frombuffer(fold(x, part, lambda ps: [sum(np.frombuffer(p[0]) for p in ps).tobytes()])[0])
    m = int(round(len(g) ** 0.5))
    return eigh_down(g.reshape(m, m))[1][:, :k]


def svd_reduce(x: DataFrame, k: int) -> DataFrame:
    v = svd_basis(x, k)
    return map_rows(x, lambda b: {"z": b @ v}, {"z": "array<double>"})


def dft_select(x: DataFrame, k: int) -> DataFrame:
    """The k spectral coefficients of most variance over all rows, chosen by one aggregate."""

    def part(blocks):
        n, s, q = 0, 0, 0
        for v in blocks:
            c = dft(v, v.shape[1])
            n, s, q = n + len(c), s + c.sum(0), q + (c * c).sum(0)
        return [np.concatenate([[n], s, q]).tobytes()] if n else []  # a partition may be empty

    a = np.frombuffer(fold(x, part, lambda ps: [sum(np.frombuffer(p[0]) for p in ps).tobytes()])[0])
    n, w = a[0], (len(a) - 1) // 2
    best = np.sort(np.argsort(-(a[1 + w :] / n - (a[1 : 1 + w] / n) ** 2), kind="stable")[:k])
    return map_rows(x, lambda v: {"z": dft(v, v.shape[1])[:, best]}, {"z": "array<double>"})


def vq_paa(x: DataFrame, segments: int, codes: int, seed=0) -> DataFrame:
    """Histogram of codebook words over the segments; the codebook is learnt from a bounded sample's segments."""
    from .landmarks import choose_block

    ids, block = sample(x)
    cut = [s for s in _segments(block.shape[1], segments)]
    width = min(map(len, cut))
    words = np.concatenate([block[:, s[:width]] for s in cut])
    book = choose_block(words, np.arange(len(words)), codes, "kmeans", None, seed)

    def run(v: np.ndarray) -> dict:
        out = np.zeros((len(v), len(book)))
        for s in cut:
            p = v[:, s[:width]]
            near = ((p * p).sum(1)[:, None] - 2 * p @ book.T + (book * book).sum(1)[None]).argmin(1)
            out[np.arange(len(v)), near] += 1
        return {"z": out}

    return map_rows(x, run, {"z": "array<double>"})


def sfa(x: DataFrame, k: int, alphabet: int = 4) -> DataFrame:
    """(series_id, word): letters of the first k spectral numbers by equal-depth bins learnt over all rows."""
    z = reduce_rows(x, "dft", k)
    cuts = [i / alphabet for i in range(1, alphabet)]
    row = z.select(*(F.percentile(F.col("z")[j], F.array(*map(F.lit, cuts))).alias(f"c{j}") for j in range(k))).first()
    letters = [F.substring(F.lit("abcdefghijklmnop"), sum(((F.col("z")[j] >= float(b)).cast("int") for b in row[f"c{j}"]), F.lit(1)), F.lit(1)) for j in range(k)]
    return z.select("series_id", F.concat(*letters).alias("word"))
