"""Positive semi-definite kernels behind one interface: blocks of rows in, a block of similarities out."""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np

from . import elastic, spectral


@dataclass(frozen=True)
class Kernel:
    """name: shift, rbf, linear, polynomial or alignment; params by kernel.

    ``prepare`` computes once per row what pairs share (spectra, norms), so dictionaries are prepared once and broadcast.
    """

    name: str = "shift"
    params: dict = field(default_factory=dict)

    def prepare(self, x: np.ndarray):
        x = np.asarray(x, dtype=np.float64)
        if self.name == "shift":
            s = spectral.spectra(x, self.params.get("lags", "pow2"), self.params.get("energy", 1.0))
            return s, spectral.self_kernel(s, np.array([self.params.get("gamma", 5.0)]))[0]
        if self.name == "alignment":
            return x, elastic.ga_log(x, x, self.params.get("sigma", 1.0))
        return x, None

    def block(self, a, b) -> np.ndarray:
        """[i, j] for prepared rows."""
        (x, sx), (y, sy) = a, b
        if self.name == "shift":
            raw = spectral.raw_kernel(x, y, np.array([self.params.get("gamma", 5.0)]))[0]
            return raw / np.sqrt(sx[:, None] * sy[None, :])
        if self.name == "alignment":
            log = elastic.all_pairs(elastic.ga_log, x, y, sigma=self.params.get("sigma", 1.0))
            return np.exp(log - (sx[:, None] + sy[None, :]) / 2)
        if self.name == "linear":
            return x @ y.T
        if self.name == "polynomial":
            return (x @ y.T / x.shape[1] + self.params.get("offset", 1.0)) ** self.params.get("degree", 2)
        if self.name == "rbf":
            gap = (x * x).sum(1)[:, None] + (y * y).sum(1)[None, :] - 2 * x @ y.T
            return np.exp(-np.maximum(gap, 0) / (2 * self.params.get("sigma", 1.0) ** 2))
        raise ValueError(f"no kernel {self.name}")

    def pairs(self, a, i: np.ndarray, b, j: np.ndarray) -> np.ndarray:
        """Similarities of a_i[p] with b_j[p] for prepared rows: one evaluation a pair, none for other pairs."""
        (x, sx), (y, sy) = a, b
        if self.name == "shift":
            return spectral.raw_pairs(x, i, y, j, self.params.get("gamma", 5.0)) / np.sqrt(sx[i] * sy[j])
        if self.name == "alignment":
            out = np.empty(len(i))
            for s in range(0, len(i), 4096):
                at = slice(s, s + 4096)
                out[at] = np.exp(elastic.ga_log(x[i[at]], y[j[at]], self.params.get("sigma", 1.0)) - (sx[i[at]] + sy[j[at]]) / 2)
            return out
        dot = np.einsum("pm,pm->p", x[i], y[j])
        if self.name == "linear":
            return dot
        if self.name == "polynomial":
            return (dot / x.shape[1] + self.params.get("offset", 1.0)) ** self.params.get("degree", 2)
        if self.name == "rbf":
            gap = (x[i] ** 2).sum(1) + (y[j] ** 2).sum(1) - 2 * dot
            return np.exp(-np.maximum(gap, 0) / (2 * self.params.get("sigma", 1.0) ** 2))
        raise ValueError(f"no kernel {self.name}")

    def gram(self, x: np.ndarray, y: np.ndarray | None = None) -> np.ndarray:
        a = self.prepare(x)
        return self.block(a, a if y is None else self.prepare(y))

    def diagonal(self, x: np.ndarray) -> np.ndarray:
        if self.name in ("shift", "alignment", "rbf"):
            return np.ones(len(x))
        if self.name == "linear":
            return (x * x).sum(1)
        return ((x * x).sum(1) / x.shape[1] + self.params.get("offset", 1.0)) ** self.params.get("degree", 2)

    def with_(self, **params) -> Kernel:
        return Kernel(self.name, {**self.params, **params})


def check_gram(w: np.ndarray) -> dict[str, float]:
    """What a kernel's Gram matrix has to satisfy: symmetry, least eigenvalue, diagonal and largest entries."""
    e = np.linalg.eigvalsh((w + w.T) / 2)
    return {"asymmetry": float(np.abs(w - w.T).max()), "least": float(e[0]), "diagonal": float(np.abs(np.diag(w)).max()), "largest": float(np.abs(w).max())}


def distance(kxx, kyy, kxy, squared: bool = False):
    """Distance in the kernel's feature space; the squared one is the form often printed."""
    d = np.maximum(kxx + kyy - 2 * kxy, 0)
    return d if squared else np.sqrt(d)
