"""Choosing the kernel's bandwidth from the landmarks alone, and the rules it is compared with."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession

from ..functions import spectral
from ..functions.linalg import eigh_down

GRID = tuple(range(1, 21))
SCORES = "gamma double, var double, topshare double, score double"


def scores(g: np.ndarray, gammas=GRID, energy: float = 1.0, r: int = 20, lags: str = "pow2") -> pd.DataFrame:
    """For each gamma: variance of all entries of the landmarks' Gram, share of its top r eigenvalues, their product.

    The correlations don't depend on gamma: they are computed once and only exponentiated anew.
    """
    s = spectral.spectra(g, lags, energy)
    gammas = np.asarray(gammas, dtype=float)
    raw, own = spectral.raw_kernel(s, s, gammas), spectral.self_kernel(s, gammas)
    out = []
    for k, gamma in enumerate(gammas):
        w = raw[k] / np.sqrt(own[k][:, None] * own[k][None, :])
        e = np.maximum(eigh_down(w)[0], 0)
        top = e[: min(r, len(e))].sum() / e.sum()
        out.append((gamma, w.var(), top, w.var() * top))
    return pd.DataFrame(out, columns=["gamma", "var", "topshare", "score"])


def pick(table: pd.DataFrame, rule: str = "vct") -> float:
    """The gamma by rule ``vct`` (largest score), ``min_var`` or ``max_var``; ties to the smaller gamma."""
    t = table.sort_values("gamma")
    if rule == "min_var":
        return float(t["gamma"].iloc[int(np.argmin(t["var"].to_numpy()))])
    return float(t["gamma"].iloc[int(np.argmax(t["score" if rule == "vct" else "var"].to_numpy()))])


def select_gamma(spark: SparkSession, g: np.ndarray, gammas=GRID, energy: float = 1.0, r: int = 20, tasks: int = 4) -> DataFrame:
    """scores() with the candidates dealt over the cluster; the landmarks travel by broadcast (d times m numbers)."""
    shared = spark.sparkContext.broadcast(np.asarray(g))
    grid = spark.createDataFrame([(float(x),) for x in gammas], "gamma double").repartition(max(1, min(tasks, len(gammas))))

    def run(frames):
        for f in frames:
            if len(f):
                yield scores(shared.value, f["gamma"].to_numpy(), energy, r)

    return grid.mapInPandas(run, SCORES)


def loo_accuracy(sim: np.ndarray, labels: np.ndarray) -> float:
    """Leave-one-out 1-NN accuracy from similarities (ties to the smaller place)."""
    s = sim.copy()
    np.fill_diagonal(s, -np.inf)
    return float((labels[s.argmax(1)] == labels).mean())


def select_gamma_loo(x: np.ndarray, labels: np.ndarray, gammas=GRID, energy: float = 1.0) -> pd.DataFrame:
    """The supervised rule: accuracy of each gamma on labelled rows."""
    s = spectral.spectra(x, energy=energy)
    g = np.asarray(gammas, dtype=float)
    raw, own = spectral.raw_kernel(s, s, g), spectral.self_kernel(s, g)
    acc = [loo_accuracy(raw[k] / np.sqrt(own[k][:, None] * own[k][None]), labels) for k in range(len(g))]
    return pd.DataFrame({"gamma": g, "accuracy": acc})


def variance_curve(w: np.ndarray) -> np.ndarray:
    e = np.maximum(eigh_down(w)[0], 0)
    return np.cumsum(e) / e.sum()
