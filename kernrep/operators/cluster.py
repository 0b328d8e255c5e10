"""Clustering on representations: k-means, spectral clustering without an affinity matrix, and agreement with labels."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.linalg import eigh_down
from .blocks import fold, map_rows

TINY = 1e-12


def kmeans(rep: DataFrame, c: int, seed: int = 0, column: str = "z", max_iter: int = 20) -> DataFrame:
    """(series_id, cluster) by the library's distributed k-means."""
    from pyspark.ml.clustering import KMeans
    from pyspark.ml.functions import array_to_vector

    v = rep.select("series_id", array_to_vector(column).alias("features"))
    model = KMeans(k=c, seed=seed, maxIter=max_iter, featuresCol="features", predictionCol="cluster").fit(v)
    return model.transform(v).select("series_id", F.col("cluster").cast("int").alias("cluster"))


def degrees(rep: DataFrame, column: str = "z") -> DataFrame:
    """rep with degree: row sums of the implicit affinity ZZᵀ, from one vector sum over all rows."""

    def part(blocks):
        return [sum((v.sum(0) for v in blocks), np.zeros(1)).tobytes()]

    total = np.frombuffer(fold(rep, part, lambda ps: [sum(np.frombuffer(p[0]) for p in ps).tobytes()], column=column)[0])
    s = F.array(*map(F.lit, map(float, total)))
    return rep.withColumn("degree", F.aggregate(F.zip_with(column, s, lambda a, b: a * b), F.lit(0.0), lambda x, y: x + y))


def spectral_rows(rep: DataFrame, c: int) -> DataFrame:
    """(series_id, u): rows of the top c normalised eigenvectors of D^-1/2 ZZᵀ D^-1/2, each scaled to length 1."""
    scaled = degrees(rep)
    n = F.transform("z", lambda v: v / F.sqrt(F.greatest("degree", F.lit(TINY))))
    scaled = scaled.select("series_id", n.alias("z"))

    def part(blocks):
        return [np.asarray(sum((v.T @ v for v in blocks), np.zeros((1, 1)))).tobytes()]

    g = np.frombuffer(fold(scaled, part, lambda ps: [sum(np.frombuffer(p[0]) for p in ps).tobytes()], column="z")[0])
    k = int(round(len(g) ** 0.5))
    values, q = eigh_down(g.reshape(k, k))
    basis = q[:, :c] / np.sqrt(np.maximum(values[:c], TINY))

    def run(v: np.ndarray) -> dict:
        u = v @ basis
        return {"u": u / np.maximum(np.linalg.norm(u, axis=1, keepdims=True), TINY)}

    return map_rows(scaled, run, {"u": "array<double>"}, column="z")


def rep_spectral(rep: DataFrame, c: int, seed: int = 0) -> DataFrame:
    """(series_id, cluster): spectral clustering in two passes and a k-means."""
    return kmeans(spectral_rows(rep, c), c, seed, "u")


def spectral_block(z: np.ndarray, c: int, seed: int = 0) -> np.ndarray:
    d = np.maximum(z @ z.sum(0), TINY)
    n = z / np.sqrt(d)[:, None]
    values, q = eigh_down(n.T @ n)
    u = n @ q[:, :c] / np.sqrt(np.maximum(values[:c], TINY))
    return kmeans_block(u / np.maximum(np.linalg.norm(u, axis=1, keepdims=True), TINY), c, seed)


def kmeans_block(x: np.ndarray, c: int, seed: int = 0, max_iter: int = 50) -> np.ndarray:
    """Labels of a bounded block: seeding by squared distances, then Lloyd's steps."""
    rng = np.random.default_rng(seed)
    m = [x[rng.integers(len(x))]]
    for _ in range(1, min(c, len(x))):
        d = np.min([((x - v) ** 2).sum(1) for v in m], axis=0)
        m.append(x[rng.choice(len(x), p=d / d.sum())] if d.sum() > 0 else x[0])
    m, labels = np.array(m), None
    for _ in range(max_iter):
        new = ((x * x).sum(1)[:, None] - 2 * x @ m.T + (m * m).sum(1)[None]).argmin(1)
        if labels is not None and (new == labels).all():
            break
        labels = new
        m = np.array([x[labels == k].mean(0) if (labels == k).any() else m[k] for k in range(len(m))])
    return labels


def rand_index(pairs: DataFrame, a: str = "label", b: str = "cluster") -> DataFrame:
    """(n, rand): agreement of pairs, from the contingency counts; sums in decimals, which don't overflow."""
    big = lambda c: F.col(c).cast("decimal(38,0)") * (F.col(c) - 1) / 2
    cells = pairs.where(f"{a} IS NOT NULL AND {b} IS NOT NULL").groupBy(a, b).agg(F.count("*").alias("n"))
    both = cells.agg(F.sum(big("n")).alias("nij"), F.sum("n").alias("total"))
    rows = cells.groupBy(a).agg(F.sum("n").alias("n")).agg(F.sum(big("n")).alias("ni"))
    cols = cells.groupBy(b).agg(F.sum("n").alias("n")).agg(F.sum(big("n")).alias("nj"))
    one = both.join(F.broadcast(rows)).join(F.broadcast(cols))  # a row each
    every = F.col("total").cast("double") * (F.col("total") - 1) / 2
    return one.select(F.col("total").alias("n"), ((every + 2 * F.col("nij").cast("double") - F.col("ni").cast("double") - F.col("nj").cast("double")) / every).alias("rand"))


def rand_block(a: np.ndarray, b: np.ndarray) -> float:
    _, ia = np.unique(a, return_inverse=True)
    _, ib = np.unique(b, return_inverse=True)
    t = np.zeros((ia.max() + 1, ib.max() + 1))
    np.add.at(t, (ia, ib), 1)
    two = lambda x: (x * (x - 1) / 2).sum()
    n = len(a) * (len(a) - 1) / 2
    return float((n + 2 * two(t) - two(t.sum(1)) - two(t.sum(0))) / n)
