"""Measures of experiments as DataFrame operations on results(dataset, method, run, score, ...)."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

#: Critical values of the studentised range over root two at .05, for 2 to 10 methods.
NEMENYI_05 = [1.960, 2.343, 2.569, 2.728, 2.850, 2.949, 3.031, 3.102, 3.164]


def frobenius(k: np.ndarray, z: np.ndarray) -> tuple[float, float]:
    """(error, error as a part of the norm) of K - ZZᵀ."""
    e = float(np.linalg.norm(k - z @ z.T))
    return e, e / float(np.linalg.norm(k))


def frobenius_pairs(true: DataFrame, approx: DataFrame) -> DataFrame:
    """The same from (i, j, sim) rows of both: sqrt of the summed squared gaps."""
    a = approx.select("i", "j", F.col("sim").alias("near"))
    gap = true.join(a, ["i", "j"]).select(F.pow(F.col("sim") - F.col("near"), 2).alias("g"), F.pow("sim", 2).alias("s"))
    return gap.agg(F.sqrt(F.sum("g")).alias("error"), F.sqrt(F.sum("g") / F.sum("s")).alias("relative"))


def normalised_accuracy(errors: DataFrame) -> DataFrame:
    """accuracy = 1 - error scaled to 0..1 over the methods of a dataset (1 where all are equal)."""
    w = W.partitionBy("dataset")
    lo, hi = F.min("score").over(w), F.max("score").over(w)
    return errors.withColumn("accuracy", F.when(hi > lo, 1 - (F.col("score") - lo) / (hi - lo)).otherwise(1.0))


def ranks(results: DataFrame, larger_is_better: bool = True) -> DataFrame:
    """results with rank: within a dataset, 1 the best, ties averaged."""
    s = F.col("score") if not larger_is_better else -F.col("score")
    w = W.partitionBy("dataset")
    low = F.rank().over(w.orderBy(s))
    same = F.count("*").over(W.partitionBy("dataset", "score"))
    return results.withColumn("rank", low + (same - 1) / 2.0)


def average_ranks(results: DataFrame, larger_is_better: bool = True) -> DataFrame:
    return ranks(results, larger_is_better).groupBy("method").agg(F.avg("rank").alias("avg_rank"), F.count("*").alias("datasets"))


def friedman(results: DataFrame, larger_is_better: bool = True) -> DataFrame:
    """(methods, datasets, chi2) of the test that all methods are alike."""
    a = average_ranks(results, larger_is_better).agg(F.count("*").alias("j"), F.max("datasets").alias("n"), F.sum(F.pow("avg_rank", 2)).alias("r2"))
    chi = 12 * F.col("n") / (F.col("j") * (F.col("j") + 1)) * (F.col("r2") - F.col("j") * F.pow(F.col("j") + 1, 2) / 4)
    return a.select(F.col("j").alias("methods"), F.col("n").alias("datasets"), chi.alias("chi2"))


def nemenyi_cd(methods: int, datasets: int) -> float:
    """Least difference of average ranks that is significant at 95 %."""
    return NEMENYI_05[methods - 2] * (methods * (methods + 1) / (6.0 * datasets)) ** 0.5


def cliques(avg: DataFrame, cd: float) -> DataFrame:
    """(method, avg_rank, last_rank): maximal runs of methods that the test doesn't tell apart, by their first method and the last rank in reach."""
    w = W.orderBy("avg_rank", "method")  # a row a method
    reach = F.max(F.when(F.col("b.avg_rank") <= F.col("a.avg_rank") + cd, F.col("b.avg_rank")))
    x = avg.alias("a").join(avg.alias("b"), F.col("b.avg_rank") >= F.col("a.avg_rank")).groupBy(F.col("a.method").alias("method"), F.col("a.avg_rank").alias("avg_rank")).agg(reach.alias("last_rank"))
    return x.withColumn("new", F.coalesce(F.col("last_rank") > F.lag("last_rank").over(w), F.lit(True))).where("new").drop("new")


def tested_ranks(results: DataFrame, larger_is_better: bool = True) -> DataFrame:
    """average_ranks() with the tests: chi2 of Friedman's, the critical difference cd, and for the first method of each clique its last rank."""
    avg = average_ranks(results, larger_is_better)
    one = friedman(results, larger_is_better).first()
    cd = nemenyi_cd(one["methods"], one["datasets"]) if one and 2 <= one["methods"] <= len(NEMENYI_05) + 1 else None
    out = avg.withColumns({"chi2": F.lit(one["chi2"] if one else None).cast("double"), "cd": F.lit(cd).cast("double")})
    if cd is None:
        return out.withColumn("clique_to", F.lit(None).cast("double"))
    return out.join(cliques(avg, cd).select("method", F.col("last_rank").alias("clique_to")), "method", "left")


def wilcoxon(results: DataFrame, a: str, b: str) -> DataFrame:
    """(n, w_plus, w_minus, z): signed ranks of paired scores of two methods, zeros dropped, variance corrected for ties; |z| > 2.576 at 99 %."""
    pair = results.where(F.col("method").isin(a, b)).groupBy("dataset").agg(F.max(F.when(F.col("method") == a, F.col("score"))).alias("x"), F.max(F.when(F.col("method") == b, F.col("score"))).alias("y"))
    d = pair.select((F.col("x") - F.col("y")).alias("d")).where("d <> 0").withColumn("ad", F.round(F.abs("d"), 12))
    low = F.rank().over(W.orderBy("ad"))  # a row a dataset
    same = F.count("*").over(W.partitionBy("ad"))
    r = d.withColumn("r", low + (same - 1) / 2.0).withColumn("t", (same * same - 1.0))
    s = r.agg(F.count("*").alias("n"), F.coalesce(F.sum(F.when(F.col("d") > 0, F.col("r"))), F.lit(0.0)).alias("w_plus"), F.coalesce(F.sum(F.when(F.col("d") < 0, F.col("r"))), F.lit(0.0)).alias("w_minus"), F.sum("t").alias("ties"))
    n = F.col("n")
    var = n * (n + 1) * (2 * n + 1) / 24.0 - F.col("ties") / 48.0
    return s.select("n", "w_plus", "w_minus", ((F.least("w_plus", "w_minus") - n * (n + 1) / 4.0) / F.sqrt(var)).alias("z"))
