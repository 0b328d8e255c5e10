"""Operators that prepare series, as JVM expressions on array columns."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W


def total(v: Column) -> Column:
    return F.aggregate(v, F.lit(0.0), lambda a, x: a + x)


def znormalize(x: DataFrame, ddof: int = 0, column: str = "values") -> DataFrame:
    """Mean 0 and standard deviation 1 for each series; constant ones become zeros."""
    v = F.col(column)
    mean = total(v) / F.size(v)
    x = x.withColumn("__mean", mean)
    x = x.withColumn("__c", F.transform(v, lambda p: p - F.col("__mean")))
    x = x.withColumn("__s", F.sqrt(F.aggregate("__c", F.lit(0.0), lambda a, p: a + p * p) / F.greatest(F.lit(1), F.size(v) - ddof)))
    flat = F.col("__s") <= 1e-12 * F.greatest(F.lit(1.0), F.array_max(F.transform(v, F.abs)))
    return x.withColumn(column, F.transform("__c", lambda p: F.when(flat, 0.0).otherwise(p / F.col("__s")))).drop("__mean", "__c", "__s")


def resample(x: DataFrame, m: int, column: str = "values") -> DataFrame:
    """Linear interpolation of each series at m evenly spaced places; one point becomes a constant series."""
    v = F.col(column)
    at = lambda p: p * (F.size(v) - 1) / float(max(1, m - 1))
    low = lambda p: F.floor(at(p)).cast("int")
    part = lambda p: at(p) - low(p)
    value = lambda p: F.get(v, low(p)) * (1 - part(p)) + F.get(v, F.least(low(p) + 1, F.size(v) - 1)) * part(p)
    return x.withColumn(column, F.transform(F.sequence(F.lit(0), F.lit(m - 1)), value))


def fill_gaps(x: DataFrame, key: str, pos: str, value: str, method: str = "linear") -> DataFrame:
    """Null values of long rows (key, pos, value) filled: ``zero``, ``locf`` (last known; leading gaps stay null) or ``linear`` (ends as locf and its reverse)."""
    if method == "zero":
        return x.withColumn(value, F.coalesce(F.col(value), F.lit(0.0)))
    back = W.partitionBy(key).orderBy(pos).rowsBetween(W.unboundedPreceding, 0)
    last = F.last(value, True).over(back)
    if method == "locf":
        return x.withColumn(value, last)
    fore = W.partitionBy(key).orderBy(pos).rowsBetween(0, W.unboundedFollowing)
    known = F.when(F.col(value).isNotNull(), F.col(pos))
    p0, p1, v1 = F.last(known, True).over(back), F.first(known, True).over(fore), F.first(value, True).over(fore)
    between = last + (v1 - last) * (F.col(pos) - p0) / (p1 - p0)
    return x.withColumn(value, F.when(F.col(value).isNotNull(), F.col(value)).otherwise(F.coalesce(between, last, v1)))


def differences(v: Column) -> Column:
    return F.transform(F.sequence(F.lit(1), F.size(v) - 1), lambda i: F.get(v, i) - F.get(v, i - 1))


def paa(x: DataFrame, k: int, column: str = "values", out: str = "z") -> DataFrame:
    """Means of k segments; a point on an edge counts to both by its parts."""
    v = F.col(column)
    w = F.size(v) / float(k)

    def mean(i: Column) -> Column:
        lo, hi = i * w, (i + 1) * w
        part = lambda p: F.greatest(F.lit(0.0), F.least(p + 1, hi) - F.greatest(p, lo))
        return F.aggregate(F.transform(v, lambda y, p: y * part(p)), F.lit(0.0), lambda a, y: a + y) / w

    return x.withColumn(out, F.transform(F.sequence(F.lit(0), F.lit(k - 1)), mean))


#: Breakpoints that cut the standard normal into parts of equal weight, by number of letters.
NORMAL_BREAKS = {
    3: [-0.43, 0.43], 4: [-0.67, 0.0, 0.67], 5: [-0.84, -0.25, 0.25, 0.84], 6: [-0.97, -0.43, 0.0, 0.43, 0.97], 7: [-1.07, -0.57, -0.18, 0.18, 0.57, 1.07],
    8: [-1.15, -0.67, -0.32, 0.0, 0.32, 0.67, 1.15], 9: [-1.22, -0.76, -0.43, -0.14, 0.14, 0.43, 0.76, 1.22], 10: [-1.28, -0.84, -0.52, -0.25, 0.0, 0.25, 0.52, 0.84, 1.28],
}


def sax(x: DataFrame, k: int, alphabet: int = 4, column: str = "values", out: str = "word") -> DataFrame:
    """Letters of the segment means of a z-normalised series."""
    x = paa(x, k, column, "__paa")
    breaks = NORMAL_BREAKS[alphabet]
    letter = lambda p: F.substring(F.lit("abcdefghij"), sum(((p >= b).cast("int") for b in breaks), F.lit(1)), F.lit(1))
    return x.withColumn(out, F.array_join(F.transform("__paa", letter), "")).drop("__paa")


def haar(x: DataFrame, k: int, column: str = "values", out: str = "z") -> DataFrame:
    """The first k orthonormal Haar coefficients, coarse ones first; lengths that aren't a power of two are zero-padded."""
    from .reductions import reduce_rows

    return reduce_rows(x, "haar", k, column, out)


def envelope(x: DataFrame, window: float, column: str = "values") -> DataFrame:
    """upper and lower: largest and smallest value within the window around each point."""
    v = F.col(column)
    w = F.ceil(F.lit(window) * F.size(v) - 1e-9).cast("int")
    near = lambda p: F.slice(v, F.greatest(F.lit(1), p + 1 - w), F.least(F.size(v), p + 1 + w) - F.greatest(F.lit(1), p + 1 - w) + 1)
    at = F.sequence(F.lit(0), F.size(v) - 1)
    return x.withColumn("upper", F.transform(at, lambda p: F.array_max(near(p)))).withColumn("lower", F.transform(at, lambda p: F.array_min(near(p))))


def squared_gap(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: (x - y) * (x - y)), F.lit(0.0), lambda s, x: s + x)


def keogh(value: Column, upper: Column, lower: Column) -> Column:
    """Lower bound of warping in the envelope's window."""
    over = F.zip_with(value, upper, lambda c, u: F.pow(F.greatest(c - u, F.lit(0.0)), 2))
    under = F.zip_with(value, lower, lambda c, low: F.pow(F.greatest(low - c, F.lit(0.0)), 2))
    return F.sqrt(F.aggregate(F.zip_with(over, under, lambda a, b: a + b), F.lit(0.0), lambda s, x: s + x))
