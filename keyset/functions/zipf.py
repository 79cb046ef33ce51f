"""The power-law model of key frequencies as column expressions, and its traffic predictions."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def ranked(freq: DataFrame, col: str = "cf") -> DataFrame:
    """(freq, rank, n): ranks from the histogram of distinct frequencies, so no sort of all terms."""
    hist = freq.groupBy(F.col(col).alias("freq")).agg(F.count(F.lit(1)).alias("n"))
    return hist.withColumn("rank", F.coalesce(F.sum("n").over(Window.orderBy(F.desc("freq")).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)) + 1)


def fit(freq: DataFrame, col: str = "cf") -> DataFrame:
    """(a, c, r2) by least squares on logarithms, each rank weighted by its number of terms."""
    h = ranked(freq, col).select(F.log(F.col("rank").cast("double")).alias("x"), F.log(F.col("freq").cast("double")).alias("y"), F.col("n").cast("double").alias("n"))
    s = h.agg(F.sum("n").alias("n"), F.sum(F.expr("n*x")).alias("sx"), F.sum(F.expr("n*y")).alias("sy"), F.sum(F.expr("n*x*x")).alias("sxx"), F.sum(F.expr("n*x*y")).alias("sxy"), F.sum(F.expr("n*y*y")).alias("syy"))
    slope = F.expr("(n*sxy - sx*sy) / (n*sxx - sx*sx)")
    return s.select((-slope).alias("a"), F.exp(F.expr("sy/n") - slope * F.expr("sx/n")).alias("c"), F.expr("pow(n*sxy - sx*sy, 2) / ((n*sxx - sx*sx) * (n*syy - sy*sy))").alias("r2"))


def rank_at(f, a, c) -> Column:
    return F.pow(F.lit(c) / F.lit(f), 1.0 / F.lit(a))


def _g(a: float) -> float:
    return (a - 1.0) / a


def p_very(f_very: Column | float, c: Column | float, a: float) -> Column:
    """Share of occurrences that are of very frequent terms (integral of the power law over ranks)."""
    g, f_very, c = F.lit(_g(a)), F.lit(f_very).cast("double"), F.lit(c).cast("double")
    return (1 - F.pow(f_very / c, g)) / (1 - F.pow(1.0 / c, g))


def p_frequent(f_rare: Column | float, f_very: Column | float, a: float) -> Column:
    """Share of frequent occurrences once the very frequent are gone."""
    f_rare, f_very = F.lit(f_rare).cast("double"), F.lit(f_very).cast("double")
    if a == 1.0:
        return F.log(f_very / f_rare) / F.log(f_very)
    g = F.lit(_g(a))
    return (1 - F.pow(f_rare / f_very, g)) / (1 - F.pow(1.0 / f_very, g))


def choose(n: int, k: int) -> int:
    from math import comb

    return comb(n, k)


def index_ratio(size: int, window: int, p: Column | float) -> Column:
    """Bound on postings for keys of a size, relative to all occurrences."""
    return F.lit(1.0) if size == 1 else F.pow(F.lit(p) if not isinstance(p, Column) else p, 2) * choose(window - 1, size - 1)


def n_keys(q: Column, s_max: int = 3) -> Column:
    """Non-empty subsets of up to s_max of q terms."""
    q = q.cast("double")
    return sum(((q if k == 1 else q * (q - 1) / 2 if k == 2 else q * (q - 1) * (q - 2) / 6) for k in range(1, min(s_max, 3) + 1)), F.lit(0.0))


def monthly(docs: Column, approach: str, queries: float = 1.5e6, per_doc: tuple[float, float] = (130.0, 5290.0), slope: float = 0.148, flat: float = 2535.0) -> Column:
    """Postings a month: indexing everything once, and answering the queries."""
    return docs * per_doc[0] + queries * slope * docs if approach == "term" else docs * per_doc[1] + queries * flat
