"""Relevant intervals: mark the fullest bins while the rest is uneven, then merge."""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from projclust.functions.stats import chi2_quantile


@dataclass(frozen=True, order=True)
class Interval:
    """Bins ``lo_bin..hi_bin`` of ``m`` on attribute number ``attr``."""

    attr: int
    lo_bin: int
    hi_bin: int
    m: int

    @property
    def width(self) -> float:
        return (self.hi_bin - self.lo_bin + 1) / self.m

    @property
    def lo(self) -> float:
        return (self.lo_bin - 1) / self.m

    @property
    def hi(self) -> float:
        return self.hi_bin / self.m


def mark_bins(counts: np.ndarray, alpha: float = 1e-3, min_effect: float = 0.0) -> np.ndarray:
    """Numbers (from 1) of the marked bins: fullest first, lowest number on ties, while
    the bins not yet marked are uneven (and, if asked, by an effect size)."""
    order = np.lexsort((np.arange(len(counts)), -counts))
    c = counts[order].astype(float)
    s1, s2 = np.cumsum(c[::-1])[::-1], np.cumsum(c[::-1] ** 2)[::-1]
    n_marked = 0
    for i in range(len(c) - 1):
        left = len(c) - i
        if s1[i] <= 0:
            break
        stat = left * s2[i] / s1[i] - s1[i]
        if stat <= chi2_quantile(1 - alpha, left - 1) or (min_effect > 0 and math.sqrt(stat / s1[i]) < min_effect):
            break
        n_marked += 1
    return np.sort(order[:n_marked]) + 1


def merge(attr: int, marked: np.ndarray, m: int) -> list[Interval]:
    """Runs of adjacent marked bins; none if all bins are marked."""
    if len(marked) == 0 or len(marked) == m:
        return []
    cut = np.flatnonzero(np.diff(marked) > 1)
    first, last = np.concatenate(([0], cut + 1)), np.concatenate((cut, [len(marked) - 1]))
    return [Interval(attr, int(marked[a]), int(marked[b]), m) for a, b in zip(first, last, strict=True)]


def relevant_intervals(hist: np.ndarray | list[np.ndarray], alpha: float = 1e-3, min_effect: float = 0.0) -> list[Interval]:
    return [i for a, row in enumerate(hist) for i in merge(a, mark_bins(row, alpha, min_effect), len(row))]


def critical_values(spark, most: int, alpha: float = 1e-3) -> DataFrame:
    """``df, value`` for 1..most degrees of freedom."""
    return spark.createDataFrame([(k, chi2_quantile(1 - alpha, k)) for k in range(1, most + 1)], "df int, value double")


def marked_bins_df(hist: DataFrame, m: int, alpha: float = 1e-3) -> DataFrame:
    """The marking loop as one query: ``attr, bin, n`` of marked bins. ``hist`` must hold
    every bin 1..m. For each bin in descending order the suffix sums give the statistic
    of what is left; marked are the bins before the first even rest."""
    by = Window.partitionBy("attr").orderBy(F.desc("n"), "bin")
    rest = by.rowsBetween(0, Window.unboundedFollowing)
    h = hist.select("attr", "bin", "n", F.row_number().over(by).alias("at"), F.sum("n").over(rest).cast("double").alias("s1"), F.sum(F.col("n") * F.col("n")).over(rest).cast("double").alias("s2"))
    h = h.withColumn("df", F.lit(m) - F.col("at"))
    crit = critical_values(hist.sparkSession, max(1, m - 1), alpha)
    uneven = (F.col("s1") > 0) & ((F.col("df") + 1) * F.col("s2") / F.col("s1") - F.col("s1") > F.col("value"))
    h = h.join(F.broadcast(crit), "df", "left").withColumn("even", F.when(F.coalesce(uneven, F.lit(False)), 0).otherwise(1))
    h = h.withColumn("evens", F.sum("even").over(by.rowsBetween(Window.unboundedPreceding, 0)))
    return h.where("evens = 0").select("attr", "bin", "n")


def intervals_df(marked: DataFrame, m: int) -> DataFrame:
    """Gaps and islands over marked bins: ``attr, lo_bin, hi_bin, n``."""
    w = Window.partitionBy("attr").orderBy("bin")
    runs = marked.withColumn("island", F.col("bin") - F.row_number().over(w)).groupBy("attr", "island").agg(F.min("bin").alias("lo_bin"), F.max("bin").alias("hi_bin"), F.sum("n").alias("n"))
    return runs.where(F.col("hi_bin") - F.col("lo_bin") + 1 < m).drop("island")


def full_hist(hist: DataFrame, d: int, m: int) -> DataFrame:
    """The histogram with its empty bins."""
    grid = hist.sparkSession.range(d * m).select((F.col("id") / m).cast("int").alias("attr"), (F.col("id") % m + 1).cast("int").alias("bin"))
    return grid.join(hist, ["attr", "bin"], "left").fillna(0, ["n"])
