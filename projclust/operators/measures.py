"""Accuracy measures of projected clusterings (published definitions).

``found`` and ``truth`` are relations ``id, cluster`` (a point may be in several
clusters; -1 is noise) with dictionaries ``cluster -> set of attributes``. Only the
contingency table, whose size doesn't depend on n, comes to the driver.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


@dataclass
class Contingency:
    found: dict[int, int]
    truth: dict[int, int]
    both: dict[tuple[int, int], int]


def contingency_df(found: DataFrame, truth: DataFrame) -> DataFrame:
    """``f, t, n``: shared points of each pair of clusters."""
    f = found.where("cluster >= 0").select("id", F.col("cluster").alias("f"))
    t = truth.where("cluster >= 0").select("id", F.col("cluster").alias("t"))
    return f.join(t, "id").groupBy("f", "t").agg(F.count("*").alias("n"))


def contingency(found: DataFrame, truth: DataFrame) -> Contingency:
    sizes = lambda df: {r["cluster"]: r["count"] for r in df.where("cluster >= 0").groupBy("cluster").count().collect()}
    return Contingency(sizes(found), sizes(truth), {(r["f"], r["t"]): r["n"] for r in contingency_df(found, truth).collect()})


def e4sc(c: Contingency, f_attrs: dict[int, set[int]], t_attrs: dict[int, set[int]]) -> float:
    """Harmonic mean of the average best F score over sub-objects in both directions."""
    if not c.found or not c.truth:
        return 0.0

    def pair(f: int, t: int) -> float:
        shared = c.both.get((f, t), 0) * len(f_attrs[f] & t_attrs[t])
        size = c.found[f] * len(f_attrs[f]) + c.truth[t] * len(t_attrs[t])
        return 2 * shared / size if size else 0.0

    a = np.mean([max(pair(f, t) for t in c.truth) for f in c.found])
    b = np.mean([max(pair(f, t) for f in c.found) for t in c.truth])
    return float(2 * a * b / (a + b)) if a + b else 0.0


def f1_objects(c: Contingency) -> float:
    """Mean F1 of hidden clusters against the union of found clusters mapped to them."""
    if not c.truth:
        return 0.0
    home = {f: max(c.truth, key=lambda t: (c.both.get((f, t), 0), -t)) for f in c.found}
    out = []
    for t, size in c.truth.items():
        mine = [f for f in c.found if home[f] == t and c.both.get((f, t), 0)]
        shared, total = sum(c.both.get((f, t), 0) for f in mine), sum(c.found[f] for f in mine)
        out.append(2 * shared / (total + size) if total + size else 0.0)
    return float(np.mean(out))


def _subobjects(rel: DataFrame, attrs: dict[int, set[int]]) -> DataFrame:
    spark = rel.sparkSession
    own = spark.createDataFrame([(c, a) for c, s in attrs.items() for a in sorted(s)], "cluster int, attr int")
    return rel.where("cluster >= 0").join(F.broadcast(own), "cluster").groupBy("id", "attr").agg(F.count("*").alias("n"))


def union_and_overlap(found: DataFrame, truth: DataFrame, f_attrs, t_attrs) -> tuple[int, int]:
    """Sub-objects in the union and in the intersection, with multiplicity."""
    a = _subobjects(found, f_attrs).withColumnRenamed("n", "x")
    b = _subobjects(truth, t_attrs).withColumnRenamed("n", "y")
    r = a.join(b, ["id", "attr"], "full").select(F.coalesce("x", F.lit(0)).alias("x"), F.coalesce("y", F.lit(0)).alias("y")).agg(F.sum(F.greatest("x", "y")), F.sum(F.least("x", "y"))).first()
    return int(r[0] or 0), int(r[1] or 0)


def rnia(union: int, overlap: int) -> float:
    return (union - overlap) / union if union else 0.0


def best_matching(weights: np.ndarray) -> float:
    """Largest total weight of a one-to-one matching (Hungarian method)."""
    n = max(weights.shape) if weights.size else 0
    if not n:
        return 0.0
    cost = np.zeros((n, n))
    cost[: weights.shape[0], : weights.shape[1]] = -weights
    u, v, match = np.zeros(n + 1), np.zeros(n + 1), np.zeros(n + 1, int)
    for i in range(1, n + 1):
        match[0], j0 = i, 0
        least, used, way = np.full(n + 1, np.inf), np.zeros(n + 1, bool), np.zeros(n + 1, int)
        while True:
            used[j0] = True
            i0 = match[j0]
            free = ~used[1:]
            now = cost[i0 - 1] - u[i0] - v[1:]
            better = free & (now < least[1:])
            least[1:][better], way[1:][better] = now[better], j0
            j1 = int(np.argmin(np.where(free, least[1:], np.inf))) + 1
            delta = least[j1]
            u[match[used]] += delta
            v[used] -= delta
            least[~used] -= delta
            j0 = j1
            if match[j0] == 0:
                break
        while j0:
            match[j0], j0 = match[way[j0]], way[j0]
    return float(-sum(cost[match[j] - 1, j - 1] for j in range(1, n + 1)))


def ce(c: Contingency, f_attrs, t_attrs, union: int) -> float:
    """Share of the union outside the best one-to-one matching of clusters."""
    fs, ts = sorted(c.found), sorted(c.truth)
    w = np.array([[c.both.get((f, t), 0) * len(f_attrs[f] & t_attrs[t]) for t in ts] for f in fs], float).reshape(len(fs), len(ts))
    return (union - best_matching(w)) / union if union else 0.0


def label_accuracy(found: DataFrame, labels: DataFrame) -> DataFrame:
    """``accuracy``: clusters predict their majority label, outliers the global one."""
    joined = labels.select("id", "label").join(found.select("id", "cluster"), "id", "left").fillna(-1, ["cluster"])
    counts = joined.groupBy("cluster", "label").agg(F.count("*").alias("n"))
    overall = counts.groupBy("label").agg(F.sum("n").alias("n")).orderBy(F.desc("n"), "label").limit(1).select(F.col("label").alias("common"))
    best = counts.where("cluster >= 0").withColumn("at", F.row_number().over(Window.partitionBy("cluster").orderBy(F.desc("n"), "label"))).where("at = 1").select("n")
    rest = counts.where("cluster < 0").join(F.broadcast(overall), F.col("label") == F.col("common")).select("n")
    return best.union(rest).agg(F.sum("n").alias("good")).join(counts.agg(F.sum("n").alias("total"))).select(F.round(F.coalesce("good", F.lit(0)) / F.col("total"), 6).alias("accuracy"))
