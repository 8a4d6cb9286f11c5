"""Attribute inspection and interval tightening of clusters."""

from __future__ import annotations

from contextlib import nullcontext
from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from projclust.functions.stats import bins_cuberoot, expected_given, is_significant
from projclust.operators import wide
from projclust.operators.cores import cover_count, first_cover
from projclust.operators.hist import collected_by
from projclust.operators.intervals import Interval, relevant_intervals
from projclust.operators.support import WORD_BITS, covers, word_columns
from projclust.session import numbers_only, written


@dataclass(frozen=True)
class Proposal:
    """An additional interval of a cluster, and how far above even its bins are."""

    cluster: int
    interval: Interval
    excess: float


def cluster_histograms(rows: DataFrame, attrs: list[str], sizes: dict[int, int]) -> dict[int, np.ndarray]:
    """Histograms of each cluster (column ``cluster``), each with its own bin number."""
    if not sizes:
        return {}
    # no filter on the cluster here: it would be pushed down and repeat what computes it
    long = rows.select("cluster", F.posexplode(F.array(*attrs)).alias("attr", "x"))
    m = F.get(F.array(*[F.lit(sizes.get(c, 1)) for c in range(max(sizes) + 1)]), F.col("cluster"))
    hist = long.groupBy("cluster", "attr", F.greatest(F.lit(1), F.ceil(F.col("x") * m)).cast("int").alias("bin")).agg(F.count("*").alias("n"))
    return collected_by(hist, "cluster", len(attrs), sizes)


def unique_members(covered: DataFrame, k: int) -> DataFrame:
    """Points that exactly one of ``k`` cores' support sets holds, with ``cluster``."""
    return covered.where(cover_count(k) == 1).withColumn("cluster", first_cover(k))


def propose(hists: dict[int, np.ndarray], own_attrs: dict[int, set[int]], alpha: float = 1e-3) -> list[Proposal]:
    """Per cluster and additional attribute the interval with the largest excess."""
    out = []
    for c, h in hists.items():
        best: dict[int, Proposal] = {}
        for i in relevant_intervals(h, alpha):
            if i.attr in own_attrs.get(c, set()):
                continue
            n = h[i.attr].sum()
            excess = h[i.attr, i.lo_bin - 1 : i.hi_bin].sum() - n * i.width
            if excess > 0 and (i.attr not in best or excess > best[i.attr].excess):
                best[i.attr] = Proposal(c, i, float(excess))
        out += sorted(best.values(), key=lambda p: (-p.excess, p.interval))
    return out


def prove_and_tighten(rows: DataFrame, attrs: list[str], proposals: list[Proposal], own_attrs: dict[int, set[int]], alpha: float, theta: float, prove: bool = True, method: str = "gauss", most: int = 200_000, members=None) -> dict[int, dict[int, tuple[float, float]]]:
    """Accepted attributes of each cluster with their tight bounds, in one scan.

    ``rows`` has ``cluster`` (one row for each membership). Rows are grouped by cluster and
    by which proposals hold them; each group keeps its count and extreme values. Proposals
    are accepted one at a time, each tested together with those already accepted (the new
    interval against the cluster as narrowed so far): on the driver while there are at
    most ``most`` groups, beyond that by one sum over the written groups for each place in
    the clusters' lists of proposals. With ``members`` the groups are made in Arrow batches
    (``wide.groups``).
    """
    if not own_attrs:
        return {}
    by: dict[int, list[Proposal]] = {c: [] for c in own_attrs}
    for p in proposals:
        if p.cluster in by:
            by[p.cluster].append(p)
    n_words = max(1, *(-(-len(ps) // WORD_BITS) for ps in by.values())) if prove else 0  # unproved, all are accepted
    names = [f"w{w}" for w in range(n_words)]
    used = sorted(set().union(*own_attrs.values(), (p.interval.attr for p in proposals)))
    if members:
        made = wide.groups(rows, attrs, {c: [p.interval for p in ps] if prove else [] for c, ps in by.items()}, used, members)
    else:
        words = [F.lit(0).cast("bigint")] * n_words
        for c, ps in by.items() if prove else ():
            for w, own in enumerate(word_columns([p.interval for p in ps], attrs) if ps else []):
                words[w] = F.when(F.col("cluster") == c, own).otherwise(words[w])
        stats = [f(attrs[a]).alias(f"{k}_{a}") for a in used for k, f in (("lo", F.min), ("hi", F.max))]
        made = rows.where("cluster >= 0").groupBy("cluster", *[w.alias(name) for w, name in zip(words, names, strict=True)]).agg(F.count("*").alias("n"), *stats)
    with numbers_only(rows.sparkSession) if members else nullcontext():
        grouped = written(made, "inspected")
    edges = {r["cluster"]: r for r in grouped.groupBy("cluster").agg(F.count("*").alias("groups"), *[f(f"{k}_{a}").alias(f"{k}_{a}") for a in used for k, f in (("lo", F.min), ("hi", F.max))]).collect()}
    taken = {c: [] for c in edges}
    if not prove:
        taken = {c: list(range(len(by[c]))) for c in edges}
    elif proposals:
        counts = _counted_here(grouped, names) if sum(r["groups"] for r in edges.values()) <= most else _counted_there(grouped, names)
        for k in range(max(map(len, by.values()))):
            at = {c: (taken[c], k) for c in edges if k < len(by[c])}
            for c, (base, now) in counts(at).items():
                if is_significant(now, expected_given(base, by[c][k].interval.width), alpha, theta, method):
                    taken[c].append(k)
    return {c: {a: (r[f"lo_{a}"], r[f"hi_{a}"]) for a in sorted(own_attrs[c] | {by[c][k].interval.attr for k in taken[c]})} for c, r in edges.items() if c in own_attrs}


Asked = dict[int, tuple[list[int], int]]


def _counted_here(grouped: DataFrame, names: list[str]):
    """Members that hold the accepted proposals, and those that hold one more, from groups
    on the driver."""
    table = grouped.select("cluster", "n", *names).toArrow()
    cluster, n = table["cluster"].to_numpy(), table["n"].to_numpy()
    words = np.stack([table[c].to_numpy() for c in names], 1) if len(n) else np.zeros((0, len(names)), np.int64)

    def counts(asked: Asked) -> dict[int, tuple[int, int]]:
        out = {}
        for c, (have, k) in asked.items():
            hit = cluster == c
            for x in have:
                hit &= (words[:, x // WORD_BITS] >> (x % WORD_BITS)) & 1 == 1
            out[c] = int(n[hit].sum()), int(n[hit & ((words[:, k // WORD_BITS] >> (k % WORD_BITS)) & 1 == 1)].sum())
        return out

    return counts


def _counted_there(grouped: DataFrame, names: list[str]):
    """The same by one conditional sum in Spark for each call."""

    def counts(asked: Asked) -> dict[int, tuple[int, int]]:
        base, now = F.lit(None).cast("boolean"), F.lit(None).cast("boolean")
        for c, (have, k) in asked.items():
            fit = covers(tuple(have), len(names))
            base = F.when(F.col("cluster") == c, fit).otherwise(base)
            now = F.when(F.col("cluster") == c, fit & covers((k,), len(names))).otherwise(now)
        sums = [F.coalesce(F.sum(F.when(x, F.col("n"))), F.lit(0)).alias(a) for a, x in (("base", base), ("now", now))]
        return {r["cluster"]: (r["base"], r["now"]) for r in grouped.where(F.col("cluster").isin(list(asked))).groupBy("cluster").agg(*sums).collect()}

    return counts


def tighten(rows: DataFrame, attrs: list[str]) -> DataFrame:
    """``cluster, attr, lo, hi``: smallest and largest value of members, partial and final."""
    stats = [f(a).alias(f"{k}_{a}") for a in attrs for k, f in (("lo", F.min), ("hi", F.max))]
    wide = rows.where("cluster >= 0").groupBy("cluster").agg(*stats)
    return wide.select("cluster", F.posexplode(F.array(*[F.struct(F.col(f"lo_{a}").alias("lo"), F.col(f"hi_{a}").alias("hi")) for a in attrs])).alias("attr", "b")).select("cluster", F.col("attr").cast("int"), "b.lo", "b.hi")


def blur_report(rows: DataFrame, attrs: list[str], tail: float = 0.01) -> DataFrame:
    """``cluster, attr, width, core_width, blur``: the part of a tight interval's width
    that the outer ``tail`` of members on each side is responsible for."""
    stats = [F.struct(F.min(a).alias("lo"), F.max(a).alias("hi"), F.percentile(a, tail).alias("p"), F.percentile(a, 1 - tail).alias("q")).alias(a) for a in attrs]
    wide = rows.where("cluster >= 0").groupBy("cluster").agg(*stats)
    flat = wide.select("cluster", F.posexplode(F.array(*attrs)).alias("attr", "b"))
    width, core = F.col("b.hi") - F.col("b.lo"), F.col("b.q") - F.col("b.p")
    return flat.select("cluster", F.col("attr").cast("int"), F.round(width, 6).alias("width"), F.round(core, 6).alias("core_width"), F.round(F.when(width > 0, 1 - core / width).otherwise(0.0), 6).alias("blur"))


def cluster_sizes(rows: DataFrame) -> dict[int, int]:
    return {r["cluster"]: r["count"] for r in rows.where("cluster >= 0").groupBy("cluster").count().collect()}


def bins_for(sizes: dict[int, int], n: int, rule: str = "cluster") -> dict[int, int]:
    return {c: bins_cuberoot(s if rule == "cluster" else n) for c, s in sizes.items() if s}
