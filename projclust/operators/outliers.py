"""Outlier removal: naive, ball (block or exact medians), ellipsoid by resampling."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from projclust.functions.stats import chi2_quantile
from projclust.operators.mixture import Mixture, assign, moments, solve_moments
from projclust.operators.points import block_of
from projclust.session import numbers_only, ship_package, written


def cutoff(r: int, alpha: float = 1e-3, squared: bool = True) -> float:
    """Bound for the squared distance; the literal reading bounds the distance itself."""
    q = chi2_quantile(1 - alpha, r)
    return q if squared else q * q


def naive(points: DataFrame, model: Mixture, alpha: float = 1e-3, rule: str = "posterior", extra: list[str] | None = None, squared: bool = True) -> DataFrame:
    return assign(points, model, rule, model, cutoff(len(model.attrs), alpha, squared), extra)


#: Rows of a block of the block medians.
BLOCK_ROWS = 100_000


def ball_centres(assigned: DataFrame, attrs: list[str], blocks: int = 16) -> dict[int, tuple[np.ndarray, float]]:
    """Per cluster the centre (medians by attribute) and radius (median distance), each
    the median over deterministic blocks; one block gives the exact medians. A task holds
    one block and finds its medians and distances at once, so one shuffle does."""
    if blocks <= 1:
        return exact_centres(assigned, attrs)
    ship_package(assigned.sparkSession)

    def medians(t: pa.Table) -> pa.Table:
        own = t["cluster"].to_numpy()
        x = np.stack([t[a].to_numpy() for a in attrs], 1)
        rows = []
        for c in np.unique(own):
            z = x[own == c]
            centre = np.median(z, axis=0)
            rows.append((int(c), float(np.median(np.sqrt(((z - centre) ** 2).sum(axis=1)))), *centre.tolist()))
        return pa.table([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), [pa.int32(), *[pa.float64()] * (1 + len(attrs))], strict=True)], names=["cluster", "radius", *attrs])

    dealt = assigned.where("cluster >= 0").select(block_of(F.col("id"), blocks).alias("block"), "cluster", *attrs)
    each = dealt.groupBy("block").applyInArrow(medians, ", ".join(["cluster int", "radius double", *[f"{a} double" for a in attrs]]))
    both = each.groupBy("cluster").agg(*[F.percentile(c, 0.5).alias(c) for c in ("radius", *attrs)])
    return {r["cluster"]: (np.array([r[a] for a in attrs]), r["radius"]) for r in both.collect()}


def exact_centres(assigned: DataFrame, attrs: list[str]) -> dict[int, tuple[np.ndarray, float]]:
    """The exact medians, by aggregates whose buffers grow with the distinct values."""
    dealt = assigned.where("cluster >= 0").select("cluster", F.lit(0).alias("block"), *attrs)
    centre = dealt.groupBy("block", "cluster").agg(*[F.percentile(a, 0.5).alias(f"c_{a}") for a in attrs])
    square = sum((F.pow(F.col(a) - F.col(f"c_{a}"), 2) for a in attrs), F.lit(0.0))
    radius = dealt.join(F.broadcast(centre), ["block", "cluster"]).groupBy("block", "cluster").agg(F.percentile(F.sqrt(square), 0.5).alias("radius"))
    both = centre.join(radius, ["block", "cluster"]).groupBy("cluster").agg(F.percentile("radius", 0.5).alias("radius"), *[F.percentile(f"c_{a}", 0.5).alias(a) for a in attrs])
    return {r["cluster"]: (np.array([r[a] for a in attrs]), r["radius"]) for r in both.collect()}


def chi2_consistency(r: int) -> float:
    """Factor that undoes the shrinking of a covariance taken from the inner half."""
    from projclust.functions.stats import _gamma_p

    q = chi2_quantile(0.5, r)
    return 0.5 / max(1e-9, _gamma_p(r / 2 + 1, q / 2))


def ball_model(assigned: DataFrame, model: Mixture, blocks: int = 16, consistency: bool = False) -> Mixture:
    """Means and covariances of the points within each cluster's ball."""
    attrs, k = model.attrs, len(model.weights)
    balls = ball_centres(assigned, attrs, blocks)
    centre = np.stack([balls[j][0] if j in balls else model.means[j] for j in range(k)])
    radius = np.array([balls[j][1] if j in balls else 0.0 for j in range(k)])

    def weigh(b, x):
        own = b["cluster"].to_numpy()
        w = np.zeros((len(x), k))
        some = np.flatnonzero(own >= 0)
        near = np.sqrt(((x[some] - centre[own[some]]) ** 2).sum(axis=1)) <= radius[own[some]] + 1e-15
        w[some[near], own[some[near]]] = 1.0
        return w, 0.0

    rows, _ = moments(assigned, attrs, weigh, k, centre, ["cluster"])
    w, means, covs = solve_moments(rows, centre, unbiased=True)
    small = w < len(attrs) + 1
    means[small], covs[small] = model.means[small], model.covs[small]
    if consistency:
        covs[~small] *= chi2_consistency(len(attrs))
    return Mixture(model.weights, means, covs, attrs, model.loglik, model.iterations)


def flag(assigned: DataFrame, shape: Mixture, alpha: float = 1e-3, squared: bool = True) -> DataFrame:
    """``cluster`` set to -1 where the squared distance to its shape is above the bound."""
    r, attrs = len(shape.attrs), shape.attrs
    inverse = [np.linalg.inv(c) for c in shape.covs]
    cases = F.lit(None).cast("double")
    for k in range(len(shape.weights)):
        d = [F.col(a) - float(shape.means[k][i]) for i, a in enumerate(attrs)]
        form = F.lit(0.0)
        for i in range(r):
            for j in range(i, r):
                form = form + float(inverse[k][i, j] * (1 if i == j else 2)) * d[i] * d[j]
        cases = F.when(F.col("cluster") == k, form).otherwise(cases)
    return assigned.withColumn("cluster", F.when(cases > cutoff(r, alpha, squared), F.lit(-1)).otherwise(F.col("cluster")))


def cut_off(assigned: DataFrame, shape: Mixture, alpha: float = 1e-3, squared: bool = True) -> DataFrame:
    """``flag`` in vectorised tasks: each point is compared with its own cluster's shape
    only, so assigned points aren't scored again."""
    ship_package(assigned.sparkSession)
    most, names, kinds = cutoff(len(shape.attrs), alpha, squared), assigned.columns, dict(assigned.dtypes)
    roots = [np.linalg.cholesky(c) for c in shape.covs]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            own = b["cluster"].to_numpy().copy()
            x = np.stack([b[a].to_numpy() for a in shape.attrs], 1) if len(b) else np.zeros((0, len(shape.attrs)))
            for k, root in enumerate(roots):
                mine = np.flatnonzero(own == k)
                if len(mine):
                    far = (np.linalg.solve(root, (x[mine] - shape.means[k]).T) ** 2).sum(axis=0) > most
                    own[mine[far]] = -1
            yield pa.RecordBatch.from_arrays([pa.array(own.astype(np.int32)) if c == "cluster" else b[c] for c in names], names)

    return assigned.mapInArrow(run, ", ".join(f"{c} {kinds[c]}" for c in names))


def ball(points: DataFrame, model: Mixture, blocks: int = 16, alpha: float = 1e-3, exact: bool = False, consistency: bool = False, extra: list[str] | None = None) -> DataFrame:
    """The points are assigned once, in a written table; centres, moments and the cut all
    read that. What the cut leaves is written too, as inspection and measures scan it."""
    with numbers_only(points.sparkSession):
        assigned = written(assign(points, model, extra=extra), "ball-assigned", dictionary=False)
        shape = ball_model(assigned, model, 1 if exact else blocks, consistency)
        return written(cut_off(assigned, shape, alpha), "ball-cut", dictionary=False)


def ellipsoid(points: DataFrame, model: Mixture, sample: int = 4_000, trials: int = 500, seed: int = 1, alpha: float = 1e-3, extra: list[str] | None = None, finalists: int = 10) -> DataFrame:
    """Smallest ellipsoid that holds half of a cluster, by resampling.

    About ``sample`` points of each cluster (all of a smaller one), by the hash of the id,
    come to the driver for the trials; of the ``finalists`` best trials of each cluster the
    median distance, and so the volume, is taken over all members in Spark. A cluster of
    fewer than 4 (r + 1) members keeps the mixture's covariance.
    """
    rng = np.random.default_rng(seed)
    assigned = written(assign(points, model, extra=extra), "ellipsoid-assigned")
    sizes = {r["cluster"]: r["count"] for r in assigned.groupBy("cluster").count().collect()}
    most = F.lit(0)
    for k, n in sizes.items():
        most = F.when(F.col("cluster") == k, F.lit(min(1 << 20, (sample << 20) // max(n, 1) + 1))).otherwise(most)
    rows = assigned.where(F.pmod(F.xxhash64("id"), F.lit(1 << 20)) < most).select("cluster", *model.attrs).toPandas()
    means, covs, r = model.means.copy(), model.covs.copy(), len(model.attrs)
    tried: dict[int, list[tuple[float, np.ndarray, np.ndarray]]] = {}
    for k in range(len(model.weights)):
        x = rows.loc[rows["cluster"] == k, model.attrs].to_numpy()
        if sizes.get(k, 0) < 4 * (r + 1) or len(x) <= r + 1:
            continue
        tried[k] = []
        for _ in range(trials):
            pick = x[rng.choice(len(x), r + 1, replace=False)]
            m, c = pick.mean(axis=0), np.cov(pick.T).reshape(r, r)
            try:
                root = np.linalg.cholesky(c)
            except np.linalg.LinAlgError:
                continue
            half = np.median((np.linalg.solve(root, (x - m).T) ** 2).sum(axis=0))
            tried[k].append((np.linalg.slogdet(c)[1] + r * np.log(max(half, 1e-300)), m, c))
        tried[k] = sorted(tried[k], key=lambda t: t[0])[:finalists]
    halves = _median_distances(assigned, model.attrs, {k: [(m, c) for _, m, c in t] for k, t in tried.items()}, finalists)
    for k, t in tried.items():
        volume = [np.linalg.slogdet(c)[1] + r * np.log(max(h, 1e-300)) for (_, _, c), h in zip(t, halves[k], strict=True)]
        if volume:
            best = int(np.argmin(volume))
            means[k], covs[k] = t[best][1], t[best][2] * halves[k][best] / chi2_quantile(0.5, r)
    return cut_off(assigned, Mixture(model.weights, means, covs, model.attrs), alpha)


def _median_distances(assigned: DataFrame, attrs: list[str], shapes: dict[int, list[tuple[np.ndarray, np.ndarray]]], most: int) -> dict[int, list[float]]:
    """Over all members of each cluster the median squared distance to each of its shapes."""
    roots = {k: [(m, np.linalg.cholesky(c)) for m, c in own] for k, own in shapes.items()}

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            own, x = b["cluster"].to_numpy(), np.stack([b[a].to_numpy() for a in attrs], 1)
            for k, trials in roots.items():
                z = x[own == k]
                if len(z) and trials:
                    d = [(np.linalg.solve(root, (z - m).T) ** 2).sum(axis=0) for m, root in trials]
                    d += [np.full(len(z), np.nan)] * (most - len(d))
                    yield pa.RecordBatch.from_arrays([pa.array(np.full(len(z), k, np.int32)), *map(pa.array, d)], ["cluster", *[f"d{i}" for i in range(most)]])

    far = assigned.select("cluster", *attrs).mapInArrow(run, ", ".join(["cluster int", *[f"d{i} double" for i in range(most)]]))
    rows = far.groupBy("cluster").agg(*[F.percentile_approx(f"d{i}", 0.5, 100_000).alias(f"d{i}") for i in range(most)]).collect()
    found = {r["cluster"]: [r[f"d{i}"] for i in range(len(shapes[r["cluster"]]))] for r in rows}
    return {k: found.get(k, []) for k in shapes}
