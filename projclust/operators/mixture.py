"""Gaussian mixture in the relevant attributes: start from cores, EM, assignment.

Every pass is one scan: tasks send weighted moments around the previous means (two
passes of the usual form in one), the driver solves. The model is broadcast; no plan
grows with the iterations.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from projclust.session import numbers_only, ship_package


#: Numbers in a slice of the products over all components.
SLICE = 1 << 17
#: Components up to which each has a product of its own.
FEW = 16


@dataclass
class Mixture:
    weights: np.ndarray
    means: np.ndarray
    covs: np.ndarray
    attrs: list[str]
    loglik: list[float] = field(default_factory=list)
    iterations: int = 0

    def distances(self, x: np.ndarray) -> np.ndarray:
        """Squared Mahalanobis distance to each component: all factors in one product, in
        slices of rows that stay in the cache."""
        k, r = self.means.shape
        factors = np.linalg.inv(np.linalg.cholesky(self.covs))
        at = np.einsum("kij,kj->ki", factors, self.means - 0.5).ravel()
        factors = np.ascontiguousarray(factors.reshape(k * r, r).T)
        out, step = np.empty((len(x), k)), max(64, SLICE // (k * r))
        for i in range(0, len(x), step):
            z = ((x[i : i + step] - 0.5) @ factors - at).reshape(-1, k, r)
            np.einsum("nkr,nkr->nk", z, z, out=out[i : i + step])
        return out

    def log_joint(self, x: np.ndarray, weighted: bool = True) -> np.ndarray:
        r = x.shape[1]
        dets = np.array([2 * np.log(np.diag(np.linalg.cholesky(c))).sum() for c in self.covs])
        base = -0.5 * (self.distances(x) + r * np.log(2 * np.pi) + dets)
        return base + np.log(np.maximum(self.weights, 1e-300)) if weighted else base


def regular(cov: np.ndarray, ridge: float = 1e-6) -> np.ndarray:
    """A covariance that can be factored: a ridge of the mean variance where needed."""
    cov = (cov + cov.T) / 2
    size = max(float(np.trace(cov)) / len(cov), 1e-9)
    for step in (0, ridge, 100 * ridge, 1e-2, 1.0):
        try:
            made = cov + step * size * np.eye(len(cov))
            if np.linalg.eigvalsh(made)[0] > 1e-12 * size:
                return made
        except np.linalg.LinAlgError:
            continue
    return np.eye(len(cov)) * size


def moment_rows(x: np.ndarray, w: np.ndarray, shift: np.ndarray) -> np.ndarray:
    """Per component a row of W, Q, the weighted sum and scatter around ``shift``. Of many
    components: sums around one common point for all in one product, then moved."""
    k, r = w.shape[1], x.shape[1]
    if k <= FEW:
        few = np.zeros((k, 2 + r + r * r))
        few[:, 0], few[:, 1] = w.sum(axis=0), np.einsum("nk,nk->k", w, w)
        step = max(64, SLICE // (4 * r))
        for i in range(0, len(x), step):
            part, own = x[i : i + step], w[i : i + step]
            for c in range(k):
                y = part - shift[c]
                z = y * own[:, c : c + 1]
                few[c, 2 : 2 + r] += z.sum(axis=0)
                few[c, 2 + r :] += (z.T @ y).ravel()
        return few
    common = shift.mean(axis=0)
    y = x - common
    i, j = np.triu_indices(r)
    sums = w.T @ np.concatenate((y, y[:, i] * y[:, j]), axis=1)
    out = np.empty((k, 2 + r + r * r))
    out[:, 0], out[:, 1] = w.sum(axis=0), np.einsum("nk,nk->k", w, w)
    first, away = sums[:, :r], shift - common
    scatter = np.empty((k, r, r))
    scatter[:, i, j] = scatter[:, j, i] = sums[:, r:]
    cross = first[:, :, None] * away[:, None, :]
    scatter += out[:, 0, None, None] * away[:, :, None] * away[:, None, :] - cross - cross.transpose(0, 2, 1)
    out[:, 2 : 2 + r] = first - out[:, :1] * away
    out[:, 2 + r :] = scatter.reshape(k, r * r)
    return out


def solve_moments(rows: np.ndarray, shift: np.ndarray, unbiased: bool) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Weights, means and covariances from summed moment rows."""
    r = shift.shape[1]
    total, square = rows[:, 0], rows[:, 1]
    safe = np.maximum(total, 1e-300)
    delta = rows[:, 2 : 2 + r] / safe[:, None]
    covs = []
    for j in range(len(rows)):
        scatter = rows[j, 2 + r :].reshape(r, r) - np.outer(delta[j], delta[j]) * total[j]
        factor = total[j] / (total[j] ** 2 - square[j]) if unbiased and total[j] ** 2 > square[j] else 1 / safe[j]
        covs.append(regular(scatter * factor))
    return total, shift + delta, np.array(covs)


def moments(points: DataFrame, attrs: list[str], weigh, k: int, shift: np.ndarray, extra: list[str] | None = None) -> tuple[np.ndarray, float]:
    """Summed moment rows over all points, and the summed log-likelihood.

    ``weigh(batch, x)`` gives an (n, k) weight matrix and n log-likelihoods.
    """
    ship_package(points.sparkSession)
    width = 2 + len(attrs) + len(attrs) ** 2

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total, loglik = np.zeros((k, width)), 0.0
        for b in batches:
            if len(b):
                x = np.stack([b[a].to_numpy() for a in attrs], 1)
                w, ll = weigh(b, x)
                total += moment_rows(x, w, shift)
                loglik += float(ll)
        flat = np.append(total.ravel(), loglik)
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(len(flat), dtype=np.int32)), pa.array(flat)], ["pos", "v"])

    sums = points.select(*attrs, *(extra or [])).mapInArrow(run, "pos int, v double").groupBy("pos").agg(F.sum("v").alias("v"))
    flat = np.zeros(k * width + 1)
    with numbers_only(points.sparkSession):
        found = sums.collect()
    for r in found:  # k * r^2 numbers, whatever n is
        flat[r["pos"]] = r["v"]
    return flat[:-1].reshape(k, width), float(flat[-1])


def _core_weights(share: str, masks: np.ndarray | None):
    def weigh(b: pa.RecordBatch, x: np.ndarray, k: int) -> np.ndarray:
        w = np.zeros((len(x), k))
        if masks is None:
            flags = b["cover"].flatten().is_valid().to_numpy(zero_copy_only=False).reshape(len(x), -1)
        else:
            flags = np.ones((len(x), k), bool)
            for i, m in enumerate(masks.T):
                flags &= (b[f"w{i}"].to_numpy()[:, None] & m) == m
        w[:, : flags.shape[1]] = flags
        if share != "each":
            w /= np.maximum(w.sum(axis=1, keepdims=True), 1.0)
        return w

    return weigh


def start(covered: DataFrame, attrs: list[str], k: int, share: str = "each", absorb: bool = True, masks: np.ndarray | None = None) -> Mixture:
    """Means and covariances of the support sets; then points of no core join the nearest
    core by Mahalanobis distance and both are computed again. ``covered`` has ``cover``,
    or the points' bit words if ``masks`` has those of each core (hundreds of cores cost
    little in that form)."""
    by_core = _core_weights(share, masks)
    own = ["cover"] if masks is None else [f"w{i}" for i in range(masks.shape[1])]
    shift = np.full((k, len(attrs)), 0.5)
    rows, _ = moments(covered, attrs, lambda b, x: (by_core(b, x, k), 0.0), k, shift, own)
    w, means, covs = solve_moments(rows, shift, unbiased=True)
    model = Mixture(w / max(w.sum(), 1e-300), means, covs, attrs)
    if absorb:

        def weigh(b: pa.RecordBatch, x: np.ndarray) -> tuple[np.ndarray, float]:
            w = by_core(b, x, k)
            lost = np.flatnonzero(w.sum(axis=1) == 0)
            if len(lost):
                w[lost, model.distances(x[lost]).argmin(axis=1)] = 1.0
            return w, 0.0

        rows, _ = moments(covered, attrs, weigh, k, means, own)
        w, new, covs = solve_moments(rows, means, unbiased=True)
        model = Mixture(w / max(w.sum(), 1e-300), new, covs, attrs)
    return model


def responsibilities(model: Mixture, x: np.ndarray) -> tuple[np.ndarray, float]:
    z = model.log_joint(x)
    top = z.max(axis=1, keepdims=True)
    e = np.exp(z - top)
    s = e.sum(axis=1, keepdims=True)
    return e / s, float((np.log(s) + top).sum())


def em_step(points: DataFrame, model: Mixture, n: int) -> Mixture:
    """One fused E and M step; components lighter than r + 1 points keep their shape."""
    rows, loglik = moments(points, model.attrs, lambda b, x: responsibilities(model, x), len(model.weights), model.means)
    return _updated(model, rows, loglik, n)


def _updated(model: Mixture, rows: np.ndarray, loglik: float, n: int) -> Mixture:
    w, means, covs = solve_moments(rows, model.means, unbiased=False)
    frozen = w < len(model.attrs) + 1
    means[frozen], covs[frozen] = model.means[frozen], model.covs[frozen]
    return Mixture(w / max(n, 1), means, covs, model.attrs, [*model.loglik, loglik / max(n, 1)], model.iterations + 1)


def fit(points: DataFrame, model: Mixture, n: int, max_iter: int = 10, tol: float = 1e-3) -> Mixture:
    for _ in range(max_iter):
        model = em_step(points, model, n)
        if len(model.loglik) > 1 and abs(model.loglik[-1] - model.loglik[-2]) < tol:
            break
    return model


def fit_local(x: np.ndarray, model: Mixture, max_iter: int = 10, tol: float = 1e-3) -> Mixture:
    """The same on a matrix."""
    for _ in range(max_iter):
        w, loglik = responsibilities(model, x)
        model = _updated(model, moment_rows(x, w, model.means), loglik, len(x))
        if len(model.loglik) > 1 and abs(model.loglik[-1] - model.loglik[-2]) < tol:
            break
    return model


def assign(points: DataFrame, model: Mixture, rule: str = "posterior", shape: Mixture | None = None, cut: float | None = None, extra: list[str] | None = None) -> DataFrame:
    """All columns of ``extra``, ``id``, the attributes and ``cluster``; with ``cut``
    points whose squared distance to their cluster (in ``shape``) is above it get -1."""
    ship_package(points.sparkSession)
    names = ["id", *dict.fromkeys([*(extra or []), *model.attrs])]
    kinds = dict(points.dtypes)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            x = np.stack([b[a].to_numpy() for a in model.attrs], 1) if len(b) else np.zeros((0, len(model.attrs)))
            own = model.log_joint(x, weighted=rule == "posterior").argmax(axis=1)
            if cut is not None:
                far = (shape or model).distances(x)[np.arange(len(x)), own] > cut
                own = np.where(far, -1, own)
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(own.astype(np.int32))], [*names, "cluster"])

    return points.select(*names).mapInArrow(run, ", ".join(f"{c} {kinds[c]}" for c in names) + ", cluster int")
