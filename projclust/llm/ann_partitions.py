"""Approximate nearest neighbours by learned partitions.

Fit, on a sample of at most about ``sample`` vectors (a documented bound, ``SAMPLE`` or
48 a part if that is more; rows are taken by the hash of the vector): the exact neighbour
graph of the sample is cut into ``parts`` balanced parts (more for a larger table, see
``parts_for``) (median splits along random directions, then balanced moves to the
part that holds most neighbours), and a small classifier with one hidden layer learns
from a vector which parts its neighbours lie in. Held-out sample queries choose how many
of the most probable parts a query must visit for a recall of ``target``.

Index and search cover all rows: each row goes to its most probable part, each query to
its several most probable ones, and inner products in double precision rerank what lies
there. Parts and the queries that visit them are cut into blocks of ``block`` rows, and a
task sees one block of each, so a part that holds a third of all rows is spread out.

Candidates with tied scores go to the smaller vec_id: scores are summed in one fixed
order, so equal vectors have equal scores wherever they are computed.

Edge cases: vectors that are null, empty, zero, or hold a null or non-finite component,
rows with null vec_id, and rows whose length isn't the table's most common one take no
part; fewer than k candidates: all of them; repeated rows with one vec_id count once with
their best score; no queries, or an empty table, gives no rows; extra columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from projclust.llm.store import tidy
from projclust.session import ship_package, written

SAMPLE, PARTS, BLOCK, TARGET = 6000, 32, 4096, 0.96
#: Rows of a part that the number of parts aims at, and the bounds of parts.
PART_ROWS, MOST_PARTS = 32_768, 4096


def parts_for(n: int) -> int:
    """Parts for ``n`` rows: a power of two, so that parts don't grow with the table."""
    parts = PARTS
    while parts < MOST_PARTS and n > parts * PART_ROWS:
        parts *= 2
    return parts


def usable(vectors: DataFrame) -> DataFrame:
    """``vec_id, v`` (doubles) of the rows that take part."""
    rows = vectors.select(F.col("vec_id").cast("bigint"), F.col("embedding").cast("array<double>").alias("v")).where("vec_id is not null and v is not null and size(v) > 0")
    fine = F.forall("v", lambda x: F.coalesce(~F.isnan(x) & (F.abs(x) < float("inf")), F.lit(False))) & F.exists("v", lambda x: x != 0)
    rows = rows.where(fine)
    common = rows.groupBy(F.size("v").alias("n")).count().orderBy(F.desc("count"), "n").limit(1).collect()
    return rows.where(F.size("v") == (common[0]["n"] if common else 0))


@dataclass
class Router:
    """Most probable parts of a vector: softmax(tanh(x A + a) B + b)."""

    a: np.ndarray
    a0: np.ndarray
    b: np.ndarray
    b0: np.ndarray
    parts: int
    probes: int

    def scores(self, x: np.ndarray) -> np.ndarray:
        return np.tanh(x @ self.a + self.a0) @ self.b + self.b0

    def order(self, x: np.ndarray, n: int) -> np.ndarray:
        return np.argsort(-self.scores(x), axis=1, kind="stable")[:, :n]


def neighbours(x: np.ndarray, k: int, rows: np.ndarray | None = None) -> np.ndarray:
    """Exact k nearest by inner product among ``x``, without itself."""
    rows = np.arange(len(x)) if rows is None else rows
    out = np.empty((len(rows), k), np.int64)
    for i in range(0, len(rows), 512):
        s = x[rows[i : i + 512]] @ x.T
        s[np.arange(len(s)), rows[i : i + 512]] = -np.inf
        out[i : i + 512] = np.argpartition(-s, k - 1, axis=1)[:, :k]
    return out


def balanced_parts(x: np.ndarray, graph: np.ndarray, parts: int, rng: np.random.Generator, rounds: int = 12, slack: float = 0.05) -> np.ndarray:
    """A part for each node: balanced bisection, then balanced moves along edges."""
    part = np.zeros(len(x), np.int64)
    n = 1
    while n < parts:
        for p in range(n):
            own = np.flatnonzero(part == p)
            side = x[own] @ rng.standard_normal(x.shape[1])
            part[own[np.argsort(side, kind="stable")[len(own) // 2 :]]] += n
        n *= 2
    most = int(np.ceil(len(x) / parts * (1 + slack)))
    back = [graph.ravel(), np.repeat(np.arange(len(x)), graph.shape[1])]
    for _ in range(rounds):
        seen = np.zeros((len(x), parts))
        np.add.at(seen, (np.arange(len(x))[:, None], part[graph]), 1)
        np.add.at(seen, (back[0], part[back[1]]), 1)
        want = seen.argmax(axis=1)
        gain = seen[np.arange(len(x)), want] - seen[np.arange(len(x)), part]
        load = np.bincount(part, minlength=parts)
        moved = 0
        for i in np.argsort(-gain, kind="stable"):
            if gain[i] <= 0:
                break
            if load[want[i]] < most:
                load[part[i]] -= 1
                load[want[i]] += 1
                part[i] = want[i]
                moved += 1
        if not moved:
            break
    return part


def fit_router(x: np.ndarray, parts: int = PARTS, k: int = 20, target: float = TARGET, hidden: int = 96, epochs: int = 20, seed: int = 7) -> Router:
    """Graph, partition and classifier on a sample."""
    rng = np.random.default_rng(seed)
    dim = x.shape[1] if x.ndim == 2 else 1
    while parts > 1 and len(x) < 40 * parts:
        parts //= 2
    if parts == 1:
        return Router(np.zeros((dim, 1)), np.zeros(1), np.zeros((1, 1)), np.zeros(1), 1, 1)
    k = min(k, len(x) - 1)
    graph = neighbours(x, k)
    part = balanced_parts(x, graph, parts, rng)
    goal = np.zeros((len(x), parts))
    np.add.at(goal, (np.arange(len(x))[:, None], part[graph]), 1.0 / k)
    goal[np.arange(len(x)), part] += 1.0
    goal /= goal.sum(axis=1, keepdims=True)
    scale = 1 / max(1e-9, float(np.sqrt((x**2).mean())))
    p = [rng.standard_normal((dim, hidden)) * scale / np.sqrt(dim), np.zeros(hidden), np.zeros((hidden, parts)), np.zeros(parts)]
    m, v, t = [np.zeros_like(w) for w in p], [np.zeros_like(w) for w in p], 0
    held = rng.permutation(len(x))
    test, train = held[: min(400, len(x) // 10)], held[min(400, len(x) // 10) :]
    for _ in range(epochs):
        rng.shuffle(train)
        for i in range(0, len(train), 256):
            rows = train[i : i + 256]
            h = np.tanh(x[rows] @ p[0] + p[1])
            z = h @ p[2] + p[3]
            z = np.exp(z - z.max(axis=1, keepdims=True))
            d = (z / z.sum(axis=1, keepdims=True) - goal[rows]) / len(rows)
            dh = (d @ p[2].T) * (1 - h**2)
            t += 1
            for j, grad in enumerate((x[rows].T @ dh, dh.sum(axis=0), h.T @ d, d.sum(axis=0))):
                m[j] = 0.9 * m[j] + 0.1 * grad
                v[j] = 0.999 * v[j] + 0.001 * grad**2
                p[j] = p[j] - 0.004 * (m[j] / (1 - 0.9**t)) / (np.sqrt(v[j] / (1 - 0.999**t)) + 1e-8)
    router = Router(*p, parts, parts)
    home = router.order(x, 1)[:, 0]
    visits = router.order(x[test], parts)
    place = np.argsort(visits, axis=1)  # at which visit each part comes
    at = np.take_along_axis(place, home[graph[test]], axis=1)
    recall = [(at < n).mean() for n in range(1, parts + 1)]
    router.probes = next((n for n, r in enumerate(recall, 1) if r >= target), parts)
    return router


def sample_matrix(rows: DataFrame, bound: int, n: int | None = None) -> np.ndarray:
    """About ``bound`` of the ``n`` rows' vectors at most, by the hash of the vector."""
    n = rows.count() if n is None else n
    share = F.pmod(F.xxhash64("v", F.lit("sample")), F.lit(1 << 20)) < min(1 << 20, (bound << 20) // max(n, 1) + 1)
    # one row for each distinct vector: a common vector is one point of the sample
    picked = rows.where(share).groupBy("v").agg(F.min("vec_id").alias("vec_id")).orderBy("vec_id").limit(2 * bound).select("v").toArrow()
    column = picked["v"].combine_chunks()
    return column.values.to_numpy().reshape(len(column), -1) if len(column) else np.empty((0, 1))


def _once(t: pa.Table) -> pa.Table:
    """Without repeated rows of one id and vector."""
    if len(pc.unique(t["vec_id"])) == t.num_rows:
        return t
    seen, keep = set(), []
    for i, row in enumerate(zip(t["vec_id"].to_pylist(), map(tuple, t["v"].to_pylist()), strict=True)):
        if row not in seen:
            seen.add(row)
            keep.append(i)
    return t.take(keep)


def _top(q_ids: np.ndarray, q: np.ndarray, ids: np.ndarray, x: np.ndarray, k: int) -> list[np.ndarray]:
    """(query, id, score) of the k best for each query, in the fixed order of summation."""
    out = []
    k += len(ids) - len(np.unique(ids))  # an id with several vectors counts once later on
    for i in range(0, len(q), 256):
        part, own = q[i : i + 256], q_ids[i : i + 256]
        s = part @ x.T
        s[own[:, None] == ids[None, :]] = -np.inf
        if s.shape[1] > k:
            kth = -np.partition(-s, k - 1, axis=1)[:, k - 1 : k]
            a, b = np.nonzero((s >= kth - 1e-9 * np.maximum(1, np.abs(kth))) & (s > -np.inf))
        else:
            a, b = np.nonzero(s > -np.inf)
        exact = np.zeros(len(a))
        for d in range(x.shape[1]):
            exact += part[a, d] * x[b, d]
        order = np.lexsort((ids[b], -exact, a))
        a, b, exact = a[order], b[order], exact[order]
        start = np.searchsorted(a, np.arange(len(part)))
        keep = np.arange(len(a)) - start[a] < k
        out.append((own[a[keep]], ids[b[keep]], exact[keep]))
    return [np.concatenate(c) for c in zip(*out, strict=True)]


def search(vectors: DataFrame, queries: F.Column, k: int = 20, parts: int | None = None, sample: int | None = None, block: int = BLOCK, target: float = TARGET, probes: int | None = None) -> DataFrame:
    """``query_id, rank, vec_id, score``: for each row that ``queries`` selects the ``k``
    nearest found among all other rows."""
    spark = vectors.sparkSession
    ship_package(spark)
    rows = usable(vectors)
    n = rows.count()
    parts = parts_for(n) if parts is None else parts
    router = fit_router(sample_matrix(rows, max(SAMPLE, 48 * parts) if sample is None else sample, n), parts, target=target)
    if probes is not None:
        router.probes = max(1, min(probes, router.parts))
    shared = spark.sparkContext.broadcast(router)

    def route(many: bool):
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            r: Router = shared.value
            for b in batches:
                if len(b):
                    x = b["v"].flatten().to_numpy().reshape(len(b), -1)
                    p = r.order(x, r.probes if many else 1)
                    again = np.repeat(np.arange(len(b)), p.shape[1])
                    yield pa.RecordBatch.from_arrays([b["vec_id"].take(pa.array(again)), b["v"].take(pa.array(again)), pa.array(p.ravel().astype(np.int32))], ["vec_id", "v", "part"])

        return run

    ddl = "vec_id bigint, v array<double>, part int"
    index = written(rows.mapInArrow(tidy(route(False)), ddl), "ann-index")
    asked = written(rows.where(queries).mapInArrow(tidy(route(True)), ddl), "ann-queries")
    # one row for each part
    sizes = {r["part"]: -(-r["count"] // block) for r in index.groupBy("part").count().collect()}
    q_sizes = {r["part"]: -(-r["count"] // block) for r in asked.groupBy("part").count().collect()}

    def n_blocks(counts: dict[int, int]) -> F.Column:
        return F.element_at(F.array(*[F.lit(counts.get(p, 0)) for p in range(router.parts)]), F.col("part") + 1)

    def upto(counts: dict[int, int]) -> F.Column:
        n = n_blocks(counts)
        return F.explode(F.when(n > 0, F.sequence(F.lit(0), n - 1)).otherwise(F.array().cast("array<int>")))

    def own(counts: dict[int, int]) -> F.Column:
        return F.pmod(F.xxhash64("vec_id"), F.greatest(n_blocks(counts), F.lit(1))).cast("int")

    left = index.withColumn("i", own(sizes)).withColumn("j", upto(q_sizes))
    right = asked.withColumn("j", own(q_sizes)).withColumn("i", upto(sizes))

    def rerank(a: pa.Table, b: pa.Table) -> pa.Table:
        names = ["query_id", "vec_id", "score"]
        if not a.num_rows or not b.num_rows:
            return pa.table({n: pa.array([], t) for n, t in zip(names, (pa.int64(), pa.int64(), pa.float64()), strict=True)})
        flat = lambda t: t["v"].combine_chunks().values.to_numpy().reshape(t.num_rows, -1)
        a, b = _once(a), _once(b)
        found = _top(b["vec_id"].to_numpy(), flat(b), a["vec_id"].to_numpy(), flat(a), k)
        return pa.table(dict(zip(names, map(pa.array, found), strict=True)))

    found = left.groupBy("part", "i", "j").cogroup(right.groupBy("part", "i", "j")).applyInArrow(rerank, "query_id bigint, vec_id bigint, score double")
    best = found.groupBy("query_id", "vec_id").agg(F.max("score").alias("score"))
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id"))
    return best.withColumn("rank", rank).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")
