"""Histograms (attr, bin) -> count, optionally within a cluster column."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from projclust.operators.points import bin_of
from projclust.session import ship_package


def histogram(points: DataFrame, attrs: list[str], m: int | list[int], by: str | None = None, engine: str = "native") -> DataFrame:
    """``[by,] attr, bin, n`` with ``m`` bins, or a number for each attribute. ``native``: exploded bins with partial aggregation in the
    JVM; ``arrow``: bincount of each Arrow batch, then a sum. At most d * m rows (times
    groups) leave a task."""
    keys, sizes = [by] if by else [], [m] * len(attrs) if isinstance(m, int) else m
    if engine == "native":
        cells = points.select(*keys, F.posexplode(F.array(*[bin_of(F.col(a), k) for a, k in zip(attrs, sizes, strict=True)])).alias("attr", "bin"))
        return cells.groupBy(*keys, "attr", "bin").agg(F.count("*").alias("n"))
    ship_package(points.sparkSession)
    kind = dict(points.dtypes).get(by, "int")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict = {}
        for b in batches:
            group = b[by].to_numpy(zero_copy_only=False) if by else np.zeros(len(b), np.int64)
            names, code = np.unique(group, return_inverse=True)
            for j, (a, m) in enumerate(zip(attrs, sizes, strict=True)):
                bins = np.maximum(1, np.ceil(b[a].to_numpy() * m)).astype(np.int64)
                n = np.bincount(code * (m + 1) + bins, minlength=len(names) * (m + 1)).reshape(len(names), m + 1)
                for g, row in zip(names.tolist(), n, strict=True):
                    held[g, j] = held.get((g, j), 0) + row
        out = [(g, j, int(k), int(row[k])) for (g, j), row in held.items() for k in np.flatnonzero(row)]
        if out:
            g, j, k, n = zip(*out, strict=True)
            arrays = ([pa.array(g)] if by else []) + [pa.array(j, pa.int32()), pa.array(k, pa.int32()), pa.array(n, pa.int64())]
            yield pa.RecordBatch.from_arrays(arrays, [*keys, "attr", "bin", "n"])

    ddl = (f"{by} {kind}, " if by else "") + "attr int, bin int, n bigint"
    return points.select(*keys, *attrs).mapInArrow(run, ddl).groupBy(*keys, "attr", "bin").agg(F.sum("n").alias("n"))


def collected(hist: DataFrame, d: int, m: int | list[int]) -> np.ndarray | list[np.ndarray]:
    """A histogram as a (d, m) matrix on the driver (rows of their own lengths if ``m`` is
    a number for each attribute); its size doesn't depend on n."""
    out = np.zeros((d, m), np.int64) if isinstance(m, int) else [np.zeros(k, np.int64) for k in m]
    for r in hist.collect():
        row = out[r["attr"]]
        row[min(r["bin"], len(row)) - 1] += r["n"]
    return out


def collected_by(hist: DataFrame, by: str, d: int, sizes: dict[int, int]) -> dict[int, np.ndarray]:
    """Histograms of each group, with ``sizes[group]`` bins."""
    out = {g: np.zeros((d, m), np.int64) for g, m in sizes.items()}
    for r in hist.collect():
        if r[by] in out:
            out[r[by]][r["attr"], min(r["bin"], sizes[r[by]]) - 1] += r["n"]
    return out
