"""Planted clusters over the keys of a table, in Spark and as DuckDB SQL.

Coordinates come from md5 pieces (32-bit integers), so both engines agree exactly.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from projclust.functions.md5 import Numbered
from projclust.session import load, ship_package, written

#: Attribute -> (lower bound, width), cluster by cluster.
CLUSTERS: list[dict[int, tuple[float, float]]] = [
    {0: (0.10, 0.20), 1: (0.55, 0.25), 2: (0.30, 0.20)},
    {1: (0.60, 0.20), 3: (0.10, 0.15), 4: (0.70, 0.20), 5: (0.40, 0.10)},
    {6: (0.20, 0.30), 7: (0.65, 0.20)},
    {2: (0.40, 0.20), 8: (0.05, 0.20), 9: (0.50, 0.30), 5: (0.80, 0.15)},
    {3: (0.50, 0.20), 7: (0.10, 0.20), 9: (0.15, 0.15), 10: (0.30, 0.20), 11: (0.60, 0.20)},
    {0: (0.65, 0.30), 4: (0.10, 0.20), 10: (0.70, 0.25)},
    {1: (0.05, 0.20), 6: (0.65, 0.25), 8: (0.50, 0.30), 11: (0.10, 0.20)},
]
KEYS = {"orders": "o_orderkey", "events": "event_id"}
#: Points of a written file at most.
PART_ROWS = 500_000


@dataclass(frozen=True)
class Spec:
    """``k`` planted clusters in ``d`` attributes over the keys of ``table``."""

    k: int = 5
    noise: float = 0.1
    d: int = 12
    shape: str = "bell"
    table: str = "orders"

    @property
    def clusters(self) -> list[dict[int, tuple[float, float]]]:
        base = [dict(c) for c in CLUSTERS[: self.k]]
        if self.d > 12:  # wide: up to ten relevant attributes from 12 on
            for i, c in enumerate(base):
                for j in range(10 - len(c)):
                    at = 12 + (i * 7 + j * 5) % (self.d - 12)
                    c.setdefault(at, (round(0.05 + 0.09 * ((i + j) % 8), 2), 0.2))
        return base

    @property
    def attrs(self) -> list[str]:
        return [f"a{j}" for j in range(self.d)]


def _piece(h: str, i: int) -> str:
    return f"cast(conv(substr({h}, {1 + 8 * i}, 8), 16, 10) as bigint)"


def _with_truth(keys: DataFrame, spec: Spec) -> DataFrame:
    rows = keys.selectExpr("id", "md5(concat(id, ':z')) as hz", "md5(concat(id, ':c')) as hc", *[f"md5(concat(id, ':{j}')) as h{j}" for j in range(spec.d)])
    noise = int(spec.noise * 2**32)
    return rows.selectExpr("*", f"cast(case when {_piece('hz', 0)} < {noise} then -1 else {_piece('hc', 0)} % {spec.k} end as int) as truth")


def points_of(keys: DataFrame, spec: Spec, with_truth: bool = False) -> DataFrame:
    """``id, a0..`` (and ``truth``) for a DataFrame of ``id``."""
    columns = []
    for j in range(spec.d):
        one = f"{_piece(f'h{j}', 0)} / 4294967296D"
        four = " + ".join(_piece(f"h{j}", i) for i in range(4))
        t = f"({four}) / 17179869184D" if spec.shape == "bell" else one
        cases = " ".join(f"when truth = {c} then {lo}D + {w}D * ({t})" for c, own in enumerate(spec.clusters) for a, (lo, w) in own.items() if a == j)
        columns.append(f"case {cases} else {one} end as a{j}" if cases else f"{one} as a{j}")
    return _with_truth(keys, spec).selectExpr("id", *columns, *(["truth"] if with_truth else []))


def drawn_batch(ids: pa.Array, spec: Spec, with_truth: bool) -> pa.RecordBatch:
    """Points of some keys."""
    keys = Numbered(ids.to_numpy())
    truth = np.where(keys.pieces("z")[0] < int(spec.noise * 2**32), -1, (keys.pieces("c")[0] % spec.k).astype(np.int32)).astype(np.int32)
    members = [np.flatnonzero(truth == c) for c in range(spec.k)]
    columns = []
    for j in range(spec.d):
        p = keys.pieces(str(j))
        x = p[0] / 4294967296.0
        for rows, own in zip(members, spec.clusters, strict=True):
            if j in own:
                lo, w = own[j]
                t = sum(q[rows].astype(np.int64) for q in p) / 17179869184.0 if spec.shape == "bell" else x[rows]
                x[rows] = lo + w * t
        columns.append(pa.array(x))
    return pa.RecordBatch.from_arrays([ids, *columns, *([pa.array(truth)] if with_truth else [])], ["id", *spec.attrs, *(["truth"] if with_truth else [])])


def drawn(keys: DataFrame, spec: Spec, with_truth: bool = False) -> DataFrame:
    """The same as ``points_of``, made in Arrow batches: as expressions, the pieces of all
    attributes make one generated method that is too large to be compiled."""
    ship_package(keys.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for at in range(0, len(whole), 10_000):
                yield drawn_batch(whole.slice(at, 10_000)["id"], spec, with_truth)

    return keys.select("id").mapInArrow(run, "id bigint, " + ", ".join(f"{a} double" for a in spec.attrs) + (", truth int" if with_truth else ""))


def keys_of(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return load(spark, sf_dir, table).select(F.col(KEYS[table]).alias("id"))


def planted(spark: SparkSession, sf_dir: str, spec: Spec, with_truth: bool = False) -> DataFrame:
    """The points, written once: every pipeline reads them several times, and the md5
    expressions would otherwise be repeated in each later expression. The keys are dealt
    out first, as a table in one row group would be made, and later read, by one task."""
    keys = keys_of(spark, sf_dir, spec.table)
    parts = max(spark.sparkContext.defaultParallelism, -(-keys.count() // PART_ROWS))
    return written(drawn(keys.repartition(parts, "id"), spec, with_truth), "planted", dictionary=False)


def truth_boxes(spark: SparkSession, spec: Spec) -> DataFrame:
    return spark.createDataFrame([(c, a, lo, lo + w) for c, own in enumerate(spec.clusters) for a, (lo, w) in sorted(own.items())], "cluster int, attr int, lo double, hi double")


def planted_sql(spec: Spec, name: str = "points") -> str:
    """The same points (with truth) as a DuckDB common table expression."""

    def piece(h: str, i: int) -> str:
        return f"CAST('0x' || substr({h}, {1 + 8 * i}, 8) AS BIGINT)"

    rows = ", ".join(f"md5(id || ':{t}') AS h{t}" for t in ["z", "c", *range(spec.d)])
    columns = []
    for j in range(spec.d):
        one = f"{piece(f'h{j}', 0)} / 4294967296.0::DOUBLE"
        four = " + ".join(piece(f"h{j}", i) for i in range(4))
        t = f"({four}) / 17179869184.0::DOUBLE" if spec.shape == "bell" else one
        cases = " ".join(f"WHEN truth = {c} THEN {lo}::DOUBLE + {w}::DOUBLE * ({t})" for c, own in enumerate(spec.clusters) for a, (lo, w) in own.items() if a == j)
        columns.append(f"CASE {cases} ELSE {one} END AS a{j}" if cases else f"{one} AS a{j}")
    return (
        f"{name}_h AS (SELECT CAST({KEYS[spec.table]} AS BIGINT) AS id, {rows.replace('id ||', KEYS[spec.table] + ' ||')} FROM {spec.table}),\n"
        f"{name}_t AS (SELECT *, CAST(CASE WHEN {piece('hz', 0)} < {int(spec.noise * 2**32)} THEN -1 ELSE {piece('hc', 0)} % {spec.k} END AS INTEGER) AS truth FROM {name}_h),\n"
        f"{name} AS (SELECT id, truth, {', '.join(columns)} FROM {name}_t)"
    )
