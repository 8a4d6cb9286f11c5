"""Counting the points in signatures: five engines with one answer.

A signature is a sorted tuple of interval numbers (positions in the interval list), at
most one interval an attribute. Engines:

* ``naive_counts`` (S1): one conditional sum a signature, in slices of ``CHUNK``;
* ``join_counts`` (S2): points in long form joined with intervals, grouped by point;
* ``bitmap_counts`` (S3): per attribute cell a bit vector over signatures, ANDed per point;
* ``transactions`` (S4): per point a bit for each interval, 62 a word, as expressions;
* ``patterns`` (S5): S4 grouped and counted: one scan proves every level.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from projclust.operators.intervals import Interval
from projclust.operators.points import to_long
from projclust.session import ship_package

WORD_BITS = 62
CHUNK = 200
Signature = tuple[int, ...]


def inside(i: Interval, attrs: list[str], semantics: str = "bin") -> Column:
    """Whether a point lies in an interval: by bin number, or by closed bounds.

    The bin test ``lo_bin <= max(1, ceil(m x)) <= hi_bin`` is written as bounds on ``m x``:
    the same answers from a fourth of the code, which keeps generated methods small
    enough to be compiled.
    """
    x = F.col(attrs[i.attr])
    if semantics == "closed":
        return x.between(i.lo, i.hi)
    y = x * F.lit(float(i.m))
    upper = y <= F.lit(float(i.hi_bin))
    return upper if i.lo_bin == 1 else (y > F.lit(float(i.lo_bin - 1))) & upper


def inside_all(sig: Signature, intervals: Sequence[Interval], attrs: list[str]) -> Column:
    out = F.lit(True)
    for k in sig:
        out = out & inside(intervals[k], attrs)
    return out


def naive_counts(points: DataFrame, attrs: list[str], intervals: Sequence[Interval], sigs: Sequence[Signature]) -> list[int]:
    out: list[int] = []
    for i in range(0, len(sigs), CHUNK):
        part = sigs[i : i + CHUNK]
        row = points.agg(*[F.count_if(inside_all(s, intervals, attrs)).alias(f"s{k}") for k, s in enumerate(part)]).first()
        out += list(row)
    return out


def join_counts(points: DataFrame, attrs: list[str], intervals: Sequence[Interval], sigs: Sequence[Signature]) -> list[int]:
    spark = points.sparkSession
    rows = [(s, k, len(sig), i.attr, i.lo_bin, i.hi_bin, i.m) for s, sig in enumerate(sigs) for k, i in ((k, intervals[k]) for k in sig)]
    wanted = spark.createDataFrame(rows, "sig int, item int, p int, attr int, lo_bin int, hi_bin int, m int")
    cells = to_long(points.select("id", *attrs), attrs)
    hit = cells.join(F.broadcast(wanted), "attr").where(F.greatest(F.lit(1), F.ceil(F.col("x") * F.col("m"))).between(F.col("lo_bin"), F.col("hi_bin")))
    full = hit.groupBy("id", "sig", "p").count().where("count = p").groupBy("sig").count()
    found = {r["sig"]: r["count"] for r in full.collect()}
    n = points.count() if any(not s for s in sigs) else 0
    return [found.get(k, 0) if s else n for k, s in enumerate(sigs)]


def cell_masks(intervals: Sequence[Interval], sigs: Sequence[Signature]) -> dict[int, tuple[np.ndarray, np.ndarray]]:
    """Per attribute the upper bounds of its elementary cells (cut at all interval
    bounds) and a bit vector for each cell: 1 unless the signature excludes it."""
    words = -(-len(sigs) // 64) or 1
    out = {}
    for attr in sorted({intervals[k].attr for s in sigs for k in s}):
        own = sorted({k for s in sigs for k in s if intervals[k].attr == attr})
        bounds = sorted({b for k in own for b in ((intervals[k].lo_bin - 1) / intervals[k].m, intervals[k].hi_bin / intervals[k].m)} | {1.0})
        bounds = [b for b in bounds if b > 0]
        masks = np.zeros((len(bounds), words), np.uint64)
        lower = [0.0, *bounds[:-1]]
        for s, sig in enumerate(sigs):
            item = next((intervals[k] for k in sig if intervals[k].attr == attr), None)
            for c, (lo, hi) in enumerate(zip(lower, bounds, strict=True)):
                if item is None or (item.lo <= lo and hi <= item.hi):
                    masks[c, s // 64] |= np.uint64(1 << (s % 64))
        out[attr] = np.array(bounds), masks
    return out


def bitmap_counts(points: DataFrame, attrs: list[str], intervals: Sequence[Interval], sigs: Sequence[Signature], chunk: int = 100_000) -> list[int]:
    """The bitmap counter: masks are broadcast for at most ``chunk`` signatures a scan."""
    ship_package(points.sparkSession)
    out: list[int] = []
    for at in range(0, len(sigs), chunk):
        part = list(sigs[at : at + chunk])
        masks = cell_masks(intervals, part)
        shared = points.sparkSession.sparkContext.broadcast(masks)
        names = [attrs[a] for a in masks] or attrs[:1]

        def run(batches: Iterator[pa.RecordBatch], shared=shared, n_sigs=len(part), names=names) -> Iterator[pa.RecordBatch]:
            total = np.zeros(n_sigs, np.int64)
            cells = shared.value
            for b in batches:
                for i in range(0, len(b), 4096):
                    rows = b.slice(i, 4096)
                    bits = np.full((len(rows), -(-n_sigs // 64) or 1), ~np.uint64(0))
                    for name, (bounds, own) in zip(names, cells.values(), strict=False):
                        x = rows[name].to_numpy()
                        bits &= own[np.minimum(np.searchsorted(bounds, x, "left"), len(bounds) - 1)]
                    flags = np.unpackbits(bits.view(np.uint8), axis=1, bitorder="little")[:, :n_sigs]
                    total += flags.sum(axis=0, dtype=np.int64)
            some = np.flatnonzero(total)
            yield pa.RecordBatch.from_arrays([pa.array(some.astype(np.int32)), pa.array(total[some])], ["sig", "n"])

        found = points.select(*names).mapInArrow(run, "sig int, n bigint").groupBy("sig").agg(F.sum("n").alias("n"))
        counts = {r["sig"]: r["n"] for r in found.collect()}
        out += [counts.get(k, 0) for k in range(len(part))]
    return out


def word_columns(intervals: Sequence[Interval], attrs: list[str]) -> list[Column]:
    """Bit words of a point: bit k % 62 of word k // 62 is set if interval k holds it."""
    out = []
    for at in range(0, max(1, len(intervals)), WORD_BITS):
        bits = F.lit(0).cast("bigint")
        for k, i in enumerate(intervals[at : at + WORD_BITS]):
            bits = bits + F.when(inside(i, attrs), F.lit(1 << k)).otherwise(F.lit(0)).cast("bigint")
        out.append(bits.alias(f"w{at // WORD_BITS}"))
    return out


def transactions(points: DataFrame, attrs: list[str], intervals: Sequence[Interval], *extra: str) -> DataFrame:
    return points.select("id", *extra, *word_columns(intervals, attrs))


def mask_words(sig: Signature, n_words: int) -> list[int]:
    out = [0] * n_words
    for k in sig:
        out[k // WORD_BITS] |= 1 << (k % WORD_BITS)
    return out


def covers(sig: Signature, n_words: int) -> Column:
    """Whether a row's words hold all intervals of a signature."""
    out = F.lit(True)
    for w, m in enumerate(mask_words(sig, n_words)):
        if m:
            out = out & (F.col(f"w{w}").bitwiseAND(F.lit(m)) == F.lit(m))
    return out


def patterns(points: DataFrame, attrs: list[str], intervals: Sequence[Interval]) -> DataFrame:
    """``w0.., n``: distinct bit words with their numbers of points."""
    words = word_columns(intervals, attrs)
    names = [f"w{k}" for k in range(len(words))]
    return points.select(*words).groupBy(*names).agg(F.count("*").alias("n"))


class PatternCounter:
    """Supports from a pattern table: on the driver while it has at most ``most`` rows,
    by Spark over the (cached) table beyond that."""

    def __init__(self, table: DataFrame, most: int = 2_000_000):
        self.names = [c for c in table.columns if c != "n"]
        head = table.limit(most + 1).toArrow()
        self.table = table.persist() if head.num_rows > most else None
        if self.table is None:
            self.words = np.stack([head[c].to_numpy() for c in self.names], 1) if head.num_rows else np.zeros((0, len(self.names)), np.int64)
            self.n = head["n"].to_numpy() if head.num_rows else np.zeros(0, np.int64)
        self.scans = 1

    @classmethod
    def local(cls, words: np.ndarray, n: np.ndarray) -> PatternCounter:
        self = cls.__new__(cls)
        self.names, self.table, self.words, self.n, self.scans = [f"w{k}" for k in range(words.shape[1])], None, words, n, 1
        return self

    def close(self) -> None:
        """Frees the cached pattern table."""
        if self.table is not None:
            self.table.unpersist()

    def counts(self, sigs: Sequence[Signature]) -> list[int]:
        if self.table is not None:
            self.scans += 1
            out: list[int] = []
            for i in range(0, len(sigs), CHUNK):
                row = self.table.agg(*[F.coalesce(F.sum(F.when(covers(s, len(self.names)), F.col("n"))), F.lit(0)) for s in sigs[i : i + CHUNK]]).first()
                out += list(row)
            return out
        out = []
        for s in sigs:
            m = np.array(mask_words(s, len(self.names)), np.int64)
            used = np.flatnonzero(m)
            hit = np.ones(len(self.n), bool)
            for w in used:
                hit &= (self.words[:, w] & m[w]) == m[w]
            out.append(int(self.n[hit].sum()))
        return out


    def alone(self, sigs: Sequence[Signature]) -> dict[int, int] | None:
        """Points that exactly one of the signatures holds, by its place; None if the
        patterns aren't on the driver. Saves a scan."""
        if self.table is not None:
            return None
        held = np.ones((len(self.n), len(sigs)), bool)
        for k, s in enumerate(sigs):
            for w, m in enumerate(mask_words(s, len(self.names))):
                held[:, k] &= (self.words[:, w] & m) == m
        held &= held.sum(axis=1, keepdims=True) == 1
        return {k: int(self.n[held[:, k]].sum()) for k in range(len(sigs)) if held[:, k].any()}


class ScanCounter:
    """Supports by one scan of the points for each call (engines S1, S2, S3)."""

    def __init__(self, points: DataFrame, attrs: list[str], intervals: Sequence[Interval], engine=bitmap_counts):
        self.args, self.engine, self.scans = (points, attrs, intervals), engine, 0

    def alone(self, sigs: Sequence[Signature]) -> None:
        return None

    def close(self) -> None:
        pass

    def counts(self, sigs: Sequence[Signature]) -> list[int]:
        self.scans += 1
        return self.engine(*self.args, sigs) if sigs else []


def pick_counter(points: DataFrame, attrs: list[str], intervals: Sequence[Interval], n: int):
    """The pattern table where it compresses, the bitmap counter where it wouldn't."""
    if not intervals:
        return PatternCounter.local(np.zeros((1, 1), np.int64), np.array([n]))
    table, scans = patterns(points, attrs, intervals), 0
    if len(intervals) > 24:
        words = word_columns(intervals, attrs)
        scans += 1
        distinct = points.select(*words).agg(F.approx_count_distinct(F.struct(*[F.col(f"w{k}") for k in range(len(words))]))).first()[0]
        if distinct > max(n // 2, 2_000_000):
            return _from(ScanCounter(points, attrs, intervals), scans)
    return _from(PatternCounter(table), scans)


def _from(counter, scans: int):
    """The counter, with the scans that were needed to choose it."""
    counter.scans += scans
    return counter
