"""Scans of wide tables in Arrow batches.

Expressions over all of a hundred attributes make methods that are too large to be
compiled, so beyond ``WIDE`` attributes the same sums are made by numpy, batch by batch.
Points in clusters are given by ``members(batch)``: pairs of a cluster and its rows' places.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from projclust.operators.intervals import Interval
from projclust.operators.support import WORD_BITS, Signature, covers, mask_words
from projclust.session import numbers_only, ship_package, written

#: Attributes up to which expressions over all of them are used.
WIDE = 24
#: Rows whose bits are counted at once.
ROWS = 1 << 17
Members = Callable[[pa.RecordBatch], Iterator[tuple[int, np.ndarray]]]


def column(b: pa.RecordBatch, name: str) -> np.ndarray:
    return b[name].to_numpy(zero_copy_only=False)


def holds(i: Interval, x: np.ndarray) -> np.ndarray:
    """Which values an interval holds, by the bin test of ``support.inside``."""
    y = x * float(i.m)
    upper = y <= float(i.hi_bin)
    return upper if i.lo_bin == 1 else (y > float(i.lo_bin - 1)) & upper


def bit_words(b: pa.RecordBatch, attrs: list[str], intervals: Sequence[Interval], at=slice(None)) -> np.ndarray:
    """Bit words of a batch's rows, as ``support.word_columns``."""
    rows = len(np.arange(len(b))[at])
    out = np.zeros((max(1, -(-len(intervals) // WORD_BITS)), rows), np.int64)
    for k, i in enumerate(intervals):
        out[k // WORD_BITS] |= holds(i, column(b, attrs[i.attr])[at]).astype(np.int64) << (k % WORD_BITS)
    return out


def words_table(points: DataFrame, attrs: list[str], intervals: Sequence[Interval]) -> DataFrame:
    """``id, w0..``, written: the one scan of the points that all levels are proved from."""
    ship_package(points.sparkSession)
    names = [f"w{k}" for k in range(max(1, -(-len(intervals) // WORD_BITS)))]
    kind = dict(points.dtypes)["id"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield pa.RecordBatch.from_arrays([b["id"], *map(pa.array, bit_words(b, attrs, intervals))], ["id", *names])

    used = [attrs[a] for a in sorted({i.attr for i in intervals})]
    with numbers_only(points.sparkSession):
        return written(points.select("id", *used).mapInArrow(run, f"id {kind}, " + ", ".join(f"{w} bigint" for w in names)), "words")


def held_counts(words: np.ndarray, sigs: Sequence[Signature]) -> np.ndarray:
    """Rows of bit words that hold each signature: a vector of bits over the rows for each
    interval, and one AND for each signature (sorted, so that heads are shared)."""
    n = words.shape[1]
    size = -(-n // 64) * 8
    bits: dict[int, np.ndarray] = {}
    for k in {k for s in sigs for k in s}:
        packed = np.zeros(size, np.uint8)
        own = np.packbits((words[k // WORD_BITS] >> (k % WORD_BITS) & 1).astype(np.uint8))
        packed[: len(own)] = own
        bits[k] = packed.view(np.uint64)
    out, path = np.zeros(len(sigs), np.int64), []
    for at in sorted(range(len(sigs)), key=sigs.__getitem__):
        s, same = sigs[at], 0
        while same < min(len(path), len(s)) and path[same][0] == s[same]:
            same += 1
        del path[same:]
        for k in s[same:]:
            path.append((k, path[-1][1] & bits[k] if path else bits[k]))
        out[at] = np.bitwise_count(path[-1][1]).sum() if s else n
    return out


class WordCounter:
    """Supports from a written table of bit words, where patterns wouldn't compress: each
    call scans words instead of points."""

    def __init__(self, table: DataFrame):
        self.table, self.names, self.scans = table, [c for c in table.columns if c != "id"], 1

    def close(self) -> None:
        pass

    def _summed(self, size: int, count: Callable[[np.ndarray], np.ndarray]) -> list[int]:
        names = self.names

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            total, held = np.zeros(size, np.int64), []
            for b in batches:
                held.append(np.stack([column(b, w) for w in names]))
                if sum(x.shape[1] for x in held) >= ROWS:
                    total, held = total + count(np.concatenate(held, axis=1)), []
            if held:
                total += count(np.concatenate(held, axis=1))
            some = np.flatnonzero(total)
            yield pa.RecordBatch.from_arrays([pa.array(some.astype(np.int32)), pa.array(total[some])], ["pos", "n"])

        out = [0] * size
        with numbers_only(self.table.sparkSession):
            t = self.table.select(*names).mapInArrow(run, "pos int, n bigint").groupBy("pos").agg(F.sum("n").alias("n")).toArrow()
        for at, n in zip(t["pos"].to_pylist(), t["n"].to_pylist(), strict=True):
            out[at] = n
        return out

    def counts(self, sigs: Sequence[Signature]) -> list[int]:
        if not sigs:
            return []
        self.scans += 1
        return self._summed(len(sigs), lambda words: held_counts(words, sigs))

    def alone(self, sigs: Sequence[Signature]) -> dict[int, int]:
        """Points that exactly one of the signatures holds, by its place."""
        masks = np.array([mask_words(s, len(self.names)) for s in sigs], np.int64)

        def count(words: np.ndarray) -> np.ndarray:
            held = np.stack([((words & m[:, None]) == m[:, None]).all(axis=0) for m in masks])
            return held[:, held.sum(axis=0) == 1].sum(axis=1)

        return {k: n for k, n in enumerate(self._summed(len(sigs), count)) if n} if sigs else {}


def pick_counter(words: DataFrame, most: int = 10_000):
    """The pattern table where it is small, else counts over the words: on the driver
    thousands of candidates against a million patterns take minutes."""
    from projclust.operators.support import PatternCounter

    names = [c for c in words.columns if c != "id"]
    distinct = words.agg(F.approx_count_distinct(F.struct(*names))).first()[0]
    return WordCounter(words) if distinct > most else PatternCounter(words.groupBy(*names).agg(F.count("*").alias("n")))


def memberships(words: DataFrame, sigs: Sequence[Signature]) -> DataFrame:
    """``id, cluster``: a row for each signature that holds a point."""
    n_words = len(words.columns) - 1
    held = F.array_compact(F.array(*[F.when(covers(s, n_words), F.lit(k)) for k, s in enumerate(sigs)]))
    return words.select("id", F.explode(held).alias("cluster"))


def by_column(b: pa.RecordBatch) -> Iterator[tuple[int, np.ndarray]]:
    own = column(b, "cluster")
    for c in np.unique(own).tolist():
        if c >= 0:
            yield c, np.flatnonzero(own == c)


def by_cores(sigs: Sequence[Signature], intervals: Sequence[Interval], attrs: list[str], alone: bool = False) -> Members:
    """The points in each signature, or those that are in it alone."""

    def members(b: pa.RecordBatch) -> Iterator[tuple[int, np.ndarray]]:
        held = np.ones((len(sigs), len(b)), bool)
        for k, s in enumerate(sigs):
            for i in s:
                held[k] &= holds(intervals[i], column(b, attrs[intervals[i].attr]))
        if alone:
            held &= held.sum(axis=0) == 1
        for k, row in enumerate(held):
            at = np.flatnonzero(row)
            if len(at):
                yield k, at

    return members


def _bins(x: np.ndarray, m: int) -> np.ndarray:
    return np.minimum(np.fmax(1, np.ceil(x * m)).astype(np.int64), m)


def histograms(rows: DataFrame, attrs: list[str], sizes: dict[int, int], members: Members = by_column) -> dict[int, np.ndarray]:
    """As ``inspect_attrs.cluster_histograms``; the rows have what ``members`` looks at."""
    ship_package(rows.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = {c: np.zeros((len(attrs), m), np.int64) for c, m in sizes.items()}
        for b in batches:
            for c, at in members(b):
                if c in held:
                    for j, a in enumerate(attrs):
                        held[c][j] += np.bincount(_bins(column(b, a)[at], sizes[c]), minlength=sizes[c] + 1)[1:]
        for c, h in held.items():
            j, k = np.nonzero(h)
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(j), c, np.int32)), pa.array(j.astype(np.int32)), pa.array(k.astype(np.int32)), pa.array(h[j, k])], ["cluster", "attr", "bin", "n"])

    out = {c: np.zeros((len(attrs), m), np.int64) for c, m in sizes.items()}
    if out:
        with numbers_only(rows.sparkSession):
            t = rows.mapInArrow(run, "cluster int, attr int, bin int, n bigint").groupBy("cluster", "attr", "bin").agg(F.sum("n").alias("n")).toArrow()
        c, j, k, n = (t[x].to_numpy() for x in ("cluster", "attr", "bin", "n"))
        for g, h in out.items():
            own = c == g
            h[j[own], k[own]] = n[own]
    return out


def whole(b: pa.RecordBatch) -> Iterator[tuple[int, slice]]:
    yield 0, slice(None)


def _distinct(words: np.ndarray, n: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct columns of ``words`` with their summed numbers."""
    order = np.lexsort(words)
    words, n = np.ascontiguousarray(words[:, order]), n[order]
    first = np.flatnonzero(np.append(True, (words[:, 1:] != words[:, :-1]).any(axis=0))) if len(n) else np.zeros(0, int)
    return words[:, first], np.add.reduceat(n, first) if len(n) else n


def groups(rows: DataFrame, attrs: list[str], by: dict[int, list[Interval]], used: list[int], members: Members = by_column) -> DataFrame:
    """``cluster, w0.., n, lo_.., hi_..``: the rows of each cluster by which of its
    intervals ``by`` hold them, with extreme values of the attributes ``used``."""
    ship_package(rows.sparkSession)
    n_words = max(1, *(-(-len(own) // WORD_BITS) for own in by.values()))
    names, edges = [f"w{w}" for w in range(n_words)], [f"{k}_{a}" for a in used for k in ("lo", "hi")]
    low = np.array([e.startswith("lo_") for e in edges])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kinds: dict[int, list[tuple[np.ndarray, np.ndarray]]] = {}
        ends: dict[int, np.ndarray] = {}
        for b in batches:
            for c, at in members(b):
                if c not in by:
                    continue
                words = np.zeros((n_words, len(at)), np.int64)
                own = bit_words(b, attrs, by[c], at)
                words[: len(own)] = own
                kinds.setdefault(c, []).append(_distinct(words, np.ones(len(at), np.int64)))
                now = np.array([f(column(b, attrs[a])[at]) for a in used for f in (np.fmin.reduce, np.fmax.reduce)])
                ends[c] = np.where(low, np.fmin(ends[c], now), np.fmax(ends[c], now)) if c in ends else now
        for c, parts in kinds.items():
            words, n = _distinct(np.concatenate([w for w, _ in parts], axis=1), np.concatenate([x for _, x in parts]))
            for i in range(0, len(n), 10_000):
                w, x = words[:, i : i + 10_000], n[i : i + 10_000]
                rest = np.arange(i, i + len(x)) > 0  # the task's extremes stand in the first group
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(x), c, np.int32)), *map(pa.array, w), pa.array(x), *[pa.array(np.full(len(x), e), mask=rest) for e in ends[c]]], ["cluster", *names, "n", *edges])

    ddl = ", ".join(["cluster int", *[f"{w} bigint" for w in names], "n bigint", *[f"{e} double" for e in edges]])
    made = rows.mapInArrow(run, ddl)
    return made.groupBy("cluster", *names).agg(F.sum("n").alias("n"), *[(F.min if e.startswith("lo_") else F.max)(e).alias(e) for e in edges])
