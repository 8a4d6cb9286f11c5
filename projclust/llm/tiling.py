"""Benchmark decontamination by greedy string tiling.

Tokens are the lower-cased runs of word characters. A document and a benchmark item that
share a seed (``min_match`` tokens in a row) are compared: rolling (Karp-Rabin) hashes
of all windows of ``min_match`` tokens give the places where both agree, those are
joined along diagonals into maximal matches, and the longest match whose tokens are all
unmarked is marked again and again; a match that is partly marked is cut down to its
unmarked parts. Because matches may be taken in any order, reordered passages count in
full. The coverage of an item is the share of its tokens that end up marked; at
``threshold`` or more the document is contaminated by it. Items of fewer tokens than
``min_match`` are compared as one seed of their own length.

Every document is compared with every item it shares a seed with; there is no cap. The
benchmark is broadcast in slices of about ``slice_bytes`` of text, one after the other:
with more than one, each pass is written before the next slice is fetched, so a larger
benchmark costs more passes, not more memory. Seeds are paired ``PAIRS`` at a time.

Edge cases: null or empty text on either side never matches; items without a token are
ignored; repeated benchmark rows or items with equal text each give their own rows;
repeated documents are judged each, also where they share a doc_id or have none; empty
tables give no rows; extra columns, whatever their names, are ignored by
``contaminated`` and kept by ``clean_documents``; long texts are compared in whole. Ties: the match first in the item, then first
in the document, is marked first; the best item is the one with the highest coverage,
then the smallest item_id.
"""

from __future__ import annotations

import heapq
import re
from collections import defaultdict
from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark import Broadcast
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from projclust.llm.store import tidy
from projclust.session import ship_package, written

MIN_MATCH, THRESHOLD, SLICE_BYTES = 5, 0.8, 16 << 20
#: Pairs of equal seeds that are held at once.
PAIRS = 1 << 21
_WORD = re.compile(r"\w+")
_B = np.uint64(0x100000001B3)


def tokens(text: str | None) -> list[str]:
    return _WORD.findall((text or "").lower())


def rolling(ids: np.ndarray, width: int) -> np.ndarray:
    """Karp-Rabin hashes of all windows (polynomial over 64 bits, by Horner's rule)."""
    n = len(ids) - width + 1
    if n <= 0:
        return np.empty(0, np.uint64)
    x = (ids.astype(np.uint64) + np.uint64(1)) * np.uint64(0x9E3779B97F4A7C15)
    h = np.zeros(n, np.uint64)
    for k in range(width):
        h = h * _B + x[k : k + n]
    return h


def maximal_matches(item: np.ndarray, doc: np.ndarray, at: np.ndarray, width: int, item_hash: np.ndarray, doc_hash: np.ndarray) -> list[tuple[int, int, int]]:
    """(start in item, start in doc, length) of all maximal common runs; ``at``: seed
    positions in the document."""
    order = np.argsort(item_hash, kind="stable")
    sorted_ = item_hash[order]
    lo, hi = np.searchsorted(sorted_, doc_hash[at], "left"), np.searchsorted(sorted_, doc_hash[at], "right")
    upto = np.cumsum(hi - lo)
    cuts = np.unique(np.searchsorted(upto, np.arange(PAIRS, upto[-1] if len(upto) else 0, PAIRS)) + 1)
    runs = [np.empty((3, 0), np.int64)]
    for part in np.split(np.arange(len(at)), cuts):
        n = hi[part] - lo[part]
        d = np.repeat(at[part], n)
        i = order[np.repeat(lo[part], n) + np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)]
        # hashes only propose: every token of the seed must agree
        good = np.ones(len(d), bool)
        for k in range(width):
            good &= item[i + k] == doc[d + k]
        runs.append(_along_diagonals(i[good], d[good], np.ones(good.sum(), np.int64)))
    i, d, n = _along_diagonals(*np.concatenate(runs, 1))
    return list(zip(i.tolist(), d.tolist(), (n + width - 1).tolist(), strict=True))


def _along_diagonals(i: np.ndarray, d: np.ndarray, n: np.ndarray) -> np.ndarray:
    """Runs of seeds (start in item, start in doc, seeds), joined where one run begins
    right behind another on its diagonal."""
    by = np.lexsort((i, d - i))
    i, d, n = i[by], d[by], n[by]
    first = np.flatnonzero(np.concatenate(([True], (np.diff(d - i) != 0) | (i[1:] != i[:-1] + n[:-1])))) if len(i) else np.empty(0, np.int64)
    return np.stack((i[first], d[first], np.add.reduceat(n, first) if len(i) else n))


def tile(matches: list[tuple[int, int, int]], n_item: int, min_match: int) -> list[tuple[int, int, int]]:
    """Tiles: longest unmarked matches first, cut down where tokens are marked."""
    in_item, in_doc = np.zeros(n_item, bool), set()
    heap = [(-n, i, d) for i, d, n in matches]
    heapq.heapify(heap)
    tiles = []
    while heap:
        n, i, d = heapq.heappop(heap)
        free = [not in_item[i + k] and d + k not in in_doc for k in range(-n)]
        if all(free):
            tiles.append((i, d, -n))
            in_item[i : i - n] = True
            in_doc.update(range(d, d - n))
            marked = np.flatnonzero(np.concatenate(([True], in_item, [True])))
            if np.diff(marked).max() <= min_match:  # no free run of the item is long enough
                break
            continue
        k = 0
        while k < -n:
            if not free[k]:
                k += 1
                continue
            start = k
            while k < -n and free[k]:
                k += 1
            if k - start >= min_match:
                heapq.heappush(heap, (start - k, i + start, d + start))
    return tiles


class Benchmark:
    """A slice of the benchmark, with its seeds by hash."""

    def __init__(self, items: list[tuple[int | None, str | None]], min_match: int):
        self.words: dict[str, int] = {}
        self.items = []
        for item_id, text in items:
            own = tokens(text)
            if own:
                ids = np.array([self.words.setdefault(w, len(self.words)) for w in own], np.int64)
                self.items.append((item_id, ids, min(min_match, len(ids))))
        by_width: dict[int, dict[int, set[int]]] = defaultdict(lambda: defaultdict(set))
        self.hashes = []
        for k, (_, ids, width) in enumerate(self.items):
            h = rolling(ids, width)
            self.hashes.append(h)
            for x in h.tolist():
                by_width[width][x].add(k)
        self.seeds = {w: (np.array(sorted(m), np.uint64), m) for w, m in by_width.items()}

    def compare(self, text: str | None, threshold: float) -> list[tuple[int | None, float, int]]:
        """(item_id, coverage, tiles) of items that the text covers."""
        get = self.words.get
        doc = np.array([get(w, -1) for w in tokens(text)], np.int64)
        known = doc >= 0
        out = []
        for width, (seeds, by_seed) in self.seeds.items():
            if len(doc) < width:
                continue
            run = np.concatenate(([0], np.cumsum(known)))
            h = rolling(doc, width)
            possible = np.flatnonzero(run[width:] - run[:-width] == width)
            where = np.minimum(np.searchsorted(seeds, h[possible]), len(seeds) - 1)
            at = possible[seeds[where] == h[possible]]
            if not len(at):
                continue
            shared = set().union(*(by_seed[x] for x in set(h[at].tolist())))
            for k in sorted(shared):
                item_id, ids, _ = self.items[k]
                own = at[np.isin(h[at], self.hashes[k])]
                tiles = tile(maximal_matches(ids, doc, own, width, self.hashes[k], h), len(ids), width)
                covered = sum(n for _, _, n in tiles) / len(ids)
                if covered >= threshold:
                    out.append((item_id, covered, len(tiles)))
        return out


def _slices(benchmark: DataFrame, slice_bytes: int, min_match: int) -> Iterator[tuple[Broadcast, bool]]:
    """The benchmark's slices, each broadcast when its turn comes, and whether it's the last."""
    n_bytes = benchmark.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    n_slices = max(1, -(-2 * n_bytes // slice_bytes))
    part = F.pmod(F.xxhash64("item_id", "text"), F.lit(n_slices))
    for k in range(n_slices):
        rows = [tuple(r) for r in benchmark.where(part == k).select("item_id", "text").collect()]
        yield benchmark.sparkSession.sparkContext.broadcast((rows, min_match)), k == n_slices - 1


def contaminated(documents: DataFrame, benchmark: DataFrame, threshold: float = THRESHOLD, min_match: int = MIN_MATCH, slice_bytes: int = SLICE_BYTES) -> DataFrame:
    """``doc_id, item_id, coverage, n_tiles``: one row for each document and each item
    that it covers to ``threshold`` or more."""
    ship_package(documents.sparkSession)
    texts, found = documents.select(F.col("doc_id").cast("bigint"), "text"), []
    for shared, last in _slices(benchmark, slice_bytes, min_match):

        def run(batches: Iterator[pa.RecordBatch], shared=shared) -> Iterator[pa.RecordBatch]:
            bench = Benchmark(*shared.value)
            for b in batches:
                out = [(doc_id, *x) for doc_id, text in zip(b["doc_id"].to_pylist(), b["text"].to_pylist(), strict=True) for x in bench.compare(text, threshold)]
                if out:
                    columns = zip(zip(*out, strict=True), (pa.int64(), pa.int64(), pa.float64(), pa.int32()), strict=True)
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in columns], ["doc_id", "item_id", "coverage", "n_tiles"])

        rows = texts.mapInArrow(tidy(run), "doc_id bigint, item_id bigint, coverage double, n_tiles int")
        if not last:
            rows = written(rows, "contaminated")
            shared.destroy()
        found.append(rows)
    return reduce(DataFrame.union, found)


def clean_documents(documents: DataFrame, benchmark: DataFrame, threshold: float = THRESHOLD, min_match: int = MIN_MATCH, slice_bytes: int = SLICE_BYTES) -> DataFrame:
    """The rows, with all their columns, whose own text no item contaminates (map-only)."""
    ship_package(documents.sparkSession)
    for shared, last in _slices(benchmark, slice_bytes, min_match):

        def run(batches: Iterator[pa.RecordBatch], shared=shared) -> Iterator[pa.RecordBatch]:
            bench = Benchmark(*shared.value)
            for b in batches:
                keep = [not bench.compare(text, threshold) for text in b["text"].to_pylist()]
                yield b.filter(pa.array(keep, pa.bool_()))

        documents = documents.mapInArrow(tidy(run), documents.schema)
        if not last:
            documents = written(documents, "clean")
            shared.destroy()
    return documents
