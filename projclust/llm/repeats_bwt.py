"""Exact removal of repeated byte strings by threshold-bounded interval expansion.

A byte is removed if it lies in a string of ``min_bytes`` bytes that also starts anywhere
else, in the same document or another. The suffix order that this needs is kept only at
anchors, so that it can be dealt out:

1. In each window of ``min_bytes`` bytes the k-gram with the smallest hash (the last one,
   on ties) is its anchor. Equal windows have equal anchors at equal offsets, so a window
   can repeat only if its anchor's hash does. Consecutive windows with one anchor form a
   run; runs whose anchor occurs once in the whole corpus are done.
2. The other runs' bytes are dealt out by anchor. In each anchor's group the occurrences
   are sorted by what follows (a suffix order restricted to the anchor), with the common
   prefix lengths of neighbours.
3. Breadth-first backward extension: depth o partitions the occurrences by the o bytes
   before the anchor, each step splitting the intervals by one more preceding byte (the
   transform's next symbol). At depth o, occurrences that are neighbours in an interval
   with a common prefix of ``min_bytes - o`` or more hold the same window. Depths run
   upwards, so prefix lengths come in order and expansion stops at the minimum length;
   intervals of one occurrence, and occurrences whose prefix can't suffice at any depth
   left, are dropped on the way.

A hot anchor (in more than ``hot`` runs: a passage that a third of all texts share) would
gather its occurrences in one task, so its windows are told apart before: each of them
goes by its own 128-bit hash, as if every depth were expanded at once, equal ones are
counted by partial sums, and no task holds the anchor. A window that one task meets again
is known to repeat and isn't sent by itself a second time.

Exact copies of a text are collapsed first: a text of ``min_bytes`` or more that occurs
twice is removed whole, and one of its copies stands for it in the search. Runs of equal
bytes that meet in one task are sent on once.

Edge cases: null text = empty; texts shorter than ``min_bytes`` keep everything; matches
never cross documents; repeated rows are documents of their own, and so copies of each
other; null doc_ids are allowed; empty tables give no rows; extra columns are ignored;
long texts are read in slices that overlap by a window.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from projclust.llm.store import tidy
from projclust.session import new_table_name, ship_package, written

GRAM = 32
SLICE = 1 << 20
_MIX = [np.uint64(x) for x in (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0xD6E8FEB86659FD93)]


def gram_hashes(data: np.ndarray) -> np.ndarray:
    """A 64-bit hash of the 32 bytes from each position on."""
    w = data.astype(np.uint64)
    for step in (1, 2, 4):
        w = w[: len(w) - step] | (w[step:] << np.uint64(8 * step))
    n = len(data) - GRAM + 1
    h = np.zeros(n, np.uint64)
    for i, c in enumerate(_MIX):
        h ^= w[8 * i : 8 * i + n] * c
        h ^= h >> np.uint64(31)
        h *= _MIX[0]
    return h ^ (h >> np.uint64(29))


def sliding_argmin(h: np.ndarray, width: int) -> np.ndarray:
    """For each window of ``width`` values the position of the smallest, the last on ties."""
    n = np.uint64(len(h))
    key = (h & ~np.uint64(0xFFFFFF)) | (n - np.uint64(1) - np.arange(len(h), dtype=np.uint64))
    m, have = key, 1
    while 2 * have <= width:
        m = np.minimum(m[: len(m) - have], m[have:])
        have *= 2
    if have < width:
        m = np.minimum(m[: len(m) - (width - have)], m[width - have :])
    return (n - np.uint64(1) - (m & np.uint64(0xFFFFFF))).astype(np.int64)


def runs(data: np.ndarray, starts: np.ndarray, stops: np.ndarray, size: int) -> tuple[np.ndarray, ...]:
    """(anchor hash, document, anchor, first window, last window) of all runs in
    ``data``, where document i spans ``starts[i]:stops[i]``; positions are in ``data``."""
    if len(data) < size:
        return tuple(np.empty(0, np.int64) for _ in range(5))
    h = gram_hashes(data)
    anchor = sliding_argmin(h, size - GRAM + 1)
    doc = np.repeat(np.arange(len(starts)), stops - starts)
    at = np.arange(len(anchor))
    at = at[at + size <= stops[doc[: len(at)]]]
    a, d = anchor[at], doc[at]
    if not len(at):
        return tuple(np.empty(0, np.int64) for _ in range(5))
    new = np.concatenate(([True], (a[1:] != a[:-1]) | (d[1:] != d[:-1])))
    first = np.flatnonzero(new)
    last = np.concatenate((first[1:], [len(at)])) - 1
    return h[a[first]].view(np.int64), d[first], a[first], at[first], at[last]


def _texts(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """All bytes of a binary column and its offsets."""
    column = column.cast(pa.large_binary())
    offsets = np.frombuffer(column.buffers()[1], np.int64)[column.offset : column.offset + len(column) + 1]
    data = column.buffers()[2]
    return (np.frombuffer(data, np.uint8) if data is not None and data.size else np.empty(0, np.uint8)), offsets


def _slices(offsets: np.ndarray, size: int) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """(document, start, stop) groups of about SLICE bytes; long documents in overlapping parts."""
    doc, lo, hi, held = [], [], [], 0
    for i in range(len(offsets) - 1):
        a, b = int(offsets[i]), int(offsets[i + 1])
        if b - a < size:
            continue
        for s in range(a, max(a + 1, b - size + 1), SLICE):
            e = min(b, s + SLICE + size - 1)
            if held and held + e - s > SLICE:
                yield np.array(doc), np.array(lo), np.array(hi)
                doc, lo, hi, held = [], [], [], 0
            doc.append(i), lo.append(s), hi.append(e)
            held += e - s
    if held:
        yield np.array(doc), np.array(lo), np.array(hi)


def batch_runs(column: pa.Array, size: int) -> Iterator[tuple[np.ndarray, ...]]:
    """(hash, row, anchor, first, last) of a column's texts; positions within each text."""
    data, offsets = _texts(column)
    for doc, lo, hi in _slices(offsets, size):
        if len(lo) == 1 or (lo[1:] == hi[:-1]).all():
            joined, starts = data[lo[0] : hi[-1]], lo - lo[0]
        else:
            joined = np.concatenate([data[a:b] for a, b in zip(lo, hi, strict=True)])
            starts = np.concatenate(([0], np.cumsum(hi - lo)[:-1]))
        h, d, a, s, e = runs(joined, starts, starts + (hi - lo), size)
        shift = (lo - offsets[doc] - starts)[d] if len(d) else np.empty(0, np.int64)
        yield h, doc[d] if len(d) else d, a + shift, s + shift, e + shift


class _RangeMin:
    def __init__(self, x: np.ndarray):
        self.rows = [x]
        while 2 << (len(self.rows) - 1) <= len(x):
            last, step = self.rows[-1], 1 << (len(self.rows) - 1)
            self.rows.append(np.minimum(last[: len(last) - step], last[step:]))
        self.table = np.full((len(self.rows), len(x)), -1, x.dtype)
        for k, r in enumerate(self.rows):
            self.table[k, : len(r)] = r

    def of(self, lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
        """Smallest of x[lo..hi], both ends in."""
        k = np.frexp((hi - lo + 1).astype(np.float64))[1] - 1
        return np.minimum(self.table[k, lo], self.table[k, hi + 1 - (1 << k)])


def expand(group: np.ndarray, texts: list[bytes], omin: np.ndarray, omax: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Backward extension over occurrences of anchors.

    Occurrence i is in anchor group ``group[i]``; ``texts[i]`` runs from ``omax[i]`` bytes
    before its anchor to ``size - omin[i]`` bytes after its start; its windows start
    ``omin[i]`` to ``omax[i]`` bytes before the anchor. Returns the occurrences that have
    a repeated window, with the smallest and largest such offset.
    """
    n, most = len(texts), int(omax.max()) if len(texts) else 0
    right, left = np.zeros((n, size), np.uint8), np.zeros((n, most), np.uint8)
    for i, (t, o) in enumerate(zip(texts, omax.tolist(), strict=True)):
        x = np.frombuffer(t, np.uint8)
        right[i, : len(t) - o] = x[o:]
        left[i, :o] = x[:o][::-1]
    words = np.zeros((n, -(-size // 8) * 8), np.uint8)
    words[:, :size] = right
    words = words.view(">u8")
    # of equal padded strings the one that ends first comes first, as it is a prefix
    order = np.lexsort((-omin, *[words[:, i] for i in range(words.shape[1] - 1, -1, -1)], group))
    sorted_right, g = right[order], group[order]
    differs = sorted_right[1:] != sorted_right[:-1]
    lcp = np.where(differs.any(axis=1), differs.argmax(axis=1), size)
    have = (size - omin)[order]
    lcp = np.minimum(lcp, np.minimum(have[1:], have[:-1]))
    lcp = np.concatenate(([-1], np.where(g[1:] == g[:-1], lcp, -1))).astype(np.int16)
    shortest = _RangeMin(lcp)
    best = np.maximum(lcp, np.concatenate((lcp[1:], [-1])))
    least, top = np.full(n, 1 << 15), np.full(n, -1)
    rank = np.flatnonzero(best >= size - omax[order])  # positions in suffix order, still open
    interval = g[rank]
    for o in range(most + 1):
        if len(rank) < 2:
            break
        same = interval[1:] == interval[:-1]
        common = np.full(len(same), -1)
        pair = np.flatnonzero(same)  # ranks rise only within an interval
        common[pair] = shortest.of(rank[pair] + 1, rank[pair + 1])
        enough = common >= size - o
        hit = np.concatenate(([False], enough)) | np.concatenate((enough, [False]))
        who = order[rank[hit]]
        who = who[(omin[who] <= o) & (o <= omax[who])]
        least[who] = np.minimum(least[who], o)
        top[who] = o
        own = order[rank]
        # at deeper levels an interval only gets smaller: drop what can't reach the length
        near = np.maximum(np.concatenate(([-1], common)), np.concatenate((common, [-1])))
        open_ = (omax[own] > o) & (near >= size - omax[own])
        rank, interval, own = rank[open_], interval[open_], own[open_]
        _, interval = np.unique(interval, return_inverse=True)
        key = interval * 256 + left[own, o] if len(own) else interval
        by = np.argsort(key, kind="stable")
        key, rank = key[by], rank[by]
        alone = np.concatenate(([True], key[1:] != key[:-1])) & np.concatenate((key[1:] != key[:-1], [True])) if len(key) else np.empty(0, bool)
        rank, interval = rank[~alone], key[~alone]
    found = np.flatnonzero(top >= 0)
    return found, least[found], top[found]


def hot_windows(part: bytes, h: int, rid: int, a: int, s: int, size: int, met: dict[bytes, tuple]) -> list[tuple]:
    """Rows (key, h, rid, a, first, last, bytes, window) of a hot anchor's run: each window
    that this task meets for the first time by its hash, and those that it met before, which
    are known to repeat, as whole stretches. ``met`` has the first place of each window, or
    nothing once that is sent as known too."""
    out, known = [], []
    for x in range(len(part) - size + 1):
        window = hashlib.blake2b(part[x : x + size], digest_size=16).digest()
        first = met.get(window)
        if first is None:
            if len(met) > 300_000:
                met.clear()
            met[window] = rid, a, s + x
            out.append((None, h, rid, a, s + x, s + x, None, window))
            continue
        if first:
            at, anchor, y = first
            out.append((at, h, at, anchor, y, y, None, None))
            met[window] = ()
        if known and known[-1][1] == s + x - 1:
            known[-1][1] = s + x
        else:
            known.append([s + x, s + x])
    return out + [(rid, h, rid, a, x, y, None, None) for x, y in known]


def repeated_spans(documents: DataFrame, min_bytes: int = 200, bucket_bytes: int = 128 << 20, hot: int = 60_000) -> tuple[DataFrame, DataFrame]:
    """(staged table, spans). Staged: ``rid, doc_id, body, whole`` with ``whole`` true
    where the text has a copy; spans: ``rid, spans(start, stop)`` for other texts."""
    spark = documents.sparkSession
    ship_package(spark)
    size = min_bytes
    body = F.encode(F.coalesce(F.col("text"), F.lit("")), "UTF-8")
    total = documents.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    n = max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-total // bucket_bytes))
    table = new_table_name(spark, "repeats")
    rows = documents.select(F.monotonically_increasing_id().alias("rid"), F.col("doc_id").cast("bigint"), body.alias("body")).withColumn("sum", F.md5("body"))
    # bucketed by row: later joins on rid move only their small side
    rows.repartition(n, "rid").write.bucketBy(n, "rid").format("parquet").saveAsTable(table)
    staged = spark.table(table)
    copies = staged.groupBy("sum").agg(F.min("rid").alias("rid"), F.count("*").alias("copies"))
    firsts = written(copies.select("rid", "copies"), "first-copies")

    def anchors(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Runs, and for each hash that a batch has several times one more row without a
        run: those runs are known to repeat, so only that row need meet other batches."""
        names, kinds = ["h", "rid", "a", "s", "e", "known"], [pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.int32(), pa.bool_()]
        for b in batches:
            parts = [x for x in batch_runs(b["body"], size) if len(x[0])]
            if not parts:
                continue
            h, row, a, s, e = (np.concatenate(x) for x in zip(*parts, strict=True))
            once, at, n = np.unique(h, return_inverse=True, return_counts=True)
            arrays = [h, b["rid"].to_numpy()[row], a, s, e, n[at] > 1]
            yield pa.RecordBatch.from_arrays([pa.array(x).cast(k) for x, k in zip(arrays, kinds, strict=True)], names)
            once = once[n > 1]
            yield pa.RecordBatch.from_arrays([pa.array(once), *(pa.nulls(len(once), k) for k in kinds[1:5]), pa.array(np.zeros(len(once), bool))], names)

    found = staged.join(firsts.hint("shuffle_hash"), "rid", "left_semi").select("rid", "body").mapInArrow(tidy(anchors), "h bigint, rid bigint, a int, s int, e int, known boolean")
    met = F.when(F.col("known"), F.xxhash64("rid", "a", "s")).otherwise(F.col("h"))
    again = found.withColumn("met", met).withColumn("n", F.count("*").over(Window.partitionBy("met"))).where("rid is not null and (known or n > 1)")
    again = written(again.select("h", "rid", "a", "s", "e"), "repeated-anchors")
    many = written(again.groupBy("h").count().where(F.col("count") > hot).select("h", F.lit(True).alias("hot")), "hot-anchors")
    again = again.join(many, "h", "left")
    per_text = again.groupBy("rid").agg(F.collect_list(F.struct("h", "a", "s", "e", F.coalesce("hot", F.lit(False)).alias("hot"))).alias("runs"))

    def contexts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names, kinds = ["key", "h", "rid", "a", "s", "e", "bytes", "window"], [pa.int64()] * 3 + [pa.int32()] * 3 + [pa.binary()] * 2
        seen: dict[bytes, tuple] = {}
        met: dict[bytes, tuple] = {}
        for b in batches:
            out = []
            for rid, text, own in zip(b["rid"].to_pylist(), b["body"].to_pylist(), b["runs"], strict=True):
                own = own.values
                for h, a, s, e, is_hot in zip(*(own.field(c).to_pylist() for c in ("h", "a", "s", "e", "hot")), strict=True):
                    part = text[s : e + size]
                    mark = hashlib.blake2b(part, digest_size=16, key=h.to_bytes(8, "little", signed=True)).digest()
                    if mark in seen:  # equal bytes: both repeat, one copy goes on
                        out.append((rid, h, rid, a, s, e, None, None))
                        first = seen[mark]
                        if first:
                            out.append((first[0], h, *first, None, None))
                            seen[mark] = ()
                    else:
                        if len(seen) > 300_000:
                            seen.clear()
                        seen[mark] = rid, a, s, e
                        out += hot_windows(part, h, rid, a, s, size, met) if is_hot else [(h, h, rid, a, s, e, part, None)]
                if len(out) > 20_000:
                    yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*out, strict=True), kinds, strict=True)], names)
                    out = []
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*out, strict=True), kinds, strict=True)], names)

    sent = staged.select("rid", "body").join(per_text.hint("shuffle_hash"), "rid").mapInArrow(tidy(contexts), "key bigint, h bigint, rid bigint, a int, s int, e int, bytes binary, window binary")
    if many.limit(1).count():
        sent = written(sent, "anchor-contexts")
        windows = sent.where("window is not null").select("window", "rid", "s")
        twice = windows.groupBy("window").count().where("count > 1").select("window")
        told = windows.join(twice, "window", "left_semi").select("rid", F.col("s").cast("bigint").alias("start"), (F.col("s") + size).cast("bigint").alias("stop"))
        sent = sent.where("window is null")
    else:
        told = None
    dealt = sent.drop("window").repartition("key").sortWithinPartitions("key")

    def resolve(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def spans(t: pa.Table) -> pa.RecordBatch:
            rid, a, s, e = (t[c].to_numpy() for c in ("rid", "a", "s", "e"))
            known = t["bytes"].is_null().to_numpy()
            start, stop, who = s[known], e[known] + size, rid[known]
            i = np.flatnonzero(~known)
            if len(i):
                h = t["h"].to_numpy()[i]
                hit, least, top = expand(np.unique(h, return_inverse=True)[1], t["bytes"].take(i).to_pylist(), (a - e)[i], (a - s)[i], size)
                start, stop, who = np.concatenate((start, a[i][hit] - top)), np.concatenate((stop, a[i][hit] - least + size)), np.concatenate((who, rid[i][hit]))
            return pa.RecordBatch.from_arrays([pa.array(who), pa.array(start.astype(np.int64)), pa.array(stop.astype(np.int64))], ["rid", "start", "stop"])

        held, n = [], 0
        for b in batches:
            held.append(pa.Table.from_batches([b]))
            n += len(b)
            if n < 60_000:
                continue
            t = pa.concat_tables(held)
            key = t["key"].to_numpy()
            cut = int(np.searchsorted(key, key[-1]))
            if cut:
                yield spans(t.slice(0, cut))
            held, n = [t.slice(cut)], len(t) - cut
        if n:
            yield spans(pa.concat_tables(held))

    spans = dealt.mapInArrow(tidy(resolve), "rid bigint, start bigint, stop bigint")
    spans = spans.unionByName(told) if told is not None else spans
    spans = written(spans.groupBy("rid").agg(F.collect_list(F.struct("start", "stop")).alias("spans")), "spans")
    twice = firsts.where("copies > 1").select(F.col("rid").alias("first"))
    twice = staged.select(F.col("rid").alias("first"), "sum").join(twice, "first").select("sum")
    whole = staged.select("rid", "sum").join(twice, "sum", "left_semi").select("rid", F.lit(True).alias("whole"))
    marks = whole.join(spans, "rid", "full").select("rid", F.coalesce("whole", F.lit(False)).alias("whole"), "spans")
    return staged.select("rid", "doc_id", "body"), marks


def without_repeats(documents: DataFrame, min_bytes: int = 200, **how) -> DataFrame:
    """``doc_id, n_bytes, n_removed, n_spans, kept_sha256, removed(start, stop)`` per row."""
    staged, marks = repeated_spans(documents, min_bytes, **how)
    span = pa.list_(pa.struct([("start", pa.int64()), ("stop", pa.int64())]))

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out = []
            for doc_id, body, whole, spans in zip(*(b[c].to_pylist() for c in ("doc_id", "body", "whole", "spans")), strict=True):
                if whole and len(body) >= min_bytes:
                    spans = [{"start": 0, "stop": len(body)}]
                merged: list[list[int]] = []
                for x in sorted((x["start"], x["stop"]) for x in spans or ()):
                    if merged and x[0] <= merged[-1][1]:
                        merged[-1][1] = max(merged[-1][1], x[1])
                    else:
                        merged.append(list(x))
                kept, at = hashlib.sha256(), 0
                for s, e in merged:
                    kept.update(body[at:s])
                    at = e
                kept.update(body[at:])
                out.append((doc_id, len(body), sum(e - s for s, e in merged), len(merged), kept.hexdigest(), [{"start": s, "stop": e} for s, e in merged]))
            if out:
                kinds = [pa.int64()] * 4 + [pa.string(), span]
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*out, strict=True), kinds, strict=True)], ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "removed"])

    joined = staged.join(marks.hint("shuffle_hash"), "rid", "left").select("doc_id", "body", F.coalesce("whole", F.lit(False)).alias("whole"), "spans")
    return joined.mapInArrow(tidy(cut), "doc_id bigint, n_bytes bigint, n_removed bigint, n_spans bigint, kept_sha256 string, removed array<struct<start:bigint,stop:bigint>>")
