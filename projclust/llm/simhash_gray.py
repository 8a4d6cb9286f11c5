"""SimHash near-duplicates with a Gray-order hierarchical index.

Fingerprints: lower-case A-Z, words ``[^\\x20\\x09-\\x0D]+``, shingles of ``width`` words
(repeats count), XXH64 with seed 42; a bit is set if it is set in over half the hashes.

Search for all links at ``max_diff`` or fewer differing bits: the 64 bits are cut into
``blocks`` parts; two fingerprints that differ in at most d bits agree on at least
``blocks - d`` whole parts, so each distinct fingerprint is filed under every choice of
``blocks - d`` parts and linked ones meet in some bucket. Within a bucket the
fingerprints are sorted by Gray rank, so neighbours share long bit patterns; nodes of
``FANOUT`` entries keep the mask of the bits that all of them share and that pattern,
level above level. A search descends pairs of nodes from the root: the differing bits
under both masks bound the distance from below, and pairs above ``max_diff`` are dropped
with all that is under them. Node pairs already known to be one component are dropped
too. A bucket gives a spanning forest of its links, not all pairs; components over the
forests are those over all links.

A bucket of more than ``split`` fingerprints (near copies by the thousand) is cut, in Gray
order, into pieces. The same index over the pieces' shared bit patterns tells which pairs
of pieces can hold a link, and each such pair becomes a task of its own, so no task holds
the bucket and far pieces never meet.

Edge cases: null or empty text, or one without words, has fingerprint zero and is linked
like any other; texts of fewer words than the width are one shingle; repeated rows with
one doc_id are one member; rows with null doc_id get a fingerprint and the component's
smallest doc_id (null if none has one); an empty table gives no rows; extra columns,
whatever their names, are ignored. Long texts are read in whole.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from projclust.llm.components import components
from projclust.llm.store import free_name, tidy
from projclust.session import ship_package, written

FANOUT = 16
SPLIT = 4096


def fingerprint(text: str | None, width: int = 4, seed: int = 42) -> int:
    """The fingerprint of one text."""
    words = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not words:
        return 0
    h64 = xxhash.xxh64_intdigest
    joined = b" ".join(words)
    if len(words) < width:
        return h64(joined, seed)
    length = np.fromiter(map(len, words), np.int64, len(words))
    stop = np.cumsum(length + 1) - 1
    start = stop - length
    first, last = start[: len(words) - width + 1].tolist(), stop[width - 1 :].tolist()
    hashes = np.array([h64(joined[a:b], seed) for a, b in zip(first, last, strict=True)], "<u8")
    ones = np.zeros(64, np.int64)
    for i in range(0, len(hashes), 1 << 16):
        ones += np.unpackbits(hashes[i : i + (1 << 16)].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(2 * ones > len(hashes), bitorder="little").view("<u8")[0])


def fingerprints(documents: DataFrame, width: int = 4) -> DataFrame:
    """``doc_id, fp`` (fp as a signed long) for each row."""
    ship_package(documents.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            fps = np.array([fingerprint(t, width) for t in b["text"].to_pylist()], np.uint64)
            yield pa.RecordBatch.from_arrays([b["doc_id"], pa.array(fps.view(np.int64))], ["doc_id", "fp"])

    return documents.select(F.col("doc_id").cast("bigint"), "text").mapInArrow(tidy(run), "doc_id bigint, fp bigint")


def gray_rank(codes: np.ndarray) -> np.ndarray:
    """Position of each code in the binary-reflected Gray sequence."""
    r = codes.copy()
    for shift in (1, 2, 4, 8, 16, 32):
        r ^= r >> np.uint64(shift)
    return r


def part_masks(blocks: int, keep: int) -> list[int]:
    """The bits of every choice of ``keep`` of ``blocks`` parts of 64 bits."""
    edges = [round(64 * i / blocks) for i in range(blocks + 1)]
    parts = [((1 << (b - a)) - 1) << a for a, b in zip(edges, edges[1:], strict=False)]
    return [sum(c) for c in combinations(parts, keep)]


class _Forest:
    """Labels of the entries, merged in batches; remembers the edges that merged."""

    def __init__(self, n: int):
        self.label = np.arange(n)
        self.edges: list[np.ndarray] = []

    def merge(self, a: np.ndarray, b: np.ndarray) -> None:
        while len(a):
            la, lb = self.label[a], self.label[b]
            open_ = la != lb
            a, b, la, lb = a[open_], b[open_], la[open_], lb[open_]
            if not len(a):
                return
            hi, lo = np.maximum(la, lb), np.minimum(la, lb)
            order = np.lexsort((lo, hi))
            first = order[np.concatenate(([True], hi[order][1:] != hi[order][:-1]))]  # each root hooks once
            self.edges.append(np.stack((a[first], b[first]), 1))
            parent = np.arange(len(self.label))
            parent[hi[first]] = lo[first]
            while True:
                up = parent[parent]
                if (up == parent).all():
                    break
                parent = up
            self.label = parent[self.label]


class GrayIndex:
    """Hierarchical index over fingerprints grouped in buckets.

    ``bucket`` must be sorted, and within a bucket the codes be in Gray order. A node
    never spans buckets. Entries may be groups themselves: then ``masks`` has the bits that
    all of a group share, and ``codes`` those bits.
    """

    def __init__(self, bucket: np.ndarray, codes: np.ndarray, masks: np.ndarray | None = None):
        self.codes = codes
        n = len(codes)
        lo = np.arange(n)
        self.levels = [(codes, np.full(n, ~np.uint64(0)) if masks is None else masks, lo, lo + 1)]  # pattern, mask, children from, to
        group = bucket
        while True:
            starts = np.flatnonzero(np.concatenate(([True], group[1:] != group[:-1]))) if len(group) else np.empty(0, np.int64)
            sizes = np.diff(np.concatenate((starts, [len(group)])))
            if len(sizes) == 0 or sizes.max() == 1:
                break
            counts = -(-sizes // FANOUT)
            within = np.arange(counts.sum()) - np.repeat(np.cumsum(counts) - counts, counts)
            first = np.repeat(starts, counts) + FANOUT * within
            last = np.minimum(first + FANOUT, np.repeat(starts + sizes, counts))
            pattern, mask, _, _ = self.levels[-1]
            ones = np.bitwise_and.reduceat(pattern, first)
            any_ = np.bitwise_or.reduceat(pattern, first)
            shared = np.bitwise_and.reduceat(mask, first) & ~(ones ^ any_)
            self.levels.append((ones & shared, shared, first, last))
            group = np.repeat(group[starts], counts)

    def _expand(self, level: int, a: np.ndarray, b: np.ndarray, max_diff: int, own: bool) -> tuple[np.ndarray, np.ndarray]:
        """Pairs of children of node pairs (a <= b) that aren't too far apart, each
        unordered pair once; ``own``: also each child with itself."""
        _, _, lo, hi = self.levels[level]
        na, nb = hi[a] - lo[a], hi[b] - lo[b]
        total = na * nb
        pair = np.repeat(np.arange(len(a)), total)
        k = np.arange(total.sum()) - np.repeat(np.cumsum(total) - total, total)
        x, y = lo[a][pair] + k // nb[pair], lo[b][pair] + k % nb[pair]
        keep = x <= y if own else x < y
        x, y = x[keep], y[keep]
        pattern, mask, _, _ = self.levels[level - 1]
        near = np.bitwise_count((pattern[x] ^ pattern[y]) & mask[x] & mask[y]) <= max_diff
        return x[near], y[near]

    def forest(self, max_diff: int, chunk: int = 1 << 12) -> np.ndarray:
        """Index pairs of a spanning forest of all links within buckets."""
        found = _Forest(len(self.codes))
        top = len(self.levels) - 1
        roots = np.arange(len(self.levels[top][0])) if top else np.empty(0, np.int64)
        stack = [(top, roots[i : i + chunk], roots[i : i + chunk]) for i in range(0, len(roots), chunk)]
        while stack:
            level, a, b = stack.pop()
            a, b = self._expand(level, a, b, max_diff, level > 1)
            if level == 1:
                found.merge(a, b)
                continue
            one = self._uniform(level - 1, found.label)
            known = (one[a] >= 0) & (one[a] == one[b])
            a, b = a[~known], b[~known]
            # nodes near in Gray order last in the list, so they are searched first
            order = np.argsort(a - b, kind="stable")
            a, b = a[order], b[order]
            stack += [(level - 1, a[i : i + chunk], b[i : i + chunk]) for i in range(0, len(a), chunk)]
        return np.concatenate(found.edges) if found.edges else np.empty((0, 2), np.int64)

    def near(self, max_diff: int, chunk: int = 1 << 12) -> Iterator[np.ndarray]:
        """All pairs of entries (each with itself too) that can be within ``max_diff``."""
        top = len(self.levels) - 1
        roots = np.arange(len(self.levels[top][0]))
        if not top:
            yield np.stack((roots, roots), 1)
            return
        stack = [(top, roots[i : i + chunk], roots[i : i + chunk]) for i in range(0, len(roots), chunk)]
        while stack:
            level, a, b = stack.pop()
            a, b = self._expand(level, a, b, max_diff, True)
            if level == 1:
                yield np.stack((a, b), 1)
            else:
                stack += [(level - 1, a[i : i + chunk], b[i : i + chunk]) for i in range(0, len(a), chunk)]

    def _uniform(self, level: int, label: np.ndarray) -> np.ndarray:
        """For each node the label that all entries under it share, else -1."""
        for _, _, lo, hi in self.levels[1 : level + 1]:
            least, most = np.minimum.reduceat(label, lo), np.maximum.reduceat(label, lo)
            label = np.where(least == most, least, -1)
        return label


def linked_within(bucket: np.ndarray, fps: np.ndarray, max_diff: int) -> np.ndarray:
    """Fingerprint pairs of a spanning forest of each bucket's links."""
    codes = fps.view(np.uint64)
    order = np.lexsort((gray_rank(codes), bucket))
    bucket, codes = bucket[order], codes[order]
    once = np.concatenate(([True], (bucket[1:] != bucket[:-1]) | (codes[1:] != codes[:-1]))) if len(codes) else np.empty(0, bool)
    bucket, codes = bucket[once], codes[once]
    return codes.view(np.int64)[GrayIndex(bucket, codes).forest(max_diff)]


def links(distinct: DataFrame, max_diff: int = 4, blocks: int = 6, split: int = SPLIT) -> DataFrame:
    """``a, b``: links between distinct fingerprints (column ``fp``) whose components are
    those of all links at ``max_diff`` or fewer bits."""
    ship_package(distinct.sparkSession)
    masks = part_masks(blocks, blocks - max_diff)
    # a mask's bits of the fingerprint, hashed with the mask's number: equal keys for equal bits
    keys = F.array(*[F.xxhash64(F.lit(i), F.col("fp").bitwiseAND(F.lit(m - (1 << 64) if m >> 63 else m))) for i, m in enumerate(masks)])
    filed = distinct.select("fp", F.explode(keys).alias("bucket"))

    def within(bucket: np.ndarray, fps: np.ndarray) -> np.ndarray:
        return linked_within(bucket, fps, max_diff)

    def edges(pairs: np.ndarray) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(pairs[:, 0]), pa.array(pairs[:, 1])], ["a", "b"])

    def first(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Streams rows sorted by bucket and rank; passes pieces of large buckets on."""
        held: list[tuple[np.ndarray, np.ndarray]] = []
        size, piece, passing = 0, 0, 0

        def tell(pairs):
            n = len(pairs)
            return pa.RecordBatch.from_arrays([pa.array(pairs[:, 0]), pa.array(pairs[:, 1]), pa.nulls(n, pa.int64()), pa.nulls(n, pa.int32()), pa.nulls(n, pa.list_(pa.int64()))], ["a", "b", "bucket", "piece", "fps"])

        def pass_on(bucket, piece, fps):
            return pa.RecordBatch.from_arrays([pa.nulls(1, pa.int64()), pa.nulls(1, pa.int64()), pa.array([bucket], pa.int64()), pa.array([piece], pa.int32()), pa.array([fps], pa.list_(pa.int64()))], ["a", "b", "bucket", "piece", "fps"])

        for b in batches:
            held.append((b["bucket"].to_numpy(), b["fp"].to_numpy()))
            size += len(b)
            if size < split:
                continue
            bucket, fps = (np.concatenate(x) for x in zip(*held, strict=True))
            last = bucket[-1]
            cut = int(np.searchsorted(bucket, last))
            piece = 0 if piece and not cut and passing != last else piece
            if cut:
                done_bucket, done_fps = bucket[:cut], fps[:cut]
                if piece:  # the end of a bucket that was passed on in pieces
                    own = done_bucket == passing
                    if own.any():
                        yield pass_on(passing, piece, done_fps[own])
                    piece = 0
                    done_bucket, done_fps = done_bucket[~own], done_fps[~own]
                yield tell(within(done_bucket, done_fps))
            bucket, fps = bucket[cut:], fps[cut:]
            while len(fps) >= split:
                passing = last
                yield pass_on(last, piece, fps[:split])
                piece += 1
                bucket, fps = bucket[split:], fps[split:]
            held, size = [(bucket, fps)], len(fps)
        if held:
            bucket, fps = (np.concatenate(x) for x in zip(*held, strict=True))
            if piece and len(fps):
                own = bucket == passing
                if own.any():
                    yield pass_on(passing, piece, fps[own])
                bucket, fps = bucket[~own], fps[~own]
            if len(fps):
                yield tell(within(bucket, fps))

    gray = F.col("fp")
    for shift in (1, 2, 4, 8, 16, 32):
        gray = gray.bitwiseXOR(F.shiftrightunsigned(gray, shift))
    sorted_ = filed.withColumn("rank", gray).repartition("bucket").sortWithinPartitions("bucket", "rank").select("bucket", "fp")
    staged = written(sorted_.mapInArrow(tidy(first), "a bigint, b bigint, bucket bigint, piece int, fps array<bigint>"), "gray-links")
    pieces = staged.where("bucket is not null").select("bucket", "piece", "fps")

    def meeting(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """The pairs of a bucket's pieces that can hold a link."""
        for b in batches:
            for bucket, own in zip(b["bucket"].to_pylist(), b["own"], strict=True):
                piece, ones, any_ = (own.values.field(c).to_numpy() for c in ("piece", "ones", "any"))
                by = np.argsort(piece)
                piece, ones, any_ = piece[by], ones[by].view(np.uint64), any_[by].view(np.uint64)
                shared = ~(ones ^ any_)
                for pairs in GrayIndex(np.zeros(len(piece), np.int64), ones & shared, shared).near(max_diff):
                    yield pa.RecordBatch.from_arrays([pa.array(np.full(len(pairs), bucket)), *(pa.array(piece[x]) for x in pairs.T)], ["bucket", "i", "j"])

    fold = lambda f: F.aggregate(F.col("fps"), F.col("fps")[0], f)
    summary = pieces.select("bucket", F.struct("piece", fold(lambda a, x: a.bitwiseAND(x)).alias("ones"), fold(lambda a, x: a.bitwiseOR(x)).alias("any")).alias("s"))
    near = summary.groupBy("bucket").agg(F.collect_list("s").alias("own")).mapInArrow(tidy(meeting), "bucket bigint, i int, j int")
    paired = near.join(pieces.toDF("bucket", "i", "x"), ["bucket", "i"]).join(pieces.toDF("bucket", "j", "y"), ["bucket", "j"])
    paired = paired.select(F.when(F.col("i") == F.col("j"), F.col("x")).otherwise(F.concat("x", "y")).alias("fps"))

    def second(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for fps in b["fps"]:
                x = fps.values.to_numpy()
                yield edges(within(np.zeros(len(x), np.int64), x))

    return staged.where("a is not null").select("a", "b").union(paired.mapInArrow(tidy(second), "a bigint, b bigint"))


def near_duplicates(documents: DataFrame, max_diff: int = 4, width: int = 4, blocks: int = 6) -> DataFrame:
    """``doc_id, fp, component_id`` for each row of ``documents``: the component of all
    links at ``max_diff`` or fewer differing bits, named by its smallest doc_id."""
    fps = written(fingerprints(documents, width), "fingerprints")
    own = fps.groupBy("fp").agg(F.min("doc_id").alias("first"))
    roots = components(links(own.select("fp"), max_diff, blocks))
    linked = own.join(roots.withColumnRenamed("node", "fp"), "fp", "left").select("fp", F.coalesce("root", "fp").alias("root"), "first")
    named = linked.groupBy("root").agg(F.min("first").alias("component_id"))
    known = written(linked.join(named, "root").select("fp", "component_id"), "components")
    return fps.join(known, "fp").select("doc_id", "fp", "component_id")


def fingerprint_hex(fp: F.Column | str = "fp") -> F.Column:
    return F.lower(F.lpad(F.hex(fp), 16, "0"))


def shingle_hashes(text: str | None, width: int = 5) -> np.ndarray:
    """The distinct shingles of a text as sorted signed 64-bit hashes."""
    words = (text or "").encode("utf-8", "surrogatepass").lower().split()
    grams = (b" ".join(words[i : i + width]) for i in range(max(len(words) - width + 1, min(1, len(words)))))
    return np.unique(np.fromiter(map(xxhash.xxh64_intdigest, grams), np.uint64).view(np.int64))


def word_fingerprint(words: list[bytes], seed: int = 42) -> int:
    """The fingerprint of the set of words, each counted once; zero without words."""
    if not words:
        return 0
    hashes = np.fromiter((xxhash.xxh64_intdigest(w, seed) for w in set(words)), np.uint64).astype("<u8")
    ones = np.zeros(64, np.int64)
    for i in range(0, len(hashes), 1 << 16):
        ones += np.unpackbits(hashes[i : i + (1 << 16)].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(2 * ones > len(hashes), bitorder="little").view("<u8")[0])


def _traits(documents: DataFrame) -> DataFrame:
    """``doc_id, words, raw, fp, rows`` for each doc_id: ``words`` names the word sequence,
    ``raw`` the text. Of several texts of one doc_id the one that sorts first stands."""
    ship_package(documents.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            fps, names = [], []
            for text in b["text"]:
                words = (text.as_py() or "").encode("utf-8", "surrogatepass").lower().split()
                fps.append(word_fingerprint(words))
                names.append(xxhash.xxh3_128_digest(b" ".join(words)))
            yield pa.RecordBatch.from_arrays([b["doc_id"], pa.array(names, pa.binary()), b["raw"], pa.array(np.array(fps, np.uint64).view(np.int64))], ["doc_id", "words", "raw", "fp"])

    each = _texts(documents).mapInArrow(tidy(run), "doc_id bigint, words binary, raw bigint, fp bigint")
    one = each.groupBy("doc_id").agg(F.min(F.struct("words", "raw", "fp")).alias("t"), F.count("*").alias("rows"))
    return one.select("doc_id", "t.words", "t.raw", "t.fp", "rows")


def _texts(documents: DataFrame) -> DataFrame:
    """``doc_id, text, raw`` of the rows with a doc_id; ``raw`` is a hash of the text."""
    return documents.where("doc_id is not null").select(F.col("doc_id").cast("bigint"), "text", F.xxhash64("text").alias("raw"))


def _chosen(documents: DataFrame, several: DataFrame, gone: DataFrame) -> DataFrame:
    """``doc_id, text`` without the documents ``gone``, of several texts of one doc_id the
    one that ``several`` names by its hash."""
    rows = _texts(documents).join(gone, "doc_id", "left_anti").join(several.toDF("doc_id", "only"), "doc_id", "left")
    return rows.where("only is null or only = raw").select("doc_id", "text")


def _sets(candidates: DataFrame, texts: DataFrame, width: int) -> DataFrame:
    """``doc_id, grams``: the shingle set of each document in the candidate pairs."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for doc_id, text in zip(b["doc_id"], b["text"], strict=True):
                grams = pa.array([shingle_hashes(text.as_py(), width)], pa.list_(pa.int64()))
                yield pa.RecordBatch.from_arrays([pa.array([doc_id.as_py()], pa.int64()), grams], ["doc_id", "grams"])

    # written, so that Spark knows its size and moves the texts only if it is large
    wanted = written(candidates.select(F.explode(F.array("a", "b")).alias("doc_id")).distinct(), "wanted")
    found = texts.join(wanted, "doc_id", "left_semi")
    # rows of one doc_id here are equal in their text
    return written(found.mapInArrow(tidy(run), "doc_id bigint, grams array<bigint>"), "shingle-sets").dropDuplicates(["doc_id"])


def _alike(candidates: DataFrame, sets: DataFrame, similarity: float) -> DataFrame:
    """The candidate pairs whose shingle sets reach the Jaccard similarity."""
    pairs = candidates.join(sets.select(F.col("doc_id").alias("a"), F.col("grams").alias("_a")), "a").join(sets.select(F.col("doc_id").alias("b"), F.col("grams").alias("_b")), "b")
    both = F.size(F.array_intersect("_a", "_b"))
    return pairs.where(both >= similarity * (F.size("_a") + F.size("_b") - both)).select(*candidates.columns)


def _fingerprint_pairs(nodes: DataFrame, max_diff: int = 2, blocks: int = 4) -> DataFrame:
    """``a, b``: documents to be compared: of each fingerprint the smallest doc_id with all
    others of it, and with those of linked fingerprints."""
    own = written(nodes.groupBy("fp").agg(F.min("doc_id").alias("name")), "own-fingerprints")
    near = links(own.select("fp"), max_diff, blocks).join(own.toDF("a", "_a"), "a").join(own.toDF("b", "_b"), "b").select("_a", "_b")
    same = nodes.select("doc_id", "fp").join(own, "fp").where("doc_id <> name").select("doc_id", "name")
    return near.union(same).select(F.greatest("_a", "_b").alias("a"), F.least("_a", "_b").alias("b"))


def _verified(pairs: DataFrame, texts: DataFrame, similarity: float, width: int) -> DataFrame:
    """``a, b``: the candidate pairs that reach the similarity."""
    pairs = written(pairs, "candidates")
    return written(_alike(pairs, _sets(pairs, texts, width), similarity), "alike")


def _first_met(nodes: DataFrame, edges: DataFrame) -> DataFrame:
    """``doc_id, label``: two steps along each text's edge to its smallest partner. Texts
    of one label are surely joined; texts that are joined may have several."""
    least = edges.groupBy("a").agg(F.min("b").alias("b"))
    one = nodes.select("doc_id").join(least.toDF("doc_id", "b"), "doc_id", "left").select("doc_id", F.coalesce("b", "doc_id").alias("a"))
    return one.join(least, "a", "left").select("doc_id", F.coalesce("b", "a").alias("label"))


def prefix(grams: np.ndarray, similarity: float, common: np.ndarray) -> np.ndarray:
    """The first shingles of a set in one order of all shingles, as many as must hold one
    of any set alike: two sets alike share ``similarity`` of the larger, so at most the
    rest comes before the first shared one. Shingles in ``common`` (sorted) come last."""
    late = np.zeros(len(grams), bool)
    if len(common):
        late = common[np.minimum(np.searchsorted(common, grams), len(common) - 1)] == grams
    ordered = np.concatenate((grams[~late], grams[late]))
    return ordered[: len(grams) - int(np.ceil(similarity * len(grams) - 1e-6)) + 1]


def _common(texts: DataFrame, width: int, least: int = 3, most: int = 500_000) -> np.ndarray:
    """Shingles in several texts of an eighth of them. They only set the order."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            grams = [shingle_hashes(text.as_py(), width) for text in b["text"]]
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate([*grams, np.empty(0, np.int64)]))], ["gram"])

    grams = texts.where(F.pmod(F.xxhash64("doc_id"), F.lit(8)) == 0).select("text").mapInArrow(tidy(run), "gram bigint")
    counted = grams.groupBy("gram").agg(F.count("*").alias("n")).where(F.col("n") >= least)
    return np.sort(counted.orderBy(F.desc("n"), "gram").limit(most).select("gram").toArrow()["gram"].to_numpy())


def _shared_prefixes(texts: DataFrame, similarity: float, width: int) -> DataFrame:
    """``gram, doc_id, at, size`` and ``doc0, at0, size0``: the prefix shingles that several
    texts have, their place in the ordered set, and one text of each shingle."""
    common = texts.sparkSession.sparkContext.broadcast(_common(texts, width))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            held = [np.empty((4, 0), np.int64)]
            for doc_id, text in zip(b["doc_id"].to_pylist(), b["text"], strict=True):
                grams = shingle_hashes(text.as_py(), width)
                if len(grams):
                    first = prefix(grams, similarity, common.value)
                    n = len(first)
                    held.append(np.stack((first, np.full(n, doc_id), np.arange(n), np.full(n, len(grams)))))
            gram, doc_ids, at, size = np.concatenate(held, 1)
            yield pa.RecordBatch.from_arrays([pa.array(gram), pa.array(doc_ids), pa.array(at.astype(np.int32)), pa.array(size.astype(np.int32))], ["gram", "doc_id", "at", "size"])

    filed = texts.select("doc_id", "text").mapInArrow(tidy(run), "gram bigint, doc_id bigint, at int, size int")
    of = Window.partitionBy("gram")
    least, greatest = F.min(F.struct("doc_id", "at", "size")).over(of).alias("t"), F.max("doc_id").over(of).alias("_last")
    shared = filed.select("*", least, greatest).where("t.doc_id <> _last")
    return written(shared.select("gram", "doc_id", "at", "size", F.col("t.doc_id").alias("doc0"), F.col("t.at").alias("at0"), F.col("t.size").alias("size0")), "prefixes")


def _reach(at: str, size: str, at2: str, size2: str, similarity: float) -> F.Column:
    """Whether sets that share their shingles at these places, and none before, can share
    enough: the rest of the shorter tail must do."""
    both = F.least(F.col(size) - F.col(at), F.col(size2) - F.col(at2))
    return both + F.lit(1e-6) >= F.lit(similarity / (1 + similarity)) * (F.col(size) + F.col(size2))


def _similar(documents: DataFrame, traits: DataFrame, similarity: float, width: int) -> DataFrame:
    """``doc_id``: see ``similar_documents``."""
    first = traits.groupBy("words").agg(F.min(F.struct("doc_id", "fp")).alias("t"))
    nodes = written(first.select("t.doc_id", "t.fp"), "texts")
    gone = written(traits.select("doc_id").join(nodes, "doc_id", "left_anti"), "copies")
    texts = _chosen(documents, written(traits.where("rows > 1").select("doc_id", "raw"), "several"), gone)
    linked = _verified(_fingerprint_pairs(nodes).distinct(), texts, similarity, width)
    met = written(_first_met(nodes, linked), "first-met")
    filed = _shared_prefixes(texts, similarity, width)
    star = filed.where(F.col("doc_id") != F.col("doc0")).where(_reach("at", "size", "at0", "size0", similarity)).select(F.col("doc_id").alias("a"), F.col("doc0").alias("b")).distinct()
    star = star.join(met.toDF("a", "x"), "a").join(met.toDF("b", "y"), "b").where("x <> y").select("a", "b")
    joined = components(linked.union(_verified(star, texts, similarity, width)))
    groups = written(nodes.select("doc_id").join(joined.toDF("doc_id", "root"), "doc_id", "left").select("doc_id", F.coalesce("root", "doc_id").alias("root")), "groups")

    rows = filed.select("gram", "doc_id", "at", "size").join(groups, "doc_id")
    other = rows.select(*[F.col(c).alias(f"{c}2") for c in rows.columns])
    meet = (F.col("gram") == F.col("gram2")) & (F.col("doc_id") > F.col("doc_id2")) & (F.col("root") != F.col("root2"))
    every = rows.join(other.hint("merge"), meet & _reach("at", "size", "at2", "size2", similarity))
    found = _verified(every.select(F.col("doc_id").alias("a"), F.col("doc_id2").alias("b")).distinct(), texts, similarity, width)
    edges = found.join(groups.toDF("a", "x"), "a").join(groups.toDF("b", "y"), "b").select(F.col("x").alias("a"), F.col("y").alias("b"))
    # the root of a group is its smallest text, so only roots can be left
    least = components(edges).where("node <> root").select(F.col("node").alias("doc_id"))
    return gone.union(groups.where("doc_id <> root").select("doc_id")).union(least)


def similar_documents(documents: DataFrame, similarity: float = 0.8, width: int = 5) -> DataFrame:
    """``doc_id``: all but one of each group of documents alike in their shingles.

    Documents of one word sequence are one text, held by its smallest doc_id. Groups are
    the components of all pairs of texts whose sets of ``width``-word shingles reach the
    Jaccard similarity; of each the smallest doc_id is left. Two quick searches join most
    copies: texts whose fingerprints (of the set of words) differ in at most 2 bits, then
    the texts of each shared prefix shingle with one of them. What they miss is found by
    the third, which is exact: each text is filed under its prefix shingles (``prefix``),
    of which any text alike has one, and all pairs met there of texts not yet of one group
    are compared, unless their sizes and places rule them out. Rows with null doc_id take
    no part; of several texts of one doc_id the one whose words' hash is smallest counts.
    """
    return _similar(documents, written(_traits(documents), "traits"), similarity, width)


def one_of_each(documents: DataFrame, similarity: float = 0.8, width: int = 5) -> DataFrame:
    """The documents, with all their columns, without all but one of each group of
    ``similar_documents``: the one with the smallest doc_id stays. Of several rows of one
    doc_id one stays, which holds the text that counted (then the first as JSON); rows
    with null doc_id stay."""
    names = documents.columns
    traits = written(_traits(documents), "traits")
    key, raw = free_name(names, "key"), free_name(names, "raw")
    several = traits.where("rows > 1").select(F.col("doc_id").alias(key), F.col("raw").alias(raw))
    gone = written(_similar(documents, traits, similarity, width).select(F.col("doc_id").alias(key)), "near-copies")
    same = documents["doc_id"].cast("bigint") == F.col(key)
    kept = documents.join(gone, same, "left_anti")
    own = F.struct(F.xxhash64("text") != F.col(raw), F.to_json(F.struct(*[F.col(c) for c in names])))
    picked = kept.join(several, same).groupBy(key).agg(F.min_by(F.struct(*[F.col(c) for c in names]), own).alias("row"))
    return kept.join(several, same, "left_anti").unionByName(picked.select("row.*"))
