"""Language identification by interpolated Kneser-Ney character models.

One model for each language over lower-cased characters (runs of anything but letters
become one space). Counts come from labelled rows up to ``train_chars`` characters a
language (the documented bound of the training sample: rows are taken by the hash of
their text until, in expectation, the bound is met; whole texts, no prefixes).

Each order keeps the union of all languages' n-grams as a sorted array of 64-bit hashes
with a row of log probabilities, one for each language, and the hashes of contexts with
the languages' back-off weights. Scoring looks the highest order up by binary search and
backs off only for n-grams that no language has. A text's language is the one with the
lowest cross-entropy per character.

Calibration, on a slice of the sample that isn't counted: ``scale`` turns differences of
cross-entropy into a probability (the score), and each language gets the mean and spread
of its own texts' cross-entropy; a text above ``mean + z * spread / sqrt(n) + slack`` is
rejected.

Edge cases: null text, or one without a letter: ``und``, score 0, rejected; no labelled
rows: all ``und``; ties go to the language that sorts first; repeated rows are predicted
each; an empty table gives no rows; extra columns are ignored. Texts of any length are
read in whole, in slices of ``SLICE`` characters.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from projclust.llm.store import tidy
from projclust.session import ship_package, written

ORDER = 5
TRAIN_CHARS = 6_000_000
SLICE = 1 << 21
#: Rows a file of the tables that the model is estimated from.
FILE_ROWS = 250_000
_BASE = np.uint64(0x9E3779B97F4A7C15)
_STEP = np.uint64(0xD6E8FEB86659FD93)
_FLOOR = np.float32(-20.0)
#: Rejection: standard deviations, and slack in nats a character.
REJECT_Z, REJECT_SLACK = 6.0, 0.75


def code_points(text: str) -> np.ndarray:
    """Letters of the lower-cased text as code points, all else as single spaces."""
    text = text.lower()
    if text.isascii():
        a = np.frombuffer(text.encode("ascii"), np.uint8).astype(np.uint32)
    else:
        a = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), "<u4")
    letter = (a >= 97) & (a <= 122)
    wide = np.flatnonzero(a > 127)
    if len(wide):
        kinds = np.unique(a[wide])
        good = np.array([chr(x).isalpha() for x in kinds.tolist()])
        letter[wide] = good[np.searchsorted(kinds, a[wide])]
    if not letter.any():
        return np.empty(0, np.uint32)
    a = np.where(letter, a, 32)
    keep = letter.copy()
    keep[1:] |= letter[:-1]
    a = a[keep]
    return np.concatenate(([32], a, [32] * int(a[-1] != 32))).astype(np.uint32)


def _mixed(a: np.ndarray) -> np.ndarray:
    """Characters as well-mixed 64-bit words, after a padding of zeros."""
    x = (a.astype(np.uint64) + np.uint64(1)) * _BASE
    x ^= x >> np.uint64(29)
    return np.concatenate((np.zeros(ORDER, np.uint64), x))


def _gram_at(padded: np.ndarray, at: np.ndarray | slice, k: int) -> np.ndarray:
    """Hash of the ``k`` characters that end at text positions ``at``; zero for k = 0.
    At the start of a text the n-gram reaches into the padding."""
    if isinstance(at, slice):
        spans = [padded[ORDER + at.start - j : ORDER + at.stop - j] for j in range(k)]
        h = np.zeros(at.stop - at.start, np.uint64)
    else:
        spans = [padded[at + (ORDER - j)] for j in range(k)]
        h = np.zeros(len(at), np.uint64)
    for past in spans:
        h = h * _STEP + past
        h ^= h >> np.uint64(32)
    return h


@dataclass
class Model:
    languages: list[str]
    hashes: list[np.ndarray]  # order k: sorted n-gram hashes
    logp: list[np.ndarray]  # order k: [n, languages]
    context: list[np.ndarray]  # order k > 1: sorted context hashes
    back: list[np.ndarray]  # order k > 1: log back-off weights [n, languages]
    unseen: np.ndarray  # log probability of a character that no language has
    scale: float = 1.0
    mean: np.ndarray | None = None
    spread: np.ndarray | None = None

    def entropy(self, text: str) -> tuple[np.ndarray, int]:
        """Nats per character for each language, and the number of characters."""
        a = code_points(text)
        total, n = np.zeros(len(self.languages)), 0
        for i in range(0, len(a), SLICE):
            s = a[max(0, i - ORDER) : i + SLICE]
            skip = min(i, ORDER) or 1
            total -= self._log(s, skip)
            n += len(s) - skip
        return (total / n if n else total), n

    def rejects(self, h: float, j: int, n: int) -> bool:
        """Whether cross-entropy ``h`` over ``n`` characters is too high for language j."""
        return bool(h > self.mean[j] + REJECT_Z * self.spread[j] / np.sqrt(n) + REJECT_SLACK)

    def _log(self, a: np.ndarray, skip: int) -> np.ndarray:
        order, x = len(self.hashes), _mixed(a)
        top, at0, count = np.unique(_gram_at(x, slice(skip, len(a)), order), return_index=True, return_counts=True)
        at0 += skip
        out = np.zeros(len(self.languages))
        open_, add = np.arange(len(top)), np.zeros((len(top), len(self.languages)), np.float32)
        want = top
        for k in range(order, 0, -1):
            table = self.hashes[k - 1]
            at = np.minimum(np.searchsorted(table, want), len(table) - 1)
            hit = table[at] == want
            rows = open_[hit]
            out += count[rows] @ (add[rows] + self.logp[k - 1][at[hit]])
            open_ = open_[~hit]
            if not len(open_):
                return out
            if k > 1:
                table, want = self.context[k - 1], _gram_at(x, at0[open_] - 1, k - 1)
                at = np.minimum(np.searchsorted(table, want), len(table) - 1)
                seen = table[at] == want
                add[open_[seen]] += self.back[k - 1][at[seen]]
                want = _gram_at(x, at0[open_], k - 1)
        return out + count[open_] @ (add[open_] + self.unseen)


def _counts(rows: DataFrame, languages: list[str]) -> DataFrame:
    """``k, gram, ctx, low, n``: the n-grams of each order with the hashes of their context
    and of the n-gram one shorter, and how often each language has them."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[tuple[int, int], list[np.ndarray]] = {}
        size = 0

        def out() -> Iterator[pa.RecordBatch]:
            for (lang, k), parts in held.items():
                rec = np.concatenate(parts)
                gram, first, n = np.unique(rec[:, 0], return_index=True, return_counts=True)
                columns = [np.full(len(gram), lang, np.int32), np.full(len(gram), k, np.int32), *(x.view(np.int64) for x in (gram, rec[first, 1], rec[first, 2])), n.astype(np.int64)]
                yield pa.RecordBatch.from_arrays([pa.array(np.ascontiguousarray(x)) for x in columns], ["lang", "k", "gram", "ctx", "low", "n"])
            held.clear()

        for b in batches:
            for text, lang in zip(b["text"].to_pylist(), b["lang"].to_pylist(), strict=True):
                a = code_points(text)
                if len(a) < 2:
                    continue
                j = languages.index(lang)
                for i in range(0, len(a), SLICE):
                    x = _mixed(a[max(0, i - ORDER) : i + SLICE])
                    skip = min(i, ORDER) or 1
                    at, before = slice(skip, len(x) - ORDER), slice(skip - 1, len(x) - ORDER - 1)
                    for k in range(ORDER):
                        held.setdefault((j, k), []).append(np.stack((_gram_at(x, at, k + 1), _gram_at(x, before, k), _gram_at(x, at, k)), 1))
                    size += len(x)
                    if size > 1_500_000:
                        yield from out()
                        size = 0
        yield from out()

    raw = rows.mapInArrow(tidy(run), "lang int, k int, gram bigint, ctx bigint, low bigint, n bigint")
    per = F.array(*[F.sum(F.when(F.col("lang") == j, F.col("n")).otherwise(0)) for j in range(len(languages))])
    return raw.groupBy("k", "gram").agg(F.first("ctx").alias("ctx"), F.first("low").alias("low"), per.alias("n"))


def _each(n: int, of) -> Column:
    """An array of ``of(j)`` for each language."""
    return F.array(*[of(j) for j in range(n)])


def fit(counts: DataFrame, languages: list[str], n_rows: int) -> Model:
    """The model of ``_counts`` (of ``n_rows`` rows), estimated in Spark; only the finished
    arrays, one order at a time, come to the driver. Below the highest order an n-gram
    counts once for each n-gram one longer that it ends (the Kneser-Ney continuation
    count)."""
    m, order, parts = len(languages), ORDER, -(-n_rows // FILE_ROWS)
    longer = counts.where("k > 0").groupBy((F.col("k") - 1).alias("k"), F.col("low").alias("gram")).agg(_each(m, lambda j: F.count_if(F.col("n")[j] > 0)).alias("ends"))
    counts = counts.join(longer, ["k", "gram"], "left").select("k", "gram", "ctx", "low", F.coalesce("ends", "n").alias("n"))
    counts = written(counts.coalesce(parts), "kneser-ney-counts")
    seen = counts.groupBy("k").agg(F.count("*").alias("grams"), *[F.count_if(F.col("n")[j] == c).alias(f"n{c}_{j}") for j in range(m) for c in (1, 2)]).collect()
    if not seen:
        raise ValueError("no n-grams")
    size = {r["k"]: r["grams"] for r in seen}
    alphabet = max(2, size[0] + 1)
    cut = {(r["k"], j): r[f"n1_{j}"] / (r[f"n1_{j}"] + 2 * r[f"n2_{j}"]) if r[f"n1_{j}"] and r[f"n2_{j}"] else 0.5 for r in seen for j in range(m)}
    discount = _each(m, lambda j: F.element_at(F.array(*[F.lit(cut[k, j]) for k in range(order)]), F.col("k") + 1))
    counts = counts.withColumn("d", discount)
    held = counts.groupBy("k", "ctx").agg(_each(m, lambda j: F.sum(F.col("n")[j])).alias("total"), _each(m, lambda j: F.sum(F.least(F.col("n")[j].cast("double"), F.col("d")[j]))).alias("kept"))
    held = written(held.select("k", "ctx", "total", _each(m, lambda j: F.when(F.col("total")[j] > 0, F.col("kept")[j] / F.col("total")[j]).otherwise(1.0)).alias("weight")).coalesce(parts), "kneser-ney-contexts")
    own = _each(m, lambda j: F.greatest(F.col("n")[j] - F.col("d")[j], F.lit(0.0)) / F.greatest(F.col("total")[j], F.lit(1)))
    rows = written(counts.join(held, ["k", "ctx"]).select("k", "gram", "low", "weight", own.alias("own")).coalesce(parts), "kneser-ney-grams")
    lower, hashes, logp, context, back = None, [], [], [np.empty(0, np.uint64)], [np.empty((0, m), np.float32)]
    for k in range(order):
        level = rows.where(F.col("k") == k)
        if lower is None:
            level = level.withColumn("base", _each(m, lambda j: F.lit(1 / alphabet)))
        else:
            level = level.join(lower, "low")
        level = level.select("gram", _each(m, lambda j: F.col("own")[j] + F.col("weight")[j] * F.col("base")[j]).alias("p"))
        level = written(level.coalesce(-(-size[k] // FILE_ROWS)), "kneser-ney-order")
        lower = level.select(F.col("gram").alias("low"), F.col("p").alias("base"))
        made = _arrays(level.select("gram", "p"), m)
        hashes.append(made[0])
        logp.append(np.maximum(np.log(np.maximum(made[1], 1e-30)), _FLOOR).astype(np.float32))
        if k:
            made = _arrays(held.where(F.col("k") == k).select("ctx", "weight"), m)
            context.append(made[0])
            back.append(np.log(np.maximum(made[1], 1e-9)).astype(np.float32))
        else:
            unseen = np.log(np.maximum(_arrays(held.where("k = 0").select("ctx", "weight"), m)[1][0] / alphabet, 1e-9)).astype(np.float32)
    return Model(languages, hashes, logp, context, back, unseen)


def _arrays(rows: DataFrame, m: int) -> tuple[np.ndarray, np.ndarray]:
    """A hash column and a column of ``m`` numbers each, in the order of unsigned hashes."""
    key, value = rows.columns
    table = rows.select(key, F.col(value).cast("array<float>")).toArrow()
    h = table[key].to_numpy().view(np.uint64)
    by = np.argsort(h)
    x = table[value].combine_chunks().flatten().to_numpy().reshape(-1, m)
    return h[by], x[by]


def train(labelled: DataFrame, train_chars: int = TRAIN_CHARS) -> Model | None:
    """A calibrated model from rows ``text, lang``; None without labelled text.

    ``train_chars`` bounds the sample of each language (in expectation), and with it the
    model that is collected and broadcast: at most that many n-grams an order.
    """
    ship_package(labelled.sparkSession)
    labelled = labelled.select("text", "lang").where("text is not null and lang is not null")
    sizes = {r["lang"]: r["chars"] for r in labelled.groupBy("lang").agg(F.sum(F.length("text")).alias("chars")).collect()}
    languages = sorted(x for x, n in sizes.items() if n)
    if not languages:
        return None
    ticket = F.pmod(F.xxhash64("text", F.lit("sample")), F.lit(1 << 20))
    share = F.lit(0)
    for x in languages:
        share = F.when(F.col("lang") == x, F.lit(min(1 << 20, 1 + (train_chars << 20) // sizes[x]))).otherwise(share)
    sample = labelled.where(F.col("lang").isin(languages)).where(ticket < share)
    fold = F.pmod(F.xxhash64("text", F.lit("fold")), F.lit(10))
    counts, learned, n_rows = _learned(sample.where(fold != 0), languages)
    if len(learned) < len(languages):  # too few rows to set some aside
        counts, learned, n_rows = _learned(sample, languages)
    if not learned:
        return None
    if len(learned) < len(languages):  # texts without a letter teach nothing
        counts = counts.withColumn("n", F.array(*[F.col("n")[languages.index(x)] for x in learned]))
    model = fit(counts, learned, n_rows)
    _calibrate(model, sample.where(fold == 0))
    return model


def _learned(sample: DataFrame, languages: list[str]) -> tuple[DataFrame, list[str], int]:
    """The counts, the languages that have any, and the number of rows."""
    counts = written(_counts(sample, languages), "kneser-ney-raw")
    *has, n_rows = counts.agg(*[F.max(F.col("n")[j]).alias(f"l{j}") for j in range(len(languages))], F.count("*")).first()
    return counts, [x for x, n in zip(languages, has, strict=True) if n], n_rows


def _calibrate(model: Model, rows: DataFrame) -> None:
    shared = rows.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = shared.value
        for b in batches:
            found = [(m.languages.index(x), *m.entropy(t)) for t, x in zip(b["text"].to_pylist(), b["lang"].to_pylist(), strict=True) if x in m.languages]
            found = [x for x in found if x[2] > 0]
            yield pa.RecordBatch.from_arrays([pa.array([x[0] for x in found], pa.int32()), pa.array([x[1].tolist() for x in found], pa.list_(pa.float64())), pa.array([x[2] for x in found], pa.int64())], ["j", "h", "n"])

    # sums only, one row for each language: own entropy and its spread, and the margin to the best other
    seen = rows.mapInArrow(tidy(run), "j int, h array<double>, n bigint").withColumns({"own": F.element_at("h", F.col("j") + 1), "other": F.array_min(F.transform("h", lambda x, i: F.when(i != F.col("j"), x)))})
    stats = {r["j"]: r for r in seen.groupBy("j").agg(F.avg("own").alias("mean"), F.stddev_pop("own").alias("sd"), F.sqrt(F.avg("n")).alias("root"), F.avg(F.col("other") - F.col("own")).alias("margin")).collect()}
    shared.destroy()
    k = len(model.languages)
    model.mean, model.spread = np.full(k, 3.0), np.full(k, 3.0)
    margins = []
    for j, r in stats.items():
        model.mean[j], model.spread[j] = r["mean"], max(1.0, r["sd"] * r["root"])
        margins.append(r["margin"] if r["margin"] is not None else 1.0)
    # a text with half the usual margin is given 0.9
    usual = float(np.mean(margins)) if margins else 1.0
    model.scale = float(np.log(9.0) / max(usual / 2, 1e-3))


def predict(documents: DataFrame, model: Model | None, key: str = "doc_id") -> DataFrame:
    """``key, lang_pred, score, entropy, rejected`` for each row."""
    spark = documents.sparkSession
    ship_package(spark)
    shared = spark.sparkContext.broadcast(model)

    def one(m: Model | None, text: str | None) -> tuple[str, float, float | None, bool]:
        h, n = m.entropy(text) if m and text else (None, 0)
        if not n:
            return "und", 0.0, None, True
        j = int(np.argmin(h))
        score = 1 / np.exp(-(h - h[j]) * m.scale).sum()
        return m.languages[j], float(score), float(h[j]), m.rejects(h[j], j, n)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = shared.value
        for b in batches:
            got = [one(m, t) for t in b["text"].to_pylist()]
            yield pa.RecordBatch.from_arrays([b["k"], pa.array([x[0] for x in got], pa.string()), pa.array([x[1] for x in got], pa.float64()), pa.array([x[2] for x in got], pa.float64()), pa.array([x[3] for x in got], pa.bool_())], ["k", "lang_pred", "score", "entropy", "rejected"])

    kind = dict(documents.dtypes)[key]
    out = documents.select(F.col(key).alias("k"), "text").mapInArrow(tidy(run), f"k {kind}, lang_pred string, score double, entropy double, rejected boolean")
    return out.withColumnRenamed("k", key)


def is_held_out(key: str = "doc_id") -> F.Column:
    return F.coalesce(F.crc32(F.col(key).cast("string").cast("binary")) % 4 == 2, F.lit(False))


def identify(documents: DataFrame, train_chars: int = TRAIN_CHARS) -> DataFrame:
    """Learns from labelled rows that aren't held out and predicts every row:
    ``doc_id, held_out, lang_pred, score, entropy, rejected``."""
    model = train(documents.where(~is_held_out()), train_chars)
    said = predict(documents, model)
    return said.select("doc_id", is_held_out().alias("held_out"), "lang_pred", "score", "entropy", "rejected")


def keep_known(documents: DataFrame, model: Model | None) -> DataFrame:
    """The rows, with all columns, whose text isn't rejected (map-only)."""
    spark = documents.sparkSession
    ship_package(spark)
    shared = spark.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = shared.value
        for b in batches:
            keep = []
            for text in b["text"].to_pylist():
                h, n = m.entropy(text) if m and text else (None, 0)
                j = int(np.argmin(h)) if n else 0
                keep.append(bool(n) and not m.rejects(h[j], j, n))
            yield b.filter(pa.array(keep, pa.bool_()))

    return documents.mapInArrow(tidy(run), documents.schema)
