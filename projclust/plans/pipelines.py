"""The clustering pipelines: original model, full, core-only, block sampling."""

from __future__ import annotations

import time
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from projclust.functions.stats import bins_cuberoot, bins_log, expected_given, is_significant
from projclust.operators import cores as C
from projclust.operators import hist as H
from projclust.operators import inspect_attrs as A
from projclust.operators import mixture as M
from projclust.operators import outliers as O  # noqa: E741
from projclust.operators import support as S
from projclust.operators import wide as W
from projclust.operators.intervals import Interval, relevant_intervals
from projclust.operators.points import block_of, iqr_bins
from projclust.plans.costs import Ledger
from projclust.session import numbers_only, ship_package, written


@dataclass(frozen=True)
class Config:
    alpha_chi: float = 1e-3
    alpha_poisson: float = 1e-2
    theta: float = 0.35
    alpha_outlier: float = 1e-3
    bin_rule: str = "cuberoot"
    redundancy: bool = True
    ai_prove: bool = True
    min_effect: float = 0.0
    expectation: str = "conditional"
    method: str = "gauss"
    maximal: str = "superset"
    t_c: int = 0
    t_gen: float = 4e7
    engine: str = "patterns"
    hist_engine: str = "native"
    share: str = "each"
    rule: str = "posterior"
    max_iter: int = 10
    tol: float = 1e-3
    ball_rows: int = O.BLOCK_ROWS
    exact_ball: bool = False
    max_candidates: int | None = 2_000_000
    block_rows: int = 100_000
    bins_ai: str = "cluster"
    resolve: str = "overlap"


#: The original model: logarithmic bins, Poisson test alone, no filter, unproved inspection.
ORIGINAL = Config(bin_rule="log", theta=0.0, redundancy=False, ai_prove=False)


@dataclass
class Clustering:
    cores: list[C.Core]
    intervals: list[Interval]
    boxes: dict[int, dict[int, tuple[float, float]]]
    members: DataFrame
    n: int
    ledger: Ledger = field(default_factory=Ledger)
    model: M.Mixture | None = None

    @property
    def attrs_of(self) -> dict[int, set[int]]:
        return {c: set(b) for c, b in self.boxes.items()}

    def boxes_df(self) -> DataFrame:
        rows = [(c, a, float(lo), float(hi)) for c, b in sorted(self.boxes.items()) for a, (lo, hi) in sorted(b.items())]
        return self.members.sparkSession.createDataFrame(rows, "cluster int, attr int, lo double, hi double")


def wide(attrs: list[str], cfg: Config) -> bool:
    """Whether a table is scanned in Arrow batches (``operators.wide``)."""
    return len(attrs) > W.WIDE and cfg.engine == "patterns" and cfg.hist_engine == "native"


_ENGINES = {"naive": S.naive_counts, "join": S.join_counts, "bitmap": S.bitmap_counts}


def core_search(points: DataFrame, attrs: list[str], cfg: Config, ledger: Ledger) -> tuple[list[C.Core], list[Interval], int, dict[int, int] | None, DataFrame | None]:
    """Histogram, intervals, supports, cores; where the patterns tell, how many points each
    core holds alone; and of wide tables the written bit words."""
    spark, words = points.sparkSession, None
    with ledger.step("histogram"):
        n = points.count()
        m = bins_log(n) if cfg.bin_rule == "log" else iqr_bins(points, attrs, n) if cfg.bin_rule == "iqr" and n else bins_cuberoot(n)
        if wide(attrs, cfg) and isinstance(m, int):
            h = W.histograms(points.select(*attrs), attrs, {0: m}, W.whole)[0]
        else:
            h = H.collected(H.histogram(points, attrs, m, engine=cfg.hist_engine), len(attrs), m)
        intervals = relevant_intervals(h, cfg.alpha_chi, cfg.min_effect)
    if not intervals:
        return [], [], n, None, None
    with ledger.step("cores"):
        if wide(attrs, cfg):
            words = W.words_table(points, attrs, intervals)
        counter = W.pick_counter(words) if words is not None else S.pick_counter(points, attrs, intervals, n) if cfg.engine == "patterns" else S.ScanCounter(points, attrs, intervals, _ENGINES[cfg.engine])

        def joiner(level, own):
            pairs = len(level) * (len(level) - 1) // 2
            if pairs > 2 * cfg.t_gen:
                df = spark.createDataFrame([(list(s),) for s in level], "items array<int>")
                return sorted(tuple(r["items"]) for r in C.join_level_df(spark, df, {k: i.attr for k, i in enumerate(own)}).collect())
            return C.join_level(level, own)

        proofs = C.grow(intervals, counter, n, cfg.alpha_poisson, cfg.theta, cfg.expectation, cfg.method, cfg.t_c, cfg.max_candidates, joiner)
        found = C.maximal(proofs, intervals, n, cfg.maximal, counter, cfg.alpha_poisson, cfg.theta, cfg.method)
        if cfg.redundancy:
            found = C.drop_redundant(found)
        alone = counter.alone([c.items for c in found])
        counter.close()
    ledger.candidates, ledger.proven, ledger.levels, ledger.rounds = proofs.candidates, len(proofs.proven), proofs.levels, proofs.rounds
    return found, intervals, n, alone, words


def _empty(points: DataFrame, n: int, ledger: Ledger, intervals=()) -> Clustering:
    none = points.select("id", F.lit(-1).alias("cluster")).where("false")
    ledger.end(points.sparkSession, n)
    return Clustering([], list(intervals), {}, none, n, ledger)


def _covered(points: DataFrame, attrs: list[str], found: list[C.Core], intervals: list[Interval]) -> DataFrame:
    return C.cover(points, found, intervals, attrs)


def _inspect(rows: DataFrame, unique: DataFrame, attrs: list[str], own: dict[int, set[int]], n: int, cfg: Config, ledger: Ledger, counts: dict[int, int] | None = None, members: tuple[W.Members, W.Members] | None = None) -> dict[int, dict[int, tuple[float, float]]]:
    """``members``: of wide tables the clusters' rows in a batch, all and unique ones."""
    every, alone = members or (None, None)
    with ledger.step("inspect"):
        sizes = A.bins_for(A.cluster_sizes(unique) if counts is None else counts, n, cfg.bins_ai)
        proposals = A.propose(W.histograms(unique, attrs, sizes, alone) if members else A.cluster_histograms(unique, attrs, sizes), own, cfg.alpha_chi)
    with ledger.step("prove and tighten"):
        return A.prove_and_tighten(rows, attrs, proposals, own, cfg.alpha_poisson, cfg.theta, cfg.ai_prove, cfg.method, members=every)


def core_only(points: DataFrame, attrs: list[str], cfg: Config = Config()) -> Clustering:
    """Cores, inspection over points of exactly one core, tightening; no refinement."""
    ledger = Ledger.begin(points.sparkSession)
    found, intervals, n, alone, words = core_search(points, attrs, cfg, ledger)
    if not found:
        return _empty(points, n, ledger, intervals)
    covered = _covered(points, attrs, found, intervals)
    rows, unique = C.memberships(covered), A.unique_members(covered, len(found))
    own = {k: {intervals[i].attr for i in c.items} for k, c in enumerate(found)}
    if words is not None and alone is not None:
        sigs, only = [c.items for c in found], points.select(*attrs)
        boxes = _inspect(only, only, attrs, own, n, cfg, ledger, alone, (W.by_cores(sigs, intervals, attrs), W.by_cores(sigs, intervals, attrs, True)))
        rows = W.memberships(words, sigs)
    else:
        boxes = _inspect(rows, unique, attrs, own, n, cfg, ledger, alone)
    if cfg.resolve == "unique":
        rows = unique
    elif cfg.resolve == "best":  # cores are in order of interest
        rows = covered.withColumn("cluster", C.first_cover(len(found))).where("cluster is not null")
    ledger.end(points.sparkSession, n)
    return Clustering(found, intervals, boxes, rows.select("id", "cluster"), n, ledger)


@dataclass
class Refined:
    """What the full pipelines have in common: cores and the mixture fitted from them."""

    found: list[C.Core]
    intervals: list[Interval]
    n: int
    model: M.Mixture | None
    ledger: Ledger
    took: float


def refine(points: DataFrame, attrs: list[str], cfg: Config = Config()) -> Refined:
    """Cores and mixture refinement: all of a full pipeline that comes before outliers."""
    began, model = time.perf_counter(), None
    ledger = Ledger.begin(points.sparkSession)
    found, intervals, n, _, _ = core_search(points, attrs, cfg, ledger)
    if found:
        rel = [attrs[a] for a in C.relevant_attrs(found, intervals)]
        words = S.transactions(points, attrs, intervals, *rel)
        masks = np.array([S.mask_words(c.items, len(words.columns) - len(rel) - 1) for c in found], np.int64)
        with ledger.step("start"):
            model = M.start(words, rel, len(found), cfg.share, masks=masks)
        with ledger.step("mixture"):
            model = M.fit(points, model, n, cfg.max_iter, cfg.tol)
            ledger.iterations = model.iterations
    ledger.end(points.sparkSession, n)
    return Refined(found, intervals, n, model, ledger, time.perf_counter() - began)


def full(points: DataFrame, attrs: list[str], cfg: Config = Config(), outlier: str = "ball", refined: Refined | None = None) -> Clustering:
    """Cores, mixture refinement, outlier removal, inspection, tightening. ``refined`` is
    what ``refine`` gave for these points; its costs count as this run's."""
    refined = refined or refine(points, attrs, cfg)
    found, intervals, n, model = refined.found, refined.intervals, refined.n, refined.model
    ledger = Ledger.begin(points.sparkSession)
    if not found:
        made = _empty(points, n, ledger, intervals)
        ledger.add(refined.ledger)
        return made
    with ledger.step("outliers"):
        if outlier == "naive":
            with numbers_only(points.sparkSession):
                assigned = written(O.naive(points, model, cfg.alpha_outlier, cfg.rule, attrs), "assigned", dictionary=False)
        elif outlier == "ball":
            assigned = O.ball(points, model, -(-n // cfg.ball_rows), cfg.alpha_outlier, cfg.exact_ball, extra=attrs)
        else:
            assigned = O.ellipsoid(points, model, alpha=cfg.alpha_outlier, extra=attrs)
    own = {k: {intervals[i].attr for i in c.items} for k, c in enumerate(found)}
    boxes = _inspect(assigned, assigned, attrs, own, n, cfg, ledger, members=(W.by_column, W.by_column))
    ledger.end(points.sparkSession, n)
    ledger.add(refined.ledger)
    return Clustering(found, intervals, boxes, assigned.where("cluster >= 0").select("id", "cluster"), n, ledger, model)


def original(points: DataFrame, attrs: list[str], cfg: Config = ORIGINAL) -> Clustering:
    return full(points, attrs, cfg, "naive")


# -- one block in memory ------------------------------------------------------------------
def local_fit(x: np.ndarray, cfg: Config, inner: str) -> dict[int, dict[int, tuple[float, float]]]:
    """Boxes of a matrix: the core-only steps, or those with a mixture and the ball."""
    n, d = x.shape
    m = bins_cuberoot(n)
    bins = np.maximum(1, np.ceil(x * m)).astype(np.int64)
    h = np.stack([np.bincount(bins[:, j], minlength=m + 1)[1 : m + 1] for j in range(d)])
    intervals = relevant_intervals(h, cfg.alpha_chi, cfg.min_effect)
    if not intervals:
        return {}
    n_words = -(-len(intervals) // S.WORD_BITS)
    words = np.zeros((n, n_words), np.int64)
    for k, i in enumerate(intervals):
        hit = (bins[:, i.attr] >= i.lo_bin) & (bins[:, i.attr] <= i.hi_bin)
        words[:, k // S.WORD_BITS] |= hit.astype(np.int64) << (k % S.WORD_BITS)
    distinct, count = np.unique(words, axis=0, return_counts=True)
    counter = S.PatternCounter.local(distinct, count)
    proofs = C.grow(intervals, counter, n, cfg.alpha_poisson, cfg.theta, cfg.expectation, cfg.method, cfg.t_c, cfg.max_candidates)
    found = C.maximal(proofs, intervals, n, cfg.maximal, counter, cfg.alpha_poisson, cfg.theta, cfg.method)
    found = C.drop_redundant(found) if cfg.redundancy else found
    if not found:
        return {}
    held = np.ones((n, len(found)), bool)
    for k, c in enumerate(found):
        for w, mask in enumerate(S.mask_words(c.items, n_words)):
            held[:, k] &= (words[:, w] & mask) == mask
    alone = held & (held.sum(axis=1, keepdims=True) == 1)
    if inner == "ball":
        rel = C.relevant_attrs(found, intervals)
        y = x[:, rel]
        rows = M.moment_rows(y, held.astype(float), np.full((len(found), len(rel)), 0.5))
        w, means, covs = M.solve_moments(rows, np.full((len(found), len(rel)), 0.5), True)
        model = M.Mixture(w / w.sum(), means, covs, [str(a) for a in rel])
        own = held.astype(float)
        lost = np.flatnonzero(own.sum(axis=1) == 0)
        own[lost, model.distances(y[lost]).argmin(axis=1)] = 1.0
        w, means, covs = M.solve_moments(M.moment_rows(y, own, means), means, True)
        model = M.fit_local(y, M.Mixture(w / w.sum(), means, covs, model.attrs), cfg.max_iter, cfg.tol)
        at = model.log_joint(y).argmax(axis=1)
        shape = M.Mixture(model.weights, model.means.copy(), model.covs.copy(), model.attrs)
        for k in range(len(found)):
            z = y[at == k]
            if len(z) > 2 * len(rel):
                centre = np.median(z, axis=0)
                dist = np.sqrt(((z - centre) ** 2).sum(axis=1))
                near = z[dist <= np.median(dist)]
                shape.means[k], shape.covs[k] = near.mean(axis=0), M.regular(np.cov(near.T).reshape(len(rel), -1))
        far = shape.distances(y)[np.arange(n), at] > O.cutoff(len(rel), cfg.alpha_outlier)
        held = np.zeros((n, len(found)), bool)
        held[np.flatnonzero(~far), at[~far]] = True
        alone = held
    boxes = {}
    for k, c in enumerate(found):
        own_attrs = {intervals[i].attr for i in c.items}
        mine, z = x[held[:, k]], x[alone[:, k]]
        if not len(mine):
            continue
        if len(z):
            mz = bins_cuberoot(len(z))
            hz = np.stack([np.bincount(np.maximum(1, np.ceil(z[:, j] * mz)).astype(int), minlength=mz + 1)[1 : mz + 1] for j in range(d)])
            inside = np.ones(len(mine), bool)
            for p in A.propose({k: hz}, {k: own_attrs}, cfg.alpha_chi):
                b = np.maximum(1, np.ceil(mine[:, p.interval.attr] * mz))
                now = inside & (b >= p.interval.lo_bin) & (b <= p.interval.hi_bin)
                if not cfg.ai_prove or is_significant(now.sum(), expected_given(inside.sum(), p.interval.width), cfg.alpha_poisson, cfg.theta, cfg.method):
                    own_attrs, inside = own_attrs | {p.interval.attr}, now
        boxes[k] = {a: (float(mine[:, a].min()), float(mine[:, a].max())) for a in sorted(own_attrs)}
    return boxes


Box = dict[int, tuple[float, float]]


def merge_boxes(boxes: list[Box], similar: float = 1.0) -> list[Box]:
    """Unites boxes of (sufficiently) equal attribute sets that overlap in all shared
    attributes; the union covers both. Boxes are kept by attribute set. Each box that joins
    a group is compared at once with all boxes that are in no group yet, so boxes of one
    cluster, which overlap one another, leave after few comparisons."""
    kinds: dict[tuple[int, ...], list[Box]] = {}
    for b in boxes:
        kinds.setdefault(tuple(sorted(b)), []).append(b)
    names = sorted(kinds)
    lo = {k: np.array([[b[a][0] for a in k] for b in kinds[k]]) for k in names}
    hi = {k: np.array([[b[a][1] for a in k] for b in kinds[k]]) for k in names}
    free = {k: np.arange(len(kinds[k])) for k in names}
    near = {k: [j for j in names if set(k) & set(j) and len(set(k) & set(j)) >= similar * len(set(k) | set(j))] for k in names}

    def joining(k: tuple[int, ...], i: int) -> list[tuple[tuple[int, ...], int]]:
        out = []
        for j in near[k]:
            shared = sorted(set(k) & set(j))
            mine, theirs = [k.index(a) for a in shared], [j.index(a) for a in shared]
            rows = free[j]
            hit = ((lo[j][rows][:, theirs] <= hi[k][i, mine]) & (lo[k][i, mine] <= hi[j][rows][:, theirs])).all(axis=1)
            free[j] = rows[~hit]
            out += [(j, x) for x in rows[hit].tolist()]
        return out

    out = []
    for k in names:
        while len(free[k]):
            first, free[k] = int(free[k][0]), free[k][1:]
            group, at = [(k, first)], 0
            while at < len(group):
                group += joining(*group[at])
                at += 1
            shared = set.intersection(*[set(j) for j in {j for j, _ in group}])
            out.append({a: (min(float(lo[j][i, j.index(a)]) for j, i in group), max(float(hi[j][i, j.index(a)]) for j, i in group)) for a in sorted(shared)})
    return sorted(out, key=lambda b: sorted(b.items()))


def block_sample(points: DataFrame, attrs: list[str], cfg: Config = Config(), inner: str = "core_only", similar: float = 1.0) -> Clustering:
    """The baseline: each block of about ``block_rows`` points is clustered by itself,
    the boxes are merged, one scan assigns the points."""
    ship_package(points.sparkSession)
    ledger = Ledger.begin(points.sparkSession)
    with ledger.step("blocks"):
        n = points.count()
        blocks = max(1, -(-n // cfg.block_rows))
        dealt = points.select(block_of(F.col("id"), blocks).alias("block"), *attrs)

        def fit(table):
            import pyarrow as pa

            x = np.stack([table[a].to_numpy() for a in attrs], 1)
            out = [(k, a, lo, hi) for k, b in local_fit(x, cfg, inner).items() for a, (lo, hi) in b.items()]
            block = table["block"][0].as_py()
            cols = list(zip(*out, strict=True)) or [[], [], [], []]
            kinds = [pa.int32(), pa.int32(), pa.float64(), pa.float64()]
            return pa.table([pa.array([block] * len(out), pa.int32()), *[pa.array(c, k) for c, k in zip(cols, kinds, strict=True)]], names=["block", "cluster", "attr", "lo", "hi"])

        rows = dealt.groupBy("block").applyInArrow(fit, "block int, cluster int, attr int, lo double, hi double").collect()
    with ledger.step("merge"):
        by: dict[tuple[int, int], dict[int, tuple[float, float]]] = {}
        for r in rows:
            by.setdefault((r["block"], r["cluster"]), {})[r["attr"]] = (r["lo"], r["hi"])
        merged = merge_boxes([by[k] for k in sorted(by)], similar)
        if not merged:
            return _empty(points, n, ledger)
        flags = []
        for k, b in enumerate(merged):
            hit = F.lit(True)
            for a, (lo, hi) in b.items():
                hit = hit & F.col(attrs[a]).between(lo, hi)
            flags.append(F.when(hit, F.lit(k)))
        members = points.select("id", F.explode(F.array_compact(F.array(*flags))).alias("cluster"))
    ledger.end(points.sparkSession, n)
    return Clustering([], [], dict(enumerate(merged)), members, n, ledger)


METHODS = {
    "original": lambda p, a, cfg=ORIGINAL: original(p, a, cfg),
    "full_naive": lambda p, a, cfg=Config(): full(p, a, cfg, "naive"),
    "full_ball": lambda p, a, cfg=Config(): full(p, a, cfg, "ball"),
    "core_only": lambda p, a, cfg=Config(): core_only(p, a, cfg),
    "block_core_only": lambda p, a, cfg=Config(): block_sample(p, a, cfg, "core_only"),
    "block_ball": lambda p, a, cfg=Config(): block_sample(p, a, cfg, "ball"),
}
