"""The clustering methods: hand values, brute force, invariants, published behaviour."""

from __future__ import annotations

from itertools import combinations

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from projclust.functions import stats
from projclust.operators import cores as C
from projclust.operators import hist as H
from projclust.operators import inspect_attrs as A
from projclust.operators import measures as Q
from projclust.operators import mixture as M
from projclust.operators import outliers as O  # noqa: E741
from projclust.operators import points as P
from projclust.operators import support as S
from projclust.operators.intervals import Interval, mark_bins, merge, relevant_intervals
from projclust.plans import pipelines as L
from projclust.plans.method_queries import WORKED, worked_cores, worked_points
from projclust.sources.planted import Spec, planted


@pytest.fixture(scope="module")
def base(spark, sf_dir):
    """P3 on orders at the smallest size: points, intervals, counter, proofs."""
    spec = Spec(k=3, noise=0.1, table="orders")
    points = planted(spark, sf_dir, spec, True)
    n = points.count()
    m = stats.bins_cuberoot(n)
    iv = relevant_intervals(H.collected(H.histogram(points, spec.attrs, m), spec.d, m))
    return spec, points, n, m, iv


def test_statistics_by_hand():
    assert stats.chi2_quantile(0.999, 50) == pytest.approx(86.66, abs=0.01)
    for alpha, z in ((1e-2, 2.3263), (1e-4, 3.719), (1e-10, 6.361), (1e-20, 9.262), (1e-40, 13.31), (1e-60, 16.40), (1e-100, 21.27), (1e-140, 25.23)):
        assert stats.normal_upper(alpha) == pytest.approx(z, abs=0.006)
    assert stats.poisson_tail(10, 1) == pytest.approx(1.11e-7, rel=0.01)
    assert stats.poisson_tail(10, 5.5) == pytest.approx(0.054, abs=0.001)
    assert [stats.bins_cuberoot(n) for n in (0, 1, 8, 9, 10**6, 10**6 + 1, 10**12)] == [1, 1, 2, 3, 100, 101, 10**4]
    assert stats.bins_log(1024) == 11 and not stats.is_significant(5, 0)
    assert [round(stats.poisson_drift(10.0**k)[0], 2) for k in (2, 3, 4)] == [0.46, 0.38, 0.16]


@given(st.integers(100, 5000), st.floats(1.05, 3))
@settings(max_examples=60, deadline=None)
def test_gaussian_and_exact_poisson_agree(lam, ratio):
    k = int(lam * ratio)
    if abs((k - lam) / lam**0.5 - stats.normal_upper(1e-2)) > 0.6:
        assert stats.poisson_exceeds(k, lam, 1e-2, "gauss") == stats.poisson_exceeds(k, lam, 1e-2, "exact")


@given(st.lists(st.integers(0, 300), min_size=2, max_size=30))
@settings(max_examples=150, deadline=None)
def test_marking_equals_the_repeated_procedure(counts):
    left, marked = dict(enumerate(counts, 1)), []
    while len(left) > 1 and stats.chi2_uniform(list(left.values()))[1]:
        top = min(left, key=lambda b: (-left[b], b))
        marked.append(top)
        del left[top]
    got = mark_bins(np.array(counts))
    assert sorted(marked) == got.tolist()
    spans = [(i.lo_bin, i.hi_bin) for i in merge(0, got, len(counts))]
    assert len(marked) == len(counts) or sum(b - a + 1 for a, b in spans) == len(marked)


def test_flat_histogram_has_no_interval():
    assert relevant_intervals(np.full((3, 20), 50)) == []


def test_bins_and_normalising(spark):
    df = spark.createDataFrame([(0, 0.0), (1, 0.1), (2, 0.5), (3, 1.0), (4, 0.500001)], "id int, x double")
    assert [r[0] for r in df.select(P.bin_of(F.col("x"), 10)).collect()] == [1, 1, 5, 10, 6]
    odd = spark.createDataFrame([(0, None, 1.0), (1, float("nan"), 1.0), (2, 4.0, 1.0), (3, 2.0, 1.0)], "k int, x double, c double")
    got = P.normalise(odd, ["x", "c"], "k").collect()
    assert [(r["id"], r["x"], r["c"]) for r in got] == [(2, 1.0, 0.0), (3, 0.0, 0.0)]
    assert P.normalise(odd, ["x", "c"], "k", nulls="min").count() == 4
    with pytest.raises(Exception, match="null in x"):
        P.normalise(odd, ["x"], "k", nulls="error").collect()
    assert P.normalise(odd.limit(0), ["x"], "k").collect() == []


def test_histogram_engines_and_partitioning(base):
    spec, points, n, m, _ = base
    one = H.collected(H.histogram(points, spec.attrs, m), spec.d, m)
    two = H.collected(H.histogram(points.repartition(7), spec.attrs, m, engine="arrow"), spec.d, m)
    assert (one == two).all() and (one.sum(axis=1) == n).all()


def test_support_engines_agree(base):
    spec, points, n, _, iv = base
    sigs = [()] + [(k,) for k in range(len(iv))] + [s for p in (2, 3) for s in combinations(range(len(iv)), p) if len({iv[k].attr for k in s}) == p]
    want = S.naive_counts(points, spec.attrs, iv, sigs)
    assert want[0] == n
    for counts in (S.join_counts(points, spec.attrs, iv, sigs), S.bitmap_counts(points, spec.attrs, iv, sigs), S.PatternCounter(S.patterns(points, spec.attrs, iv)).counts(sigs), S.PatternCounter(S.patterns(points, spec.attrs, iv), most=3).counts(sigs)):
        assert counts == want
    by = dict(zip(sigs, want, strict=True))
    assert all(by[s] <= by[p] for s in sigs if s for p in combinations(s, len(s) - 1) if p in by)


def test_more_intervals_than_a_word(spark):
    rng = np.random.default_rng(1)
    x = rng.random((300, 3))
    attrs = ["a0", "a1", "a2"]
    df = spark.createDataFrame([(i, *map(float, r)) for i, r in enumerate(x)], "id int, a0 double, a1 double, a2 double")
    iv = [Interval(a, b, b, 30) for a in range(3) for b in range(1, 31)]
    sigs = [(0,), (29, 45), (61,), (62,), (63, 3), (89, 31, 2)]
    sigs = [tuple(sorted(s)) for s in sigs]
    assert S.PatternCounter(S.patterns(df, attrs, iv)).counts(sigs) == S.naive_counts(df, attrs, iv, sigs) == S.bitmap_counts(df, attrs, iv, sigs)


def test_cell_masks_by_hand():
    iv = [Interval(0, 2, 4, 10), Interval(0, 4, 6, 10), Interval(0, 6, 9, 10), Interval(1, 1, 5, 10)]
    bounds, masks = S.cell_masks(iv, [(0,), (1,), (2,), (3,)])[0]
    assert bounds.tolist() == [0.1, 0.3, 0.4, 0.5, 0.6, 0.9, 1.0]
    assert [int(m[0]) for m in masks] == [0b1000, 0b1001, 0b1011, 0b1010, 0b1110, 0b1100, 0b1000]


def test_levels_collected_equal_level_wise(base):
    spec, points, n, _, iv = base
    counter = S.PatternCounter(S.patterns(points, spec.attrs, iv))
    plain = C.grow(iv, counter, n)
    for t_c in (1, 10, 10**6):
        batch = C.grow(iv, counter, n, t_c=t_c)
        assert batch.proven == plain.proven and batch.rounds <= plain.rounds
    brute = {s for p in range(1, 6) for s in combinations(range(len(iv)), p) if len({iv[k].attr for k in s}) == p}
    sup = dict(zip(sorted(brute), counter.counts(sorted(brute)), strict=True)) | {(): n}
    assert plain.proven == {s for s in brute if C.check_definition(s, sup, iv, n, 1e-2, 0.35)}
    for c in C.maximal(plain, iv, n):
        assert not any(set(c.items) < set(s) for s in plain.proven)
    scan = C.grow(iv, S.ScanCounter(points, spec.attrs, iv), n)
    assert scan.proven == plain.proven


def test_candidate_generation_forms_agree(spark, base):
    _, _, _, _, iv = base
    level = [(k,) for k in range(len(iv))]
    for _ in range(3):
        want = C.join_level(level, iv)
        df = spark.createDataFrame([(list(s),) for s in level], "items array<int>")
        assert sorted(tuple(r["items"]) for r in C.join_level_df(spark, df, {k: i.attr for k, i in enumerate(iv)}).collect()) == want
        assert C.join_pairs_df(spark, level, iv, 3) == want
        level = want


def test_worked_redundancy_example(spark):
    sigs = [(0, 3), (1, 2), (0, 2), (1, 3)]
    attrs = ["a0", "a1", "a2"]
    counts = S.naive_counts(worked_points(spark), attrs, WORKED, sigs)
    assert counts == [50, 50, 5, 5]
    both = S.naive_counts(worked_points(spark), attrs, [*WORKED], [(2, 3)])
    assert both == [10]
    sup = {(2, 3): 10, (2,): 55, (3,): 55, (): 100}
    assert C.passes((2, 3), sup, WORKED, 100, 1e-6, 0.0, "global", "exact")
    assert not C.passes((2, 3), sup, WORKED, 100, 1e-2, 0.0, "conditional", "exact")
    made = [C.Core((0, 3), 50, 1, 50.0), C.Core((1, 2), 50, 1, 50.0), C.Core((2, 3), 10, 1, 10.0)]
    assert [c.items for c in C.drop_redundant(made)] == [(0, 3), (1, 2)]
    assert C.drop_redundant(C.drop_redundant(made)) == C.drop_redundant(made)
    found, kept = worked_cores(spark, "global")
    assert {c.items: (c.support, round(c.expected, 9)) for c in found} == {(0, 3): (50, 1), (1, 2): (50, 1), (2, 3): (10, 1)}
    assert kept == {(0, 3), (1, 2)}
    found, kept = worked_cores(spark, "conditional")
    assert {c.items for c in found} == kept == {(0, 3), (1, 2)}


def test_maximal_by_single_test_differs_from_no_proven_extension():
    """Interval 2 makes {0, 1} denser than its width lets expect, but with interval 0 alone
    it doesn't, so the three together are never proven."""
    iv = [Interval(a, 1, 1, 10) for a in range(3)]
    table = {(): 10_000, (0,): 5000, (1,): 2000, (2,): 5000, (0, 1): 1500, (0, 2): 500, (1, 2): 400, (0, 1, 2): 400}

    class Table:
        def counts(self, sigs):
            return [table[s] for s in sigs]

    proofs = C.grow(iv, Table(), 10_000)
    assert (0, 1) in proofs.proven and (0, 2) not in proofs.proven and (0, 1, 2) not in proofs.proven
    assert (0, 1) in {c.items for c in C.maximal(proofs, iv, 10_000)}
    assert (0, 1) not in {c.items for c in C.maximal(proofs, iv, 10_000, "definition", Table())}
    assert {c.items for c in C.maximal(proofs, iv, 10_000, "definition", Table())} <= {c.items for c in C.maximal(proofs, iv, 10_000)}


@pytest.mark.parametrize(("k", "noise", "e4"), [(3, 0.0, 0.946), (3, 0.1, 0.944), (3, 0.2, 0.918), (5, 0.0, 0.900), (5, 0.1, 0.883)])
def test_core_only_meets_the_measured_quality(spark, sf_dir, k, noise, e4):
    spec = Spec(k=k, noise=noise, table="orders")
    points = planted(spark, sf_dir, spec, True)
    made = L.core_only(points, spec.attrs)
    assert sorted(len(c.items) for c in made.cores) == sorted(map(len, spec.clusters))
    table = Q.contingency(made.members, points.select("id", F.col("truth").alias("cluster")))
    assert Q.e4sc(table, made.attrs_of, {c: set(o) for c, o in enumerate(spec.clusters)}) == pytest.approx(e4, abs=0.02)
    assert 0 < made.ledger.passes < made.ledger.published_passes("core_only") and made.ledger.io["input_bytes"] > 0
    for c, box in made.boxes.items():
        own = points.join(made.members.where(F.col("cluster") == c), "id")
        for a, (lo, hi) in box.items():
            r = own.agg(F.min(spec.attrs[a]), F.max(spec.attrs[a])).first()
            assert (r[0], r[1]) == (lo, hi) and 0 <= lo <= hi <= 1


def test_results_do_not_depend_on_partitions(base):
    spec, points, *_ = base
    a, b = (L.core_only(points.repartition(p), spec.attrs) for p in (1, 7))
    assert a.boxes == b.boxes and a.cores == b.cores


def test_full_pipelines_and_baselines(base):
    spec, points, *_ = base
    truth = points.select("id", F.col("truth").alias("cluster"))
    t_attrs = {c: set(o) for c, o in enumerate(spec.clusters)}
    for name in ("full_naive", "full_ball", "block_core_only", "block_ball"):
        made = L.METHODS[name](points, spec.attrs)
        assert Q.e4sc(Q.contingency(made.members, truth), made.attrs_of, t_attrs) > 0.75, name
        if made.model:
            assert all(y >= x - 1e-6 for x, y in zip(made.model.loglik, made.model.loglik[1:], strict=False))
            assert made.ledger.passes < made.ledger.published_passes(name)
    two = L.block_sample(points, spec.attrs, L.Config(block_rows=800))
    assert len(two.boxes) >= 3


def test_empty_and_degenerate_inputs(spark, base):
    spec, points, *_ = base
    for name in L.METHODS:
        assert L.METHODS[name](points.limit(0), spec.attrs).boxes == {}
    flat = spark.range(500).selectExpr("id", "0.5D as a0", "id / 500.0D as a1")
    assert L.core_only(flat, ["a0", "a1"]).n == 500
    one = L.core_only(flat.select("id", "a1"), ["a1"])
    assert one.cores == [] and one.members.collect() == [] and one.boxes_df().columns == ["cluster", "attr", "lo", "hi"]


def test_theta_limits(base):
    spec, points, n, _, iv = base
    counter = S.PatternCounter(S.patterns(points, spec.attrs, iv))
    assert C.grow(iv, counter, n, theta=1e6).proven == set()
    assert C.grow(iv, counter, n, theta=0.0).proven >= C.grow(iv, counter, n, theta=0.35).proven
    with pytest.raises(C.TooManyCandidates):
        C.grow(iv, counter, n, max_candidates=3)


def test_mixture_matches_a_plain_step(spark):
    rng = np.random.default_rng(0)
    x = np.concatenate([rng.normal(0.3, 0.05, (200, 2)), rng.normal(0.7, 0.08, (300, 2))])
    df = spark.createDataFrame([(i, *map(float, r)) for i, r in enumerate(x)], "id int, a0 double, a1 double").repartition(3)
    model = M.Mixture(np.array([0.5, 0.5]), np.array([[0.2, 0.2], [0.8, 0.8]]), np.array([np.eye(2) * 0.05] * 2), ["a0", "a1"])
    got = M.em_step(df, model, 500)
    w, _ = M.responsibilities(model, x)
    means = (w.T @ x) / w.sum(axis=0)[:, None]
    covs = np.array([((x - means[k]) * w[:, k : k + 1]).T @ (x - means[k]) / w[:, k].sum() for k in range(2)])
    assert np.allclose(got.means, means, atol=1e-9) and np.allclose(got.covs, covs, atol=1e-9) and got.weights.sum() == pytest.approx(1)
    fitted, local = M.fit(df, model, 500), M.fit_local(x, model)
    assert np.allclose(fitted.means, local.means, atol=1e-8)
    assert (np.diff(fitted.loglik) >= -1e-9).all()


def test_outlier_steps(spark):
    rng = np.random.default_rng(2)
    x = np.concatenate([rng.normal(0.5, 0.02, (400, 2)), [[0.95, 0.95], [0.05, 0.9]]])
    df = spark.createDataFrame([(i, *map(float, r)) for i, r in enumerate(x)], "id int, a0 double, a1 double")
    model = M.Mixture(np.ones(1), np.array([x.mean(axis=0)]), np.array([np.cov(x.T)]), ["a0", "a1"])
    bad = {}
    for name, rows in (("naive", O.naive(df, model)), ("ball", O.ball(df, model, blocks=3)), ("exact", O.ball(df, model, exact=True)), ("ellipsoid", O.ellipsoid(df, model, trials=60))):
        bad[name] = {r["id"] for r in rows.where("cluster = -1").collect()}
        assert {400, 401} <= bad[name], name
    assert len(bad["ball"]) >= len(bad["naive"])
    assigned = M.assign(df, model)
    (centre, radius), = O.ball_centres(assigned, ["a0", "a1"], 1).values()
    assert np.allclose(centre, np.median(x, axis=0)) and (np.sqrt(((x - centre) ** 2).sum(axis=1)) <= radius + 1e-12).mean() >= 0.5
    native = O.flag(assigned, model)
    assert {r["id"] for r in native.where("cluster = -1").collect()} == bad["naive"]


def test_singular_covariances_get_a_ridge():
    assert np.linalg.eigvalsh(M.regular(np.zeros((3, 3))))[0] > 0
    assert np.linalg.eigvalsh(M.regular(np.ones((3, 3))))[0] > 0


def test_measures_by_hand(spark):
    rel = lambda rows: spark.createDataFrame(rows, "id int, cluster int")
    ten = rel([(i, 0) for i in range(10)])
    halves = rel([(i, i // 5) for i in range(10)])

    def every(found, fa, truth, ta):
        c = Q.contingency(found, truth)
        u, o = Q.union_and_overlap(found, truth, fa, ta)
        return Q.e4sc(c, fa, ta), Q.rnia(u, o), Q.ce(c, fa, ta, u), Q.f1_objects(c)

    assert every(ten, {0: {1}}, ten, {0: {1, 2}}) == pytest.approx((2 / 3, 0.5, 0.5, 1.0))
    assert every(halves, {0: {1}, 1: {1}}, ten, {0: {1}}) == pytest.approx((2 / 3, 0.0, 0.5, 1.0))
    assert every(halves, {0: {1}, 1: {2}}, halves, {0: {1}, 1: {2}}) == pytest.approx((1, 0, 0, 1))
    assert Q.e4sc(Q.contingency(ten.limit(0), ten), {}, {0: {1}}) == 0


@given(st.integers(1, 5), st.integers(1, 5), st.integers(0, 10**6))
@settings(max_examples=60, deadline=None)
def test_matching_is_optimal(a, b, seed):
    from itertools import permutations

    w = np.random.default_rng(seed).integers(0, 20, (a, b)).astype(float)
    n = max(a, b)
    pad = np.zeros((n, n))
    pad[:a, :b] = w
    assert Q.best_matching(w) == max(sum(pad[i, p[i]] for i in range(n)) for p in permutations(range(n)))


def test_boxes_merge():
    got = L.merge_boxes([{0: (0, 0.2), 1: (0, 1)}, {0: (0.1, 0.3), 1: (0.5, 1)}, {0: (0.5, 0.6), 1: (0, 1)}, {0: (0, 1)}])
    assert got == [{0: (0, 0.3), 1: (0, 1)}, {0: (0, 1)}, {0: (0.5, 0.6), 1: (0, 1)}]


def test_inspection_finds_what_the_core_lacks(base):
    spec, points, *_ = base
    rows = points.where("truth = 0").withColumn("cluster", F.lit(0))
    sizes = A.bins_for(A.cluster_sizes(rows), 0)
    hists = A.cluster_histograms(rows, spec.attrs, sizes)
    found = A.propose(hists, {0: {0}})
    assert {p.interval.attr for p in found} >= {1, 2}
    boxes = A.prove_and_tighten(rows, spec.attrs, found, {0: {0}}, 1e-2, 0.35)
    assert set(boxes[0]) == {0, 1, 2}
    assert A.prove_and_tighten(rows, spec.attrs, found, {0: {0}}, 1e-2, 0.35, most=0) == boxes
    kept = A.prove_and_tighten(rows, spec.attrs, found, {0: {0}}, 1e-2, 1e9)
    assert set(kept[0]) == {0}


def test_a_cluster_keeps_more_proposals_than_one_word_holds(spark):
    rng = np.random.default_rng(3)
    attrs = [f"x{i}" for i in range(70)]
    x = rng.uniform(0.3, 0.4, (400, len(attrs)))
    rows = spark.createDataFrame([(0, *map(float, r)) for r in x], "cluster int, " + ", ".join(f"{a} double" for a in attrs))
    found = A.propose(A.cluster_histograms(rows, attrs, {0: 10}), {0: {0}})
    assert len(found) == 69
    for prove in (True, False):
        boxes = A.prove_and_tighten(rows, attrs, found, {0: {0}}, 1e-2, 0.35, prove)
        assert {a: b for a, b in boxes[0].items()} == {a: (x[:, a].min(), x[:, a].max()) for a in range(70)}


def test_more_than_two_words_of_proposals(spark):
    """A cluster dense in 130 attributes: all are proved, on the driver and in Spark."""
    attrs = [f"a{j}" for j in range(130)]
    rng = np.random.default_rng(4)
    x = 0.2 + 0.1 * rng.random((300, 130))
    df = spark.createDataFrame([(i, 0, *map(float, r)) for i, r in enumerate(x)], "id int, cluster int, " + ", ".join(f"{a} double" for a in attrs))
    proposals = [A.Proposal(0, Interval(j, 3, 3, 10), 1.0) for j in range(130)]
    here = A.prove_and_tighten(df, attrs, proposals, {0: set()}, 1e-2, 0.35)
    assert set(here[0]) == set(range(130))
    assert A.prove_and_tighten(df, attrs, proposals[:70], {0: {129}}, 1e-2, 0.35, most=0) == {0: {a: b for a, b in here[0].items() if a < 70 or a == 129}}


def test_many_boxes_merge_quickly():
    import time

    rng = np.random.default_rng(0)
    made = []
    for k in range(7):
        lo = rng.random((10_000, 3)) * 0.05 + 0.1 * k
        made += [{k + j: (float(v), float(v) + 0.06) for j, v in enumerate(r)} for r in lo]
    began = time.perf_counter()
    got = L.merge_boxes([made[i] for i in rng.permutation(len(made))])
    assert len(got) == 7 and time.perf_counter() - began < 60


def test_boxes_merge_as_by_all_pairs():
    rng = np.random.default_rng(5)
    for similar in (1.0, 0.5):
        boxes = [{int(a): (float(lo), float(lo) + 0.15) for a, lo in zip(rng.choice(4, rng.integers(1, 4), replace=False), rng.random(3), strict=False)} for _ in range(40)]
        label = list(range(40))
        for i, b in enumerate(boxes):
            for j, c in enumerate(boxes[:i]):
                shared = b.keys() & c.keys()
                if shared and len(shared) >= similar * len(b.keys() | c.keys()) and all(b[a][0] <= c[a][1] and c[a][0] <= b[a][1] for a in shared):
                    x, y = label[i], label[j]
                    label = [min(x, y) if v in (x, y) else v for v in label]
        want = []
        for v in set(label):
            own = [b for b, w in zip(boxes, label, strict=True) if w == v]
            want.append({a: (min(b[a][0] for b in own), max(b[a][1] for b in own)) for a in sorted(set.intersection(*map(set, own)))})
        assert L.merge_boxes(boxes, similar) == sorted(want, key=lambda b: sorted(b.items()))


# -- whole pipelines against plain matrices -------------------------------------------------
def _gauss(x, mean, cov):
    d = x - mean
    far = np.einsum("ni,ij,nj->n", d, np.linalg.inv(cov), d)
    return far, -0.5 * (far + len(mean) * np.log(2 * np.pi) + np.linalg.slogdet(cov)[1])


def _plain_full(x, held, rel, blocks):
    """Assignment and outliers of the full pipeline on a matrix: ``blocks`` None is naive."""
    y, k = x[:, rel], held.shape[1]
    shape = [(y[held[:, j]].mean(axis=0), np.cov(y[held[:, j]].T)) for j in range(k)]
    own, lost = held.copy(), ~held.any(axis=1)
    own[lost, np.stack([_gauss(y[lost], *s)[0] for s in shape], 1).argmin(axis=1)] = True
    shape = [(y[own[:, j]].mean(axis=0), np.cov(y[own[:, j]].T)) for j in range(k)]
    weight, before = own.sum(axis=0) / own.sum(), None
    for _ in range(10):
        joint = np.stack([_gauss(y, *s)[1] + np.log(w) for s, w in zip(shape, weight, strict=True)], 1)
        total = np.log(np.exp(joint).sum(axis=1))
        r = np.exp(joint - total[:, None])
        mean = [(r[:, j : j + 1] * y).sum(axis=0) / r[:, j].sum() for j in range(k)]
        shape = [(m, ((y - m) * r[:, j : j + 1]).T @ (y - m) / r[:, j].sum()) for j, m in enumerate(mean)]
        weight = r.sum(axis=0) / len(y)
        if before is not None and abs(total.mean() - before) < 1e-3:
            break
        before = total.mean()
    at = np.stack([_gauss(y, *s)[1] + np.log(w) for s, w in zip(shape, weight, strict=True)], 1).argmax(axis=1)
    for j in range(k):
        if blocks is not None:
            parts = [y[(at == j) & (blocks == b)] for b in np.unique(blocks[at == j])]
            mids = [np.median(p, axis=0) for p in parts]
            centre = np.median(mids, axis=0)
            radius = np.median([np.median(np.linalg.norm(p - m, axis=1)) for p, m in zip(parts, mids, strict=True)])
            near = y[(at == j) & (np.linalg.norm(y - centre, axis=1) <= radius)]
            shape[j] = near.mean(axis=0), np.cov(near.T)
    far = np.stack([_gauss(y, *s)[0] for s in shape], 1)[np.arange(len(y)), at]
    return np.where(far > stats.chi2_quantile(0.999, len(rel)), -1, at)


@pytest.mark.parametrize("name", ["full_naive", "full_ball"])
def test_full_pipeline_equals_plain_matrices(base, name):
    spec, points, n, _, _ = base
    cfg = L.Config(ball_rows=400)
    made = L.METHODS[name](points, spec.attrs, cfg)
    rows = points.select("id", P.block_of(F.col("id"), -(-n // 400)).alias("block"), *spec.attrs).toPandas().sort_values("id")
    x, blocks = rows[spec.attrs].to_numpy(), rows["block"].to_numpy()
    inside = lambda i: (np.maximum(1, np.ceil(x[:, i.attr] * i.m)) >= i.lo_bin) & (np.maximum(1, np.ceil(x[:, i.attr] * i.m)) <= i.hi_bin)
    held = np.stack([np.all([inside(made.intervals[i]) for i in c.items], axis=0) for c in made.cores], 1)
    at = _plain_full(x, held, C.relevant_attrs(made.cores, made.intervals), blocks if name == "full_ball" else None)
    got = {r["id"]: r["cluster"] for r in made.members.collect()}
    assert got == {int(i): int(c) for i, c in zip(rows["id"], at, strict=True) if c >= 0}
    for c, box in made.boxes.items():
        z, own = x[at == c], {made.intervals[i].attr for i in made.cores[c].items}
        bins = stats.bins_cuberoot(len(z))
        hist = np.stack([np.bincount(np.maximum(1, np.ceil(z[:, j] * bins)).astype(int), minlength=bins + 1)[1:] for j in range(spec.d)])
        fit = np.ones(len(z), bool)
        for p in A.propose({c: hist}, {c: own}):
            b = np.maximum(1, np.ceil(z[:, p.interval.attr] * bins))
            now = fit & (b >= p.interval.lo_bin) & (b <= p.interval.hi_bin)
            if stats.is_significant(now.sum(), fit.sum() * p.interval.width):
                own, fit = own | {p.interval.attr}, now
        assert box == {a: (z[:, a].min(), z[:, a].max()) for a in sorted(own)}


def test_bins_by_each_attributes_own_spread(base):
    spec, points, n, _, _ = base
    x = np.array([list(r) for r in points.select(*spec.attrs).collect()])
    q = np.quantile(x, [0.25, 0.75], axis=0, method="inverted_cdf")
    want = np.ceil((x.max(axis=0) - x.min(axis=0)) / (2 * (q[1] - q[0])) * n ** (1 / 3)).astype(int).tolist()
    got = P.iqr_bins(points, spec.attrs, n)
    assert all(abs(a - b) <= 1 for a, b in zip(got, want, strict=True)) and len(set(got)) > 1
    hists = [H.collected(H.histogram(points, spec.attrs, got, engine=e), spec.d, got) for e in ("native", "arrow")]
    assert all((a == b).all() and len(a) == k and a.sum() == n for a, b, k in zip(*hists, got, strict=True))
    made = L.core_only(points, spec.attrs, L.Config(bin_rule="iqr"))
    assert len(made.cores) >= 2 and all(i.m == got[i.attr] for i in made.intervals)


def test_one_block_equals_the_core_only_pipeline(base):
    spec, points, *_ = base
    whole = L.core_only(points, spec.attrs)
    block = L.block_sample(points, spec.attrs)
    order = lambda boxes: sorted(boxes, key=lambda b: sorted(b.items()))
    assert order(block.boxes.values()) == order(whole.boxes.values())


def test_ellipsoid_uses_every_cluster(spark):
    """A cluster of a hundredth of the points gets its own trials, and the medians are
    taken over all members."""
    rng = np.random.default_rng(7)
    x = np.concatenate([rng.normal(0.3, 0.05, (4950, 2)), rng.normal(0.8, 0.01, (50, 2)), [[0.8, 0.9]]])
    df = spark.createDataFrame([(i, *map(float, r)) for i, r in enumerate(x)], "id int, a0 double, a1 double")
    model = M.Mixture(np.array([0.99, 0.01]), np.array([[0.3, 0.3], [0.8, 0.8]]), np.array([np.eye(2) * 0.0025, np.eye(2) * 0.003]), ["a0", "a1"])
    naive = {r["id"] for r in O.naive(df, model).where("cluster = -1").collect()}
    got = {r["id"] for r in O.ellipsoid(df, model, sample=200, trials=80).where("cluster = -1").collect()}
    assert 5000 not in naive and 5000 in got and len(got) < 200
    shapes = {0: [(np.array([0.3, 0.3]), np.eye(2))], 1: [(np.array([0.8, 0.8]), np.eye(2))]}
    halves = O._median_distances(M.assign(df, model), model.attrs, shapes, 2)
    assert halves[0][0] == pytest.approx(np.median(((x[:4950] - 0.3) ** 2).sum(axis=1)), rel=0.02)


def test_mixture_agrees_with_the_library(spark, sf_dir):
    from projclust.plans.method_queries import ref_kmeans, ref_mixture

    for r in ref_mixture(spark, sf_dir).collect():
        assert r["weight"] == pytest.approx(r["library_weight"], abs=1e-6) and r["mean_diff"] < 1e-6 and r["cov_diff"] < 1e-6
    r = ref_kmeans(spark, sf_dir).first()
    assert 0 < r["e4sc"] < 0.6  # full space: every attribute counts as relevant
