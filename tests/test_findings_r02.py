"""Findings of round 2: one small test each."""

import numpy as np
import pytest

from projclust import registry
from projclust.operators import inspect_attrs as A
from projclust.operators import intervals as I  # noqa: E741
from projclust.operators import mixture as M
from projclust.operators import support as S
from projclust.plans.method_queries import Run


def test_start_from_bit_words(spark, sf_dir):
    """support sets by bit words give the start that an array of covers gives."""
    r = Run(spark, sf_dir)
    iv, found = r.cores()
    words = S.transactions(r.points, r.attrs, iv, *r.attrs)
    masks = np.array([S.mask_words(c.items, len(words.columns) - len(r.attrs) - 1) for c in found], np.int64)
    for share in ("each", "equal"):
        a, b = M.start(r.covered(iv, found), r.attrs, len(found), share), M.start(words, r.attrs, len(found), share, masks=masks)
        assert np.allclose(a.means, b.means) and np.allclose(a.covs, b.covs) and np.allclose(a.weights, b.weights)


def test_unproved_inspection_of_many_clusters(spark):
    """unproved, all proposals are accepted, with no group for each set of them."""
    rows = spark.range(4000).selectExpr("id", "cast(id % 400 as int) as cluster", "id / 4000.0D as a0", "(id % 7) / 7.0D as a1")
    proposals = [A.Proposal(c, I.Interval(1, 1, 3, 10), 1.0) for c in range(400)]
    made = A.prove_and_tighten(rows, ["a0", "a1"], proposals, {c: {0} for c in range(400)}, 0.01, 0.35, prove=False)
    assert len(made) == 400 and all(set(b) == {0, 1} for b in made.values())
    assert made[3][0] == (3 / 4000, 3603 / 4000)


def test_points_drawn_in_batches(spark, sf_dir):
    """F1-F5: points drawn in batches are those of the expressions, to the last bit, and a
    table in one file is dealt out to all cores."""
    from projclust.sources.planted import Spec, drawn, keys_of, planted, points_of

    for spec in (Spec(k=7, noise=0.2, table="events"), Spec(k=3, noise=0.0, shape="flat"), Spec(k=5, d=20)):
        keys = keys_of(spark, sf_dir, spec.table)
        want, got = points_of(keys, spec, True), drawn(keys, spec, True)
        assert got.columns == want.columns and got.count() == keys.count()
        assert want.exceptAll(got).count() == 0
    assert len(planted(spark, sf_dir, spec).inputFiles()) >= spark.sparkContext.defaultParallelism


def test_ledgers_of_cells_side_by_side(spark, sf_dir):
    """F2-F5: runs in several threads count their own scans and bytes, and give the same
    boxes; the setting that drops shuffle files is as before."""
    from projclust.plans import experiments as E
    from projclust.plans import pipelines as L
    from projclust.session import _DROP_SHUFFLES
    from projclust.sources.planted import Spec, planted

    spec = Spec(k=5, noise=0.1, table="events")
    points = planted(spark, sf_dir, spec)
    alone = L.core_only(points, spec.attrs)
    for made in E.side_by_side(lambda _: L.core_only(points, spec.attrs), [0, 1, 2]):
        assert made.ledger.passes == alone.ledger.passes > 0 and made.boxes == alone.boxes
        assert abs(made.ledger.io["shuffle_write_bytes"] / alone.ledger.io["shuffle_write_bytes"] - 1) < 0.2
    assert spark.conf.get(_DROP_SHUFFLES, "false") == "false"


@pytest.mark.parametrize("name", ["bins_rules", "cte_recursive", "effect_size", "experiment_w9", "experiment_w10", "fig2_example", "join_theta_nl", "poisson_drift", "source_planted", "st_source"])
def test_reads_a_given_table(spark, name, tmp_path):
    """F7-F12, F15-F18: without its table the query fails, so the table is read."""
    with pytest.raises(Exception, match="PATH_NOT_FOUND"):
        registry.queries()[name](spark, str(tmp_path)).count()


def test_hot_windows_are_sent_once_a_task():
    """op9: of a hot anchor's equal runs one sends its windows, the others one row each; a
    run that agrees in part sends the new windows and one stretch."""
    import numpy as np

    from projclust.llm import repeats_bwt

    rng = np.random.default_rng(3)
    part, met = rng.bytes(300), {}
    first = repeats_bwt.hot_windows(part, 7, 1, 50, 0, 200, met)
    assert len(first) == 101 and all(r[7] for r in first)
    second = repeats_bwt.hot_windows(part, 7, 2, 55, 5, 200, met)
    assert [r for r in second if r[2] == 2] == [(2, 7, 2, 55, 5, 105, None, None)]
    assert sorted((r[4], r[5]) for r in second if r[2] == 1) == [(x, x) for x in range(101)]
    assert len(repeats_bwt.hot_windows(part, 7, 3, 50, 0, 200, met)) == 1
    third = repeats_bwt.hot_windows(part[:250] + rng.bytes(50), 7, 4, 50, 0, 200, met)
    assert len([r for r in third if r[7]]) == 50 and [r[4:6] for r in third if not r[7]] == [(0, 50)]


def test_digests_side_by_side():
    """MD5 of many numbered strings at once, of all lengths, negative ones too."""
    from hashlib import md5

    from projclust.functions.md5 import Numbered

    ids = np.array([*range(0, 1200, 7), -5, -123456789012, 2**63 - 1, -(2**63), 36_000_000, 99_999_999])
    for tag in ("z", "0", "99", "a longer tag than others"):
        got = Numbered(ids).pieces(tag)
        want = np.frombuffer(b"".join(md5(b"%d:%s" % (i, tag.encode())).digest() for i in ids.tolist()), ">u4").reshape(-1, 4)
        assert all((got[k] == want[:, k]).all() for k in range(4))
    assert Numbered(ids[:0]).pieces("z")[0].size == 0


@pytest.mark.parametrize("d", [12, 40])
def test_wide_scans_give_the_same(spark, sf_dir, d, monkeypatch):
    """tables scanned in Arrow batches give the cores, boxes and members that
    expressions give, with supports from patterns as well as from words."""
    from projclust.operators import wide as W
    from projclust.plans import pipelines as L
    from projclust.sources.planted import Spec, planted

    spec = Spec(k=5, noise=0.1, d=d, table="events")
    points = planted(spark, sf_dir, spec)
    runs = []
    for most, counted in ((1000, None), (1, 0), (1, 10**9)):
        monkeypatch.setattr(W, "WIDE", most)
        if counted is not None:
            monkeypatch.setattr(W.pick_counter, "__defaults__", (counted,))
        runs.append((L.core_only(points, spec.attrs), L.full(points, spec.attrs)))
    for made in runs[1:]:
        for a, b in zip(runs[0], made, strict=True):
            assert a.cores == b.cores and a.boxes == b.boxes and a.boxes
            assert sorted(a.members.collect()) == sorted(b.members.collect())


def test_held_counts_of_many_words():
    """counts by vectors of bits, over more than one word of intervals."""
    from projclust.operators import support as S
    from projclust.operators import wide as W

    rng = np.random.default_rng(1)
    words = rng.integers(0, 1 << S.WORD_BITS, (2, 1003))
    sigs = [(), (0,), (1, 61), (1, 62), (1, 62, 100), (3, 5, 7), (123,)]
    plain = S.PatternCounter.local(words.T.copy(), np.ones(1003, np.int64))
    assert W.held_counts(words, sigs).tolist() == plain.counts(sigs)


def test_moments_of_few_components(monkeypatch):
    """a product for each of few components gives the sums of the common product."""
    rng = np.random.default_rng(2)
    x, w, shift = rng.random((5000, 7)), rng.random((5000, 4)), rng.random((4, 7))
    few = M.moment_rows(x, w, shift)
    monkeypatch.setattr(M, "FEW", 0)
    assert np.allclose(few, M.moment_rows(x, w, shift))
    y = x - shift[2]
    assert np.allclose(few[2, 9:].reshape(7, 7), (y * w[:, 2:3]).T @ y)


def test_refined_once_for_both_outlier_steps(spark, sf_dir, monkeypatch):
    """cores and mixture are fitted once a cell; clusters, members and passes are those
    of a run of its own."""
    from projclust.plans import experiments as E
    from projclust.plans import pipelines as L
    from projclust.sources.planted import Spec, planted

    spec = Spec(k=3, noise=0.1, table="events")
    points = planted(spark, sf_dir, spec)
    shared = L.refine(points, spec.attrs)
    for outlier in ("naive", "ball"):
        a, b = L.full(points, spec.attrs, outlier=outlier), L.full(points, spec.attrs, outlier=outlier, refined=shared)
        assert set(a.boxes) == set(b.boxes) and a.ledger.passes == b.ledger.passes and a.ledger.candidates == b.ledger.candidates
        assert all(np.allclose([a.boxes[c][j] for j in a.boxes[c]], [b.boxes[c][j] for j in b.boxes[c]]) for c in a.boxes)
        assert a.members.exceptAll(b.members).count() == 0
    calls, refine = [], L.refine
    monkeypatch.setattr(L, "refine", lambda *how: calls.append(1) or refine(*how))
    rows = E._grid(spark, sf_dir, ["full_naive", "full_ball"], ["events"], (3,), (0.1,))
    assert len(calls) == 1 and {r[0] for r in rows} == {"full_naive", "full_ball"}


def test_inspection_in_batches(spark, sf_dir):
    """histograms and proofs in Arrow batches are those of the expressions."""
    from projclust.operators import wide as W
    from projclust.sources.planted import Spec, planted

    spec = Spec(k=3, noise=0.1, table="events")
    rows = planted(spark, sf_dir, spec, True).withColumnRenamed("truth", "cluster")
    sizes = A.bins_for(A.cluster_sizes(rows), 1000)
    want, got = A.cluster_histograms(rows, spec.attrs, sizes), W.histograms(rows, spec.attrs, sizes)
    assert set(want) == set(got) and all((want[c] == got[c]).all() for c in want)
    own = {c: {min(a)} for c, a in enumerate(spec.clusters)}
    found = A.propose(want, own)
    for prove in (True, False):
        plain = A.prove_and_tighten(rows, spec.attrs, found, own, 1e-2, 0.35, prove)
        assert plain == A.prove_and_tighten(rows, spec.attrs, found, own, 1e-2, 0.35, prove, members=W.by_column)
        assert max(map(len, plain.values())) > 1
