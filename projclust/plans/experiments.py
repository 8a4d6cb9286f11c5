"""The experiment workloads on the given tables: ``run(name, spark, sf_dir)`` gives
``method, n, k, noise, measure, value``."""

from __future__ import annotations

import time
from concurrent.futures import ThreadPoolExecutor
from dataclasses import replace
from functools import partial

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from projclust.functions import stats
from projclust.operators import cores as C
from projclust.operators import hist as H
from projclust.operators import measures as Q
from projclust.operators import points as P
from projclust.operators import support as S
from projclust.operators.intervals import Interval, relevant_intervals
from projclust.plans import pipelines as L
from projclust.session import load, ship_package, written
from projclust.sources.planted import PART_ROWS, Spec, drawn, planted

Row = tuple[str, int, int, float, str, float]
DDL = "method string, n bigint, k int, noise double, measure string, value double"
#: Grids of the published workloads.
NOISE, CLUSTERS, TABLES = (0.0, 0.05, 0.1, 0.2), (3, 5, 7), ("events", "orders")
THETAS = (0.05, 0.1, 0.2, 0.35, 0.5)
#: Cells of a grid that run side by side.
TOGETHER = 4
ALPHAS = (1e-2, 1e-4, 1e-10, 1e-20, 1e-40, 1e-60, 1e-100, 1e-140)


def measure(points: DataFrame, spec: Spec, method: str, cfg: L.Config | None = None, all_measures: bool = False, refined: L.Refined | None = None) -> list[Row]:
    """Quality, core count, passes and seconds of a method on planted points with truth.
    What was ``refined`` before counts in full as the method's own."""
    began = time.perf_counter() - (refined.took if refined else 0.0)
    if refined:
        made = L.full(points.drop("truth"), spec.attrs, cfg or L.Config(), method.removeprefix("full_"), refined)
    else:
        made = L.METHODS[method](points.drop("truth"), spec.attrs, *([cfg] if cfg else []))
    truth = points.select("id", F.col("truth").alias("cluster"))
    table = Q.contingency(made.members, truth)
    seconds = time.perf_counter() - began
    t_attrs = {c: set(own) for c, own in enumerate(spec.clusters)}
    out = {"e4sc": Q.e4sc(table, made.attrs_of, t_attrs), "clusters": float(len(made.boxes)), "seconds": seconds, "passes": float(made.ledger.passes), "input_mb": made.ledger.io.get("input_bytes", 0) / 1e6, "shuffle_mb": made.ledger.io.get("shuffle_write_bytes", 0) / 1e6, "candidates": float(made.ledger.candidates)}
    if all_measures:
        union, overlap = Q.union_and_overlap(made.members, truth, made.attrs_of, t_attrs)
        out |= {"f1": Q.f1_objects(table), "one_minus_rnia": 1 - Q.rnia(union, overlap), "one_minus_ce": 1 - Q.ce(table, made.attrs_of, t_attrs, union)}
    return [(method, made.n, spec.k, spec.noise, m, float(v)) for m, v in out.items()]


def side_by_side(run, cells: list) -> list[list[Row]]:
    """``run(cell)`` of all cells, ``TOGETHER`` at a time, in the cells' order: one cell's
    small jobs leave most cores idle. Ledgers count their own jobs; seconds are of cells
    that run beside others."""
    with ThreadPoolExecutor(TOGETHER) as pool:
        return list(pool.map(run, cells))


def _grid(spark, sf_dir, methods, tables, ks, noises, together: bool = True, **how) -> list[Row]:
    def cell(spec: Spec) -> list[Row]:
        points = planted(spark, sf_dir, spec, True)
        # the full pipelines differ from the outliers on; runs that are timed alone share nothing
        shared = [m for m in methods if m in ("full_naive", "full_ball")]
        refined = L.refine(points.drop("truth"), spec.attrs, how.get("cfg") or L.Config()) if together and len(shared) > 1 else None
        return [r for m in methods for r in measure(points, spec, m, **how, refined=refined if m in shared else None)]

    specs = [Spec(k=k, noise=noise, table=table) for table in tables for k in ks for noise in noises]
    ship_package(spark)
    return [r for rows in (side_by_side(cell, specs) if together else map(cell, specs)) for r in rows]


def w1(spark, sf_dir) -> list[Row]:
    """Core-only quality over clusters, noise and both key tables (sizes), with all four
    measures; then one cell with the published 50 attributes, up to ten relevant."""
    rows = _grid(spark, sf_dir, ["core_only"], TABLES, CLUSTERS, NOISE, all_measures=True)
    wide = Spec(k=5, noise=0.1, d=50, table="events")
    return rows + [(f"{r[0]} wide", *r[1:]) for r in measure(planted(spark, sf_dir, wide, True), wide, "core_only", all_measures=True)]


def w2(spark, sf_dir) -> list[Row]:
    """The largest workload, scaled: 100 attributes on generated points, as many as the
    data folder's lineitem has rows (published: a billion)."""
    return scale_run(spark, load(spark, sf_dir, "lineitem").count(), d=100, k=5)


def w3(spark, sf_dir) -> list[Row]:
    """Outlier steps: naive against ball, all noise levels."""
    return _grid(spark, sf_dir, ["full_naive", "full_ball"], ["events"], CLUSTERS, NOISE)


def w4(spark, sf_dir) -> list[Row]:
    """Numbers of cores over the Poisson threshold: test by filter."""
    spec = Spec(k=5, noise=0.2, table="events")
    points = planted(spark, sf_dir, spec)
    n = points.count()
    m = stats.bins_cuberoot(n)
    iv = relevant_intervals(H.collected(H.histogram(points, spec.attrs, m), spec.d, m))
    counter = S.PatternCounter(S.patterns(points, spec.attrs, iv))
    rows = []
    for alpha in ALPHAS:
        for name, theta in (("poisson", 0.0), ("combined", 0.35)):
            found = C.maximal(C.grow(iv, counter, n, alpha, theta), iv, n)
            rows.append((name, n, 5, 0.2, f"cores alpha={alpha:g}", float(len(found))))
            rows.append((name, n, 5, 0.2, f"cores filtered alpha={alpha:g}", float(len(C.drop_redundant(found)))))
    return rows


FIVE = ["full_naive", "full_ball", "core_only", "block_core_only", "block_ball"]


def w5(spark, sf_dir, k: int) -> list[Row]:
    """Quality of five methods over noise, for ``k`` clusters."""
    return _grid(spark, sf_dir, FIVE, ["events"], (k,), NOISE)


def w6(spark, sf_dir) -> list[Row]:
    """Runtimes: the same methods on both key tables, one at a time."""
    return _grid(spark, sf_dir, FIVE, TABLES, (5,), (0.1,), together=False)


def w7(spark, sf_dir) -> list[Row]:
    """Effect-size thresholds: E4SC over a grid of data sets, each one's best threshold
    (the middle one on ties), and the median of those."""
    def cell(spec: Spec) -> list[Row]:
        points = planted(spark, sf_dir, spec, True)
        rows, e4 = [], {}
        for t in THETAS:
            own = [r for r in measure(points, spec, "core_only", replace(L.Config(), theta=t)) if r[4] in ("e4sc", "clusters")]
            rows += [(f"theta={t}", *r[1:]) for r in own]
            e4[t] = own[0][5]
        top = sorted(t for t, v in e4.items() if v >= max(e4.values()) - 1e-9)
        return [*rows, ("best theta", own[0][1], spec.k, spec.noise, "theta", top[len(top) // 2])]

    ship_package(spark)
    cells = side_by_side(cell, [Spec(k=k, noise=noise, table="events") for k in CLUSTERS for noise in (0.0, 0.1, 0.2)])
    best = sorted(rows[-1][5] for rows in cells)
    return [*(r for rows in cells for r in rows), ("median of best", len(best), 0, 0.0, "theta", float(best[len(best) // 2]))]


def ablation(spark, sf_dir) -> list[Row]:
    """Each change of the large-data model taken back alone, and all of them."""
    spec = Spec(k=5, noise=0.2, table="events")
    points, new = planted(spark, sf_dir, spec, True), L.Config()
    off = {"all changes": new, "logarithmic bins": replace(new, bin_rule="log"), "no effect size": replace(new, theta=0.0), "no redundancy filter": replace(new, redundancy=False), "unproved inspection": replace(new, ai_prove=False), "levels collected": replace(new, t_c=30_000)}
    rows = [(name, *r[1:]) for name, cfg in off.items() for r in measure(points, spec, "core_only", cfg)]
    return rows + [(f"outliers: {m}", *r[1:]) for m in ("full_naive", "full_ball") for r in measure(points, spec, m)]


def document_features(spark, sf_dir) -> tuple[DataFrame, list[str]]:
    """Twelve numeric features of labelled documents."""
    docs = load(spark, sf_dir, "documents").join(load(spark, sf_dir, "labels"), "doc_id")
    chars = F.greatest(F.length("text"), F.lit(1)).cast("double")
    share = lambda pattern: F.coalesce(F.regexp_count("text", F.lit(pattern)), F.lit(0)) / chars
    words = F.split(F.lower("text"), r"\s+")
    lines = F.split("text", "\n")
    n_words = F.size(words).cast("double")
    made = {
        "n_chars": F.log1p(chars), "n_words": F.log1p(n_words), "word_length": chars / n_words, "digits": share("[0-9]"), "upper": share(r"\p{Lu}"), "punct": share(r"\p{Punct}"),
        "non_ascii": share(r"[^\x00-\x7F]"), "lines": F.log1p(F.size(lines).cast("double")), "repeated_lines": 1 - F.size(F.array_distinct(lines)) / F.size(lines),
        "distinct_words": F.size(F.array_distinct(words)) / n_words, "spaces": share(" "), "vowels": share("[aeiou]"),
    }
    return docs.where("text is not null").select(F.col("doc_id").alias("id"), F.col("quality").alias("label"), *[c.alias(k) for k, c in made.items()]), list(made)


def w8(spark, sf_dir) -> list[Row]:
    """Labelled data: accuracy of the large-data and the original model."""
    rows = []
    features, names = document_features(spark, sf_dir)
    data = P.normalise(features, names, "id").persist()
    labels = features.select("id", "label")
    vectors = load(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("id"), F.col("label"), *[F.col("embedding")[i].cast("double").alias(f"e{i}") for i in range(64)])
    wide = [f"e{i}" for i in range(64)]
    # neither table is uniform outside clusters, so the uniformity test takes an effect size too
    cfg, old = replace(L.Config(), theta=1.0, min_effect=0.5), replace(L.ORIGINAL, min_effect=0.5)
    runs = [("core_only", data, names, labels, cfg), ("full_ball", data, names, labels, cfg), ("original", data, names, labels, old)]
    runs.append(("core_only", P.normalise(vectors, wide, "id"), wide, vectors.select("id", "label"), replace(cfg, theta=4.0)))
    for m, df, attrs, truth, own in runs:
        name = m if attrs is names else f"{m} wide"
        try:
            made = L.METHODS[m](df, attrs, own)
        except C.TooManyCandidates:  # reported as such: no clustering, hence no accuracy
            rows.append((name, df.count(), 2, 0.0, "too many candidates", 1.0))
            continue
        rows.append((name, made.n, 2, 0.0, "accuracy", float(Q.label_accuracy(made.members.dropDuplicates(["id"]), truth).first()[0])))
    return rows


def w9(spark, sf_dir) -> list[Row]:
    """Worked redundancy example, under both expectations: the maximal signatures with
    their supports, and whether the filter leaves them."""
    from projclust.plans.method_queries import items_str, worked_cores

    rows = []
    for mode in ("global", "conditional"):
        found, kept = worked_cores(spark, mode, sf_dir=sf_dir)
        for c in found:
            rows += [(mode, 100, 2, 0.0, f"support {items_str(c.items)}", float(c.support)), (mode, 100, 2, 0.0, f"kept {items_str(c.items)}", float(c.items in kept))]
    return rows


def w10(spark, sf_dir) -> list[Row]:
    """Bit vectors of elementary cells: four signatures, one ignoring the attribute; and
    the events in each cell, placed by their keys."""
    iv = [Interval(0, 2, 4, 10), Interval(0, 4, 6, 10), Interval(0, 6, 9, 10), Interval(1, 1, 5, 10)]
    bounds, masks = S.cell_masks(iv, [(0,), (1,), (2,), (3,)])[0]
    x = (F.col("event_id") % 1000 + 0.5) / 1000
    cell, bits = F.lit(None).cast("double"), F.lit(None).cast("bigint")
    for b, m in reversed(list(zip(bounds, masks, strict=True))):
        cell, bits = F.when(x <= float(b), float(b)).otherwise(cell), F.when(x <= float(b), int(m[0])).otherwise(bits)
    found = load(spark, sf_dir, "events").groupBy(cell.alias("cell"), bits.alias("bits")).agg(F.count("*").alias("n")).orderBy("cell").collect()
    return [("bits", 4, 4, 0.0, f"{what} up to {r['cell']:g}", float(r[c])) for r in found for what, c in (("cell", "bits"), ("events", "n"))]


def w11(spark, sf_dir) -> list[Row]:
    """Negative controls: uniform columns have no interval."""
    rows = []
    for table, key, names in (("lineitem", "l_orderkey", ["l_extendedprice", "l_shipdate"]), ("orders", "o_orderkey", ["o_totalprice", "o_orderdate", "o_custkey"]), ("customer", "c_custkey", ["c_acctbal"]), ("part", "p_partkey", ["p_size", "p_retailprice"])):
        df = load(spark, sf_dir, table)
        if "p_size" in names:
            df = P.dither(df, "p_size", 1.0, key)
        made = L.core_only(P.normalise(df, names, key), names)
        rows.append((table, made.n, 0, 1.0, "cores", float(len(made.cores))))
    return rows


def w12(spark, sf_dir) -> list[Row]:
    """Natural columns: skew shows as intervals and cores."""
    events = load(spark, sf_dir, "events").select("event_id", "value", F.hour("ts").cast("double").alias("hour"), F.get_json_object("props", "$.k").cast("double").alias("k"))
    names = ["value", "hour", "k"]
    for c in ("hour", "k"):
        events = P.dither(events, c, 1.0, "event_id")
    made = L.core_only(P.normalise(events, names, "event_id"), names)
    return [("events", made.n, 0, 0.0, "intervals", float(len(made.intervals))), ("events", made.n, 0, 0.0, "cores", float(len(made.cores)))]


def scale_run(spark: SparkSession, n: int, d: int = 50, k: int = 7) -> list[Row]:
    """Any number of generated points (the largest published one: a billion)."""
    spec = Spec(k=k, noise=0.1, d=d)
    parts = max(spark.sparkContext.defaultParallelism, -(-n // PART_ROWS))
    return measure(written(drawn(spark.range(0, n, 1, parts), spec, True), "scale", dictionary=False), spec, "core_only")


RUNS = {"W1": w1, "W2": w2, "W3": w3, "W4": w4, **{f"W5_k{k}": partial(w5, k=k) for k in CLUSTERS}, "W6": w6, "W7": w7, "W8": w8, "W9": w9, "W10": w10, "W11": w11, "W12": w12, "ablation": ablation}


def run(name: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.createDataFrame(RUNS[name](spark, sf_dir), DDL)
