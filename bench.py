"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

Besides the seconds it reports the published ratios: core-only against block sampling,
the overhead of the ball over naive outliers, passes against the published job
structure, quality, and the scaling exponent.
"""

from __future__ import annotations

import json
import os
import sys
import time
from pathlib import Path

ROOT = Path(__file__).resolve().parent
sys.path.insert(0, str(ROOT))
os.environ["PYTHONPATH"] = os.pathsep.join([str(ROOT), os.environ.get("PYTHONPATH", "")])


def main() -> None:
    from pyspark.sql import SparkSession

    from projclust.operators import measures as Q
    from projclust.plans import experiments
    from projclust.plans import pipelines as L
    from projclust.plans.costs import scaling_exponent
    from projclust.registry import queries
    from projclust.session import written
    from projclust.sources.planted import Spec, planted, points_of

    sf_dir, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").appName("bench")
        .config("spark.sql.shuffle.partitions", str(2 * int(cpus))).config("spark.driver.memory", "12g")
        .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    seconds: dict[str, float] = {}
    quality: dict[str, float] = {}
    passes: dict[str, list[int]] = {}
    known = queries()
    spec = Spec(k=5, noise=0.1, table="orders")
    points = planted(spark, sf_dir, spec, True)
    truth = points.select("id", points["truth"].alias("cluster"))
    t_attrs = {c: set(own) for c, own in enumerate(spec.clusters)}
    L.core_only(points.drop("truth"), spec.attrs)  # compile
    for name in ("core_only", "full_naive", "full_ball", "block_core_only", "block_ball"):
        began = time.perf_counter()
        made = L.METHODS[name](points.drop("truth"), spec.attrs)
        table = Q.contingency(made.members, truth)
        seconds[name] = round(time.perf_counter() - began, 3)
        quality[name] = round(Q.e4sc(table, made.attrs_of, t_attrs), 4)
        if not name.startswith("block"):
            passes[name] = [made.ledger.passes, made.ledger.published_passes(name)]
    for name in ("hist_planted", "patterns", "support_s1", "support_s3", "support_s5", "cores_planted", "unique_cover_hist", "tighten", "join_sort_merge", "agg_hash", "win_rank", "join_asof", "st_hist_tumbling"):
        began = time.perf_counter()
        known[name](spark, sf_dir).count()
        seconds[name] = round(time.perf_counter() - began, 3)
    sizes, times = [10_000, 100_000, 1_000_000], []
    for n in sizes:
        big = written(points_of(spark.range(n), spec), "bench-points")
        began = time.perf_counter()
        L.core_only(big, spec.attrs)
        times.append(time.perf_counter() - began)
    seconds["core_only_1e6"] = round(times[-1], 3)
    wide = Spec(k=5, noise=0.1, d=50)
    big = written(points_of(spark.range(200_000), wide), "bench-wide")
    began = time.perf_counter()
    L.core_only(big, wide.attrs)
    seconds["core_only_50_attributes"] = round(time.perf_counter() - began, 3)
    print(json.dumps({
        "metric": "total_seconds", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "sf": Path(sf_dir).name.removeprefix("sf"),
        "points_per_second": round(1_000_000 / times[-1]), "e4sc": quality, "passes_ours_published": passes,
        "block_over_core_only": round(seconds["block_ball"] / seconds["core_only"], 3), "ball_overhead": round(seconds["full_ball"] / seconds["full_naive"] - 1, 3),
        "scaling_exponent": round(scaling_exponent(sizes, times), 3), "drift": experiments.stats.poisson_drift(1e6)[0],
    }), flush=True)


if __name__ == "__main__":
    main()
