"""Streaming forms: scoring, windowed histograms, late rows, joins, drift, refitting.

All statistics of the method but the mixture are sums, so they are kept up incrementally.
Each query reads ``events`` as a stream of files, runs to the end of what is there
(``availableNow``) and returns what the sink holds.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from projclust.functions.stats import chi2_quantile
from projclust.registry import query
from projclust.session import load, new_shared_path, ship_package

SCHEMA = "event_id bigint, ts timestamp, user_id bigint, event_type string, value double, props string"
BOXES = [(0, 0.0, 20.0), (1, 20.0, 80.0), (2, 80.0, 1e9)]


def event_files(spark: SparkSession, sf_dir: str, parts: int = 4) -> str:
    """``events`` in time order as a folder of files, the stand-in for arriving data."""
    path = new_shared_path(spark, "event-stream")
    df = load(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    cuts = df.agg(F.percentile_approx(F.unix_micros("ts"), [i / parts for i in range(1, parts)], 10_000)).first()[0] or []
    lo = None
    for hi in [*cuts, None]:  # one write after the other: the stream reads files by their age
        us = F.unix_micros("ts")
        part = df.where((us > lo if lo is not None else F.lit(True)) & (us <= hi if hi is not None else F.lit(True)))
        part.coalesce(1).write.mode("append").parquet(path)
        lo = hi
    return path


def event_stream(spark: SparkSession, path: str) -> DataFrame:
    return spark.readStream.schema(SCHEMA).option("maxFilesPerTrigger", 1).parquet(path)


def drained(df: DataFrame, mode: str = "append", each: Callable[[DataFrame, int], None] | None = None) -> DataFrame | None:
    """Runs a stream to the end. ``append`` goes to Parquet; other modes keep the last
    state of each batch through ``foreachBatch``."""
    spark = df.sparkSession
    out, checkpoint = new_shared_path(spark, "stream-out"), new_shared_path(spark, "stream-checkpoint")
    writer = df.writeStream.option("checkpointLocation", checkpoint).trigger(availableNow=True)
    if each is not None:
        writer.outputMode(mode).foreachBatch(each).start().awaitTermination()
        return None
    if mode == "append":
        writer.outputMode("append").format("parquet").option("path", out).start().awaitTermination()
        return spark.read.schema(df.schema).parquet(out)
    last: list[str] = []

    def keep(batch: DataFrame, number: int) -> None:
        path = f"{out}/batch-{number}"
        batch.write.mode("overwrite").parquet(path)
        last.append(path)

    writer.outputMode(mode).foreachBatch(keep).start().awaitTermination()
    schema = df.schema
    return spark.read.schema(schema).parquet(last[-1]) if last else spark.createDataFrame([], schema)


def bin20(c: str = "value") -> F.Column:
    return F.greatest(F.lit(1), F.ceil(F.col(c) / 20)).cast("int").alias("bin")


@query("st_assign", "SELECT event_id, CASE WHEN value < 20 THEN 0 WHEN value < 80 THEN 1 ELSE 2 END AS cluster FROM events")
def st_assign(spark, d):
    """Stateless scoring of arriving points against the boxes."""
    cluster = F.lit(-1)
    for k, lo, hi in BOXES:
        cluster = F.when((F.col("value") >= lo) & (F.col("value") < hi), k).otherwise(cluster)
    return drained(event_stream(spark, event_files(spark, d)).select("event_id", cluster.alias("cluster")))


@query("st_hist_tumbling", "SELECT CAST(floor(epoch(ts) / 86400) AS BIGINT) AS day, CAST(greatest(1, ceil(value / 20)) AS INTEGER) AS bin, count(*) AS n FROM events GROUP BY 1, 2")
def st_hist_tumbling(spark, d):
    s = event_stream(spark, event_files(spark, d))
    g = s.groupBy(F.window("ts", "1 day").alias("w"), bin20()).agg(F.count("*").alias("n"))
    out = drained(g, "complete")
    return out.select(F.floor(F.unix_micros("w.start") / 86_400_000_000).alias("day"), "bin", "n")


_DAY = 86_400_000_000
_TOP = "(SELECT max(epoch_us(ts)) FROM events)"


@query("st_hist_sliding", f"""SELECT start_us, CAST(greatest(1, ceil(value / 20)) AS INTEGER) AS bin, count(*) AS n
FROM (SELECT value, unnest([epoch_us(ts) // {_DAY} * {_DAY}, (epoch_us(ts) // {_DAY} - 1) * {_DAY}]) AS start_us FROM events)
WHERE start_us + 2 * {_DAY} <= {_TOP} // 1000 * 1000 - 2 * {_DAY} GROUP BY 1, 2""")
def st_hist_sliding(spark, d):
    s = event_stream(spark, event_files(spark, d)).withWatermark("ts", "2 days")
    out = drained(s.groupBy(F.window("ts", "2 days", "1 day").alias("w"), bin20()).agg(F.count("*").alias("n")))
    return out.select(F.unix_micros("w.start").alias("start_us"), "bin", "n")


@query("st_hist_session", f"""WITH e AS (SELECT user_id, epoch_us(ts) AS t FROM events),
g AS (SELECT *, CASE WHEN t - lag(t) OVER w < {_DAY // 4} THEN 0 ELSE 1 END AS fresh FROM e WINDOW w AS (PARTITION BY user_id ORDER BY t)),
s AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY t ROWS UNBOUNDED PRECEDING) AS session FROM g)
SELECT user_id, min(t) AS start_us, count(*) AS n FROM s GROUP BY user_id, session HAVING max(t) + {_DAY // 4} <= {_TOP} // 1000 * 1000 - {_DAY // 24}""")
def st_hist_session(spark, d):
    s = event_stream(spark, event_files(spark, d)).withWatermark("ts", "1 hour")
    out = drained(s.groupBy(F.session_window("ts", "6 hours").alias("w"), "user_id").agg(F.count("*").alias("n")))
    return out.select("user_id", F.unix_micros("w.start").alias("start_us"), "n")


@query("st_hist_global", "SELECT CAST(greatest(1, ceil(value / 20)) AS INTEGER) AS bin, count(*) AS n FROM events GROUP BY 1")
def st_hist_global(spark, d):
    return drained(event_stream(spark, event_files(spark, d)).groupBy(bin20()).agg(F.count("*").alias("n")), "complete")


@query("st_late", f"""SELECT (SELECT count(*) FROM events) AS n, count(*) AS late FROM events
WHERE event_id % 10 = 0 AND epoch_us(ts) - 30 * {_DAY} < {_TOP} // 1000 * 1000 - {_DAY}""")
def st_late(spark, d):
    """Rows that arrive after the watermark has passed their window: how many rows the
    stream read, and how many its watermark dropped. On-time rows come first, then the
    last event again (rows are held against the watermark of the batch before), so every
    tenth event, moved back 30 days, meets the watermark of the last event."""
    path = new_shared_path(spark, "late-stream")
    df = load(spark, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    last = df.orderBy(F.desc("ts")).limit(1)
    df.where("event_id % 10 <> 0").union(last).coalesce(1).write.parquet(path)
    last.coalesce(1).write.mode("append").parquet(path)
    df.where("event_id % 10 = 0").withColumn("ts", F.col("ts") - F.expr("interval 30 days")).coalesce(1).write.mode("append").parquet(path)
    stream = event_stream(spark, path).withWatermark("ts", "1 day")
    grouped = stream.groupBy(F.window("ts", "1 millisecond")).agg(F.count("*").alias("n"))
    run = grouped.writeStream.option("checkpointLocation", new_shared_path(spark, "late-checkpoint")).trigger(availableNow=True).outputMode("append").foreachBatch(lambda batch, number: batch.count()).start()
    run.awaitTermination()
    seen = [p for p in run.recentProgress]
    late = sum(o["numRowsDroppedByWatermark"] for p in seen for o in p["stateOperators"])
    return spark.createDataFrame([(sum(p["numInputRows"] for p in seen) - 2, late)], "n bigint, late bigint")


@query("st_dedupe", "SELECT DISTINCT event_id FROM events")
def st_dedupe(spark, d):
    """Events that arrive twice are kept once."""
    path = new_shared_path(spark, "twice")
    df = load(spark, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    df.union(df.where("event_id % 5 = 0")).repartition(3).write.parquet(path)
    s = event_stream(spark, path).withWatermark("ts", "400 days")
    return drained(s.dropDuplicatesWithinWatermark(["event_id"]).select("event_id"))


@query("st_join_static", "SELECT event_id, c_mktsegment FROM events JOIN customer ON user_id = c_custkey")
def st_join_static(spark, d):
    s = event_stream(spark, event_files(spark, d))
    return drained(s.join(load(spark, d, "customer"), F.col("user_id") == F.col("c_custkey")).select("event_id", "c_mktsegment"))


@query("st_join", "SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_id % 2 = 0 AND b.event_id % 2 = 1 AND b.ts BETWEEN a.ts AND a.ts + INTERVAL 2 HOUR")
def st_join(spark, d):
    """Stream with stream within a bound of time."""
    path = event_files(spark, d)
    a = event_stream(spark, path).where("event_id % 2 = 0").withWatermark("ts", "1 day").select(F.col("event_id").alias("a"), F.col("user_id").alias("ua"), F.col("ts").alias("ta"))
    b = event_stream(spark, path).where("event_id % 2 = 1").withWatermark("ts", "1 day").select(F.col("event_id").alias("b"), F.col("user_id").alias("ub"), F.col("ts").alias("tb"))
    return drained(a.join(b, F.expr("ua = ub and tb between ta and ta + interval 2 hours")).select("a", "b"))


@query("st_drift")
def st_drift(spark, d):
    """Stateful: per event type a histogram, its chi-square against the first batch's."""
    ship_package(spark)
    bound = chi2_quantile(0.999, 9)

    def step(key: tuple, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        total = np.zeros(10)
        for pdf in batches:  # nulls take no part; values below 0 or above 200 go to the outer bins
            v = pdf["value"].to_numpy(float)
            total += np.bincount(np.clip(v[np.isfinite(v)] // 20, 0, 9).astype(int), minlength=10)
        counts = total.tolist()
        if not state.exists:
            state.update((counts,))
            yield pd.DataFrame({"event_type": [key[0]], "n": [int(sum(counts))], "stat": [0.0], "drift": [False]})
            return
        (reference,) = state.get
        total, base = sum(counts), sum(reference)
        stat = sum((c - total * max(r, 0.5) / base) ** 2 / (total * max(r, 0.5) / base) for c, r in zip(counts, reference, strict=True)) if base and total else 0.0
        yield pd.DataFrame({"event_type": [key[0]], "n": [int(total)], "stat": [stat], "drift": [stat > bound]})

    s = event_stream(spark, event_files(spark, d)).groupBy("event_type")
    return drained(s.applyInPandasWithState(step, "event_type string, n bigint, stat double, drift boolean", "counts array<double>", "append", "NoTimeout"))


@query("st_refit")
def st_refit(spark, d):
    """Each batch adds to the pattern table; cores are proved anew from its sums."""
    from projclust.functions.stats import bins_cuberoot
    from projclust.operators import cores as C
    from projclust.operators import hist as H
    from projclust.operators import support as S
    from projclust.operators.intervals import relevant_intervals
    from projclust.sources.planted import Spec, planted

    spec = Spec(k=5, noise=0.1, table="events")
    points = planted(spark, d, spec)
    n = points.count()
    m = bins_cuberoot(n)
    iv = relevant_intervals(H.collected(H.histogram(points, spec.attrs, m), spec.d, m))
    path = new_shared_path(spark, "refit")
    points.repartition(3, "id").write.parquet(path)
    total: dict[tuple, int] = {}
    rows: list[tuple[int, int, int]] = []

    def each(batch: DataFrame, number: int) -> None:
        import numpy as np

        table = S.patterns(batch, spec.attrs, iv).collect()  # distinct patterns, not points
        for r in table:
            total[tuple(r)[:-1]] = total.get(tuple(r)[:-1], 0) + r["n"]
        seen = sum(total.values())
        counter = S.PatternCounter.local(np.array(list(total)), np.array(list(total.values())))
        found = C.drop_redundant(C.maximal(C.grow(iv, counter, seen), iv, seen))
        rows.append((number, seen, len(found)))

    stream = spark.readStream.schema(points.schema).option("maxFilesPerTrigger", 1).parquet(path)
    drained(stream, each=each)
    return spark.createDataFrame(rows, "version bigint, n bigint, cores bigint")


@query("st_source")
def st_source(spark, d):
    """The planted data source as a stream, each batch joined with the keys of events."""
    from projclust.sources.datasource import PlantedSource

    ship_package(spark)
    spark.dataSource.register(PlantedSource)
    seen: list[tuple[int, int]] = []
    keys = load(spark, d, "events").select(F.col("event_id").alias("id"))
    stream = spark.readStream.format("planted_points").option("rows", 500).option("batch", 500).load()
    q = stream.writeStream.option("checkpointLocation", new_shared_path(spark, "source-checkpoint")).foreachBatch(lambda b, i: seen.append((i, b.join(keys, "id").count()))).start()
    try:
        q.processAllAvailable()
    finally:
        q.stop()
    return spark.createDataFrame(seen, "batch bigint, n bigint")
