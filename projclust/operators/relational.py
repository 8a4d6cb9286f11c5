"""Relational operators around the methods, each with its DuckDB twin."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from projclust.registry import query
from projclust.session import load, ship_package
from projclust.sources.planted import Spec, planted_sql


def _q(name: str, sql: str | None = None):
    return query(name, sql)


def t(spark: SparkSession, sf_dir: str, *names: str):
    out = tuple(load(spark, sf_dir, n) for n in names)
    return out if len(out) > 1 else out[0]


def r2(c, name: str):
    return F.round(c, 2).alias(name)


# -- scans and filters --------------------------------------------------------------------
@_q("scan_prune", "SELECT l_orderkey, l_quantity FROM lineitem WHERE l_quantity > 45 AND l_discount < 0.02")
def scan_prune(spark, d):
    return t(spark, d, "lineitem").where("l_quantity > 45 and l_discount < 0.02").select("l_orderkey", "l_quantity")


@_q("project_normalise", "SELECT o_orderkey AS id, round((o_totalprice - (SELECT min(o_totalprice) FROM orders)) / (SELECT max(o_totalprice) - min(o_totalprice) FROM orders), 9) AS x FROM orders")
def project_normalise(spark, d):
    from projclust.operators.points import normalise

    return normalise(t(spark, d, "orders"), ["o_totalprice"], "o_orderkey").select("id", F.round("o_totalprice", 9).alias("x"))


@_q("filter_box", "SELECT o_orderkey, o_custkey FROM orders WHERE o_totalprice BETWEEN 50000 AND 120000 AND o_custkey BETWEEN 100 AND 400 AND o_orderdate >= TIMESTAMP '1995-01-01'")
def filter_box(spark, d):
    return t(spark, d, "orders").where("o_totalprice between 50000 and 120000 and o_custkey between 100 and 400 and o_orderdate >= timestamp '1995-01-01'").select("o_orderkey", "o_custkey")


@_q("filter_in_null", "SELECT p_partkey, CASE WHEN p_size < 10 THEN 's' WHEN p_size < 30 THEN 'm' ELSE 'l' END AS size_class FROM part WHERE p_size IN (1, 5, 10, 20, 40) AND p_brand IS NOT NULL AND (p_brand LIKE 'Brand%' OR regexp_matches(p_type, 'A.*'))")
def filter_in_null(spark, d):
    p = t(spark, d, "part").where(F.col("p_size").isin(1, 5, 10, 20, 40) & F.col("p_brand").isNotNull() & (F.col("p_brand").like("Brand%") | F.col("p_type").rlike("A.*")))
    return p.select("p_partkey", F.when(F.col("p_size") < 10, "s").when(F.col("p_size") < 30, "m").otherwise("l").alias("size_class"))


# -- joins --------------------------------------------------------------------------------
@_q("join_hash_inner", "SELECT c_mktsegment, count(*) AS n FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 1")
def join_hash_inner(spark, d):
    o, c = t(spark, d, "orders", "customer")
    return o.join(c.hint("shuffle_hash"), o.o_custkey == c.c_custkey).groupBy("c_mktsegment").agg(F.count("*").alias("n"))


@_q("join_left", "SELECT c_custkey, count(o_orderkey) AS n FROM customer LEFT JOIN orders ON o_custkey = c_custkey GROUP BY 1")
def join_left(spark, d):
    o, c = t(spark, d, "orders", "customer")
    return c.join(o, o.o_custkey == c.c_custkey, "left").groupBy("c_custkey").agg(F.count("o_orderkey").alias("n"))


@_q("join_full", "SELECT count(*) AS n, count(p_partkey) AS parts, count(l_partkey) AS lines FROM part FULL JOIN (SELECT * FROM lineitem WHERE l_quantity > 30) ON p_partkey = l_partkey")
def join_full(spark, d):
    p, li = t(spark, d, "part", "lineitem")
    return p.join(li.where("l_quantity > 30"), p.p_partkey == li.l_partkey, "full").agg(F.count("*").alias("n"), F.count("p_partkey").alias("parts"), F.count("l_partkey").alias("lines"))


@_q("join_sort_merge", "SELECT o_orderpriority, count(*) AS n, CAST(sum(l_linenumber) AS BIGINT) AS s FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1")
def join_sort_merge(spark, d):
    li, o = t(spark, d, "lineitem", "orders")
    return li.join(o.hint("merge"), li.l_orderkey == o.o_orderkey).groupBy("o_orderpriority").agg(F.count("*").alias("n"), F.sum("l_linenumber").alias("s"))


@_q("join_broadcast", "SELECT r_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY 1")
def join_broadcast(spark, d):
    c, n, r = t(spark, d, "customer", "nation", "region")  # nation and region have fixed sizes
    return c.join(F.broadcast(n), c.c_nationkey == n.n_nationkey).join(F.broadcast(r), n.n_regionkey == r.r_regionkey).groupBy("r_name").agg(F.count("*").alias("n"))


@_q("join_semi", "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 200000)")
def join_semi(spark, d):
    c, o = t(spark, d, "customer", "orders")
    return c.join(o.where("o_totalprice > 200000"), c.c_custkey == o.o_custkey, "left_semi").select("c_custkey")


@_q("join_anti", "SELECT doc_id FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels)")
def join_anti(spark, d):
    return t(spark, d, "documents").join(t(spark, d, "labels"), "doc_id", "left_anti").select("doc_id")


_BANDS = [(0, 0.0, 20.0), (1, 15.0, 60.0), (2, 60.0, 200.0), (3, 180.0, 600.0)]
_BANDS_SQL = "b(band, lo, hi) AS (VALUES " + ", ".join(map(str, _BANDS)) + ")"


@_q("join_range", f"WITH {_BANDS_SQL} SELECT band, count(*) AS n FROM events JOIN b ON value >= lo AND value < hi GROUP BY band")
def join_range(spark, d):
    """Points by intervals: both sides are cut to cells of ten, joined on the cell."""
    b = spark.createDataFrame(_BANDS, "band int, lo double, hi double").withColumn("cell", F.explode(F.sequence(F.floor(F.col("lo") / 10), F.floor(F.col("hi") / 10))))
    e = t(spark, d, "events").withColumn("cell", F.floor(F.col("value") / 10))
    return e.join(b, "cell").where("value >= lo and value < hi").groupBy("band").agg(F.count("*").alias("n"))


_OVERLAP_SQL = "b AS (SELECT CAST(floor(value / 20) AS INTEGER) AS band, min(value) - 5 AS lo, max(value) + 5 AS hi FROM events WHERE value IS NOT NULL GROUP BY 1)"


@_q("join_theta_nl", f"WITH {_OVERLAP_SQL} SELECT a.band AS a, c.band AS b FROM b a JOIN b c ON a.band <> c.band AND a.lo < c.hi AND c.lo < a.hi")
def join_theta_nl(spark, d):
    """Pairs of overlapping intervals: bands of the events' values, widened by 5."""
    b = t(spark, d, "events").where("value is not null").groupBy(F.floor(F.col("value") / 20).cast("int").alias("band")).agg((F.min("value") - 5).alias("lo"), (F.max("value") + 5).alias("hi"))
    x, y = b.alias("x"), F.broadcast(b.alias("y"))  # a row for each band
    return x.join(y, F.expr("x.band <> y.band and x.lo < y.hi and y.lo < x.hi")).select(F.col("x.band").alias("a"), F.col("y.band").alias("b"))


@_q("join_self_apriori", "WITH l AS (SELECT DISTINCT l_orderkey AS o, l_suppkey % 7 AS i FROM lineitem) SELECT a.i AS a, b.i AS b, count(*) AS n FROM l a JOIN l b ON a.o = b.o AND a.i < b.i GROUP BY 1, 2")
def join_self_apriori(spark, d):
    li = t(spark, d, "lineitem").select(F.col("l_orderkey").alias("o"), (F.col("l_suppkey") % 7).alias("i")).distinct()
    a, b = li.alias("a"), li.alias("b")
    return a.join(b, F.col("a.o") == F.col("b.o")).where("a.i < b.i").groupBy(F.col("a.i").alias("a"), F.col("b.i").alias("b")).agg(F.count("*").alias("n"))


@_q("join_interval", "SELECT count(*) AS n FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")
def join_interval(spark, d):
    e = t(spark, d, "events").select("user_id", "ts")
    a, b = e.alias("a"), e.alias("b")
    return a.join(b, F.expr("a.user_id = b.user_id and b.ts > a.ts and b.ts <= a.ts + interval 1 hour")).agg(F.count("*").alias("n"))


@_q("join_asof", "SELECT p.event_id, v.event_id AS view_id FROM (SELECT * FROM events WHERE event_id % 3 = 0) p ASOF LEFT JOIN (SELECT * FROM events WHERE event_id % 3 = 1) v ON p.user_id = v.user_id AND p.ts > v.ts".replace("p.ts > v.ts", "p.ts >= v.ts"))
def join_asof(spark, d):
    """The last row of the right side at or before each left row: one union, one window."""
    e = t(spark, d, "events")
    right = e.where("event_id % 3 = 1").select("user_id", "ts", F.lit(0).alias("side"), F.col("event_id").alias("view_id"), F.lit(None).cast("bigint").alias("event_id"))
    left = e.where("event_id % 3 = 0").select("user_id", "ts", F.lit(1).alias("side"), F.lit(None).cast("bigint").alias("view_id"), "event_id")
    w = Window.partitionBy("user_id").orderBy("ts", "side", "view_id").rowsBetween(Window.unboundedPreceding, 0)
    return left.unionByName(right).withColumn("view_id", F.last("view_id", ignorenulls=True).over(w)).where("side = 1").select("event_id", "view_id")


@_q("join_cross", "SELECT r_name, count(*) AS n FROM region CROSS JOIN nation GROUP BY 1")
def join_cross(spark, d):
    r, n = t(spark, d, "region", "nation")  # both of fixed size
    return r.crossJoin(n).groupBy("r_name").agg(F.count("*").alias("n"))


# -- aggregates ---------------------------------------------------------------------------
@_q("agg_hash", "SELECT l_returnflag, l_linestatus, count(*) AS n, round(sum(l_quantity), 2) AS qty, round(avg(l_extendedprice), 2) AS price FROM lineitem GROUP BY 1, 2")
def agg_hash(spark, d):
    return t(spark, d, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), r2(F.sum("l_quantity"), "qty"), r2(F.avg("l_extendedprice"), "price"))


@_q("agg_sort", "SELECT l_returnflag, string_agg(DISTINCT CAST(l_linenumber AS VARCHAR), ',' ORDER BY CAST(l_linenumber AS VARCHAR)) AS lines FROM lineitem GROUP BY 1")
def agg_sort(spark, d):
    return t(spark, d, "lineitem").groupBy("l_returnflag").agg(F.array_join(F.sort_array(F.collect_set(F.col("l_linenumber").cast("string"))), ",").alias("lines"))


@_q("agg_distinct", "SELECT o_orderstatus, count(DISTINCT o_custkey) AS customers, count(DISTINCT o_orderpriority) AS priorities FROM orders GROUP BY 1")
def agg_distinct(spark, d):
    return t(spark, d, "orders").groupBy("o_orderstatus").agg(F.countDistinct("o_custkey").alias("customers"), F.countDistinct("o_orderpriority").alias("priorities"))


@_q("agg_approx_distinct")
def agg_approx_distinct(spark, d):
    return t(spark, d, "orders").agg(F.approx_count_distinct("o_custkey", 0.01).alias("approx"), F.hll_sketch_estimate(F.hll_sketch_agg("o_custkey")).alias("sketch"), F.countDistinct("o_custkey").alias("exact"))


@_q("agg_moments", "SELECT label, count(*) AS n, round(avg(x), 6) AS mean, round(var_samp(x), 6) AS var, round(covar_samp(x, y), 6) AS cov, round(corr(x, y), 6) AS corr FROM (SELECT label, CAST(embedding[1] AS DOUBLE) AS x, CAST(embedding[2] AS DOUBLE) AS y FROM embeddings) GROUP BY label")
def agg_moments(spark, d):
    e = t(spark, d, "embeddings").select("label", F.col("embedding")[0].cast("double").alias("x"), F.col("embedding")[1].cast("double").alias("y"))
    return e.groupBy("label").agg(F.count("*").alias("n"), F.round(F.avg("x"), 6).alias("mean"), F.round(F.var_samp("x"), 6).alias("var"), F.round(F.covar_samp("x", "y"), 6).alias("cov"), F.round(F.corr("x", "y"), 6).alias("corr"))


@_q("agg_percentile", "SELECT l_returnflag, round(quantile_cont(l_quantity, 0.5), 6) AS median, round(quantile_cont(l_extendedprice, 0.75) - quantile_cont(l_extendedprice, 0.25), 6) AS iqr FROM lineitem GROUP BY 1")
def agg_percentile(spark, d):
    return t(spark, d, "lineitem").groupBy("l_returnflag").agg(F.round(F.percentile("l_quantity", 0.5), 6).alias("median"), F.round(F.percentile("l_extendedprice", 0.75) - F.percentile("l_extendedprice", 0.25), 6).alias("iqr"))


@_q("agg_grouping_sets", "SELECT coalesce(l_returnflag, '*') AS flag, coalesce(l_linestatus, '*') AS status, count(*) AS n FROM lineitem GROUP BY GROUPING SETS ((l_returnflag, l_linestatus), (l_returnflag), ())")
def agg_grouping_sets(spark, d):
    return spark.sql("select coalesce(l_returnflag, '*') as flag, coalesce(l_linestatus, '*') as status, count(*) as n from {li} group by grouping sets ((l_returnflag, l_linestatus), (l_returnflag), ())", li=t(spark, d, "lineitem"))


@_q("agg_cube", "SELECT coalesce(l_returnflag, '*') AS flag, coalesce(l_linestatus, '*') AS status, count(*) AS n FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")
def agg_cube(spark, d):
    return t(spark, d, "lineitem").cube("l_returnflag", "l_linestatus").agg(F.count("*").alias("n")).select(F.coalesce("l_returnflag", F.lit("*")).alias("flag"), F.coalesce("l_linestatus", F.lit("*")).alias("status"), "n")


@_q("agg_rollup", "SELECT coalesce(l_returnflag, '*') AS flag, coalesce(l_linestatus, '*') AS status, count(*) AS n FROM lineitem GROUP BY ROLLUP (l_returnflag, l_linestatus)")
def agg_rollup(spark, d):
    return t(spark, d, "lineitem").rollup("l_returnflag", "l_linestatus").agg(F.count("*").alias("n")).select(F.coalesce("l_returnflag", F.lit("*")).alias("flag"), F.coalesce("l_linestatus", F.lit("*")).alias("status"), "n")


@_q("agg_pivot", "SELECT l_linenumber, count(*) FILTER (l_returnflag = 'A') AS a, count(*) FILTER (l_returnflag = 'N') AS n, count(*) FILTER (l_returnflag = 'R') AS r FROM lineitem GROUP BY 1")
def agg_pivot(spark, d):
    p = t(spark, d, "lineitem").groupBy("l_linenumber").pivot("l_returnflag", ["A", "N", "R"]).count().fillna(0)
    return p.select("l_linenumber", F.col("A").alias("a"), F.col("N").alias("n"), F.col("R").alias("r"))


@_q("agg_filter", "SELECT event_type, count(*) FILTER (value > 100) AS high, count(*) FILTER (value <= 10) AS low FROM events GROUP BY 1")
def agg_filter(spark, d):
    return t(spark, d, "events").groupBy("event_type").agg(F.count_if(F.col("value") > 100).alias("high"), F.count_if(F.col("value") <= 10).alias("low"))


@_q("agg_bitmap", "SELECT user_id, bit_or(1 << (event_id % 20)::INT)::BIGINT AS seen, bit_count(bit_or((1 << (event_id % 20)::INT)::BIGINT))::INT AS bits FROM events GROUP BY 1")
def agg_bitmap(spark, d):
    e = t(spark, d, "events").withColumn("bit", F.expr("shiftleft(1L, cast(event_id % 20 as int))"))
    return e.groupBy("user_id").agg(F.bit_or("bit").alias("seen")).select("user_id", "seen", F.bit_count("seen").cast("int").alias("bits"))


@_q("agg_collect", "SELECT c_nationkey, string_agg(DISTINCT c_mktsegment, ',' ORDER BY c_mktsegment) AS segments FROM customer GROUP BY 1")
def agg_collect(spark, d):
    return t(spark, d, "customer").groupBy("c_nationkey").agg(F.array_join(F.array_sort(F.collect_set("c_mktsegment")), ",").alias("segments"))


# -- windows, sorts, sets -----------------------------------------------------------------
@_q("win_rank", "SELECT c_custkey, row_number() OVER w AS rn, rank() OVER w AS rk, dense_rank() OVER w AS dr, ntile(4) OVER w AS nt, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd FROM customer WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_acctbal, c_custkey)")
def win_rank(spark, d):
    w = Window.partitionBy("c_nationkey").orderBy("c_acctbal", "c_custkey")
    return t(spark, d, "customer").select("c_custkey", F.row_number().over(w).alias("rn"), F.rank().over(w).alias("rk"), F.dense_rank().over(w).alias("dr"), F.ntile(4).over(w).alias("nt"), F.round(F.percent_rank().over(w), 6).alias("pr"), F.round(F.cume_dist().over(w), 6).alias("cd"))


@_q("win_running", "SELECT event_id, count(*) OVER w AS upto, sum(event_id) OVER w AS s FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW)".replace("sum(event_id) OVER w", "CAST(sum(event_id) OVER w AS BIGINT)"))
def win_running(spark, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, 0)
    return t(spark, d, "events").select("event_id", F.count("*").over(w).alias("upto"), F.sum("event_id").over(w).alias("s"))


@_q("win_range", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) RANGE BETWEEN 3600000000 PRECEDING AND CURRENT ROW) AS n FROM events")
def win_range(spark, d):
    w = Window.partitionBy("user_id").orderBy("us").rangeBetween(-3_600_000_000, 0)
    return t(spark, d, "events").withColumn("us", F.unix_micros(F.col("ts").cast("timestamp"))).select("event_id", F.count("*").over(w).alias("n"))


@_q("win_lag_lead_islands", "SELECT user_id, count(*) AS islands FROM (SELECT user_id, CASE WHEN day - lag(day) OVER (PARTITION BY user_id ORDER BY day) <= 1 THEN 0 ELSE 1 END AS starts FROM (SELECT DISTINCT user_id, CAST(epoch(ts) / 86400 AS BIGINT) AS day FROM events)) WHERE starts = 1 GROUP BY 1".replace("CAST(epoch(ts) / 86400 AS BIGINT)", "CAST(floor(epoch(ts) / 86400) AS BIGINT)"))
def win_lag_lead_islands(spark, d):
    days = t(spark, d, "events").select("user_id", F.floor(F.unix_micros(F.col("ts").cast("timestamp")) / 86_400_000_000).alias("day")).distinct()
    gap = F.col("day") - F.lag("day").over(Window.partitionBy("user_id").orderBy("day"))
    return days.withColumn("gap", gap).where("gap is null or gap > 1").groupBy("user_id").agg(F.count("*").alias("islands"))


@_q("sort_limit", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 25")
def sort_limit(spark, d):
    return t(spark, d, "orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(25)


@_q("topk_global", "SELECT p_partkey FROM part ORDER BY p_retailprice DESC, p_partkey LIMIT 10")
def topk_global(spark, d):
    return t(spark, d, "part").orderBy(F.desc("p_retailprice"), "p_partkey").limit(10).select("p_partkey")


@_q("topk_group", "SELECT o_orderstatus, o_orderkey FROM (SELECT *, row_number() OVER (PARTITION BY o_orderstatus ORDER BY o_totalprice DESC, o_orderkey) AS pos FROM orders) WHERE pos <= 5")
def topk_group(spark, d):
    w = Window.partitionBy("o_orderstatus").orderBy(F.desc("o_totalprice"), "o_orderkey")
    return t(spark, d, "orders").withColumn("pos", F.row_number().over(w)).where("pos <= 5").select("o_orderstatus", "o_orderkey")


@_q("set_union", "SELECT c_nationkey AS k FROM customer UNION SELECT s_nationkey FROM supplier")
def set_union(spark, d):
    c, s = t(spark, d, "customer", "supplier")
    return c.select(F.col("c_nationkey").alias("k")).union(s.select("s_nationkey")).distinct()


@_q("set_intersect", "SELECT o_custkey AS k FROM orders INTERSECT SELECT c_custkey FROM customer")
def set_intersect(spark, d):
    o, c = t(spark, d, "orders", "customer")
    return o.select(F.col("o_custkey").alias("k")).intersect(c.select("c_custkey"))


@_q("set_except", "SELECT c_custkey AS k FROM customer EXCEPT SELECT o_custkey FROM orders")
def set_except(spark, d):
    o, c = t(spark, d, "orders", "customer")
    return c.select(F.col("c_custkey").alias("k")).subtract(o.select("o_custkey"))


@_q("set_all", "SELECT k, count(*) AS n FROM ((SELECT l_suppkey AS k FROM lineitem EXCEPT ALL SELECT l_suppkey FROM lineitem WHERE l_quantity > 25) INTERSECT ALL SELECT l_suppkey FROM lineitem) GROUP BY k")
def set_all(spark, d):
    li = t(spark, d, "lineitem")
    k = li.select(F.col("l_suppkey").alias("k"))
    return k.exceptAll(li.where("l_quantity > 25").select("l_suppkey")).intersectAll(k).groupBy("k").agg(F.count("*").alias("n"))


# -- functions ----------------------------------------------------------------------------
@_q("fn_string", "SELECT doc_id, length(text) AS n, len(string_split(text, ' ')) AS parts, substr(md5(text), 1, 8) AS h, lower(substr(text, 1, 3)) AS head, len(regexp_extract_all(text, '[0-9]')) AS digits, levenshtein(lang, 'den') AS dist FROM documents WHERE text IS NOT NULL")
def fn_string(spark, d):
    c = F.col("text")
    return t(spark, d, "documents").where("text is not null").select("doc_id", F.length(c).alias("n"), F.size(F.split(c, " ")).alias("parts"), F.substring(F.md5(c), 1, 8).alias("h"), F.lower(F.substring(c, 1, 3)).alias("head"), F.regexp_count(c, F.lit("[0-9]")).alias("digits"), F.levenshtein("lang", F.lit("den")).alias("dist"))


@_q("fn_date", "SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, CAST(strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS VARCHAR) AS first, datediff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE)) AS days FROM orders")
def fn_date(spark, d):
    c = F.col("o_orderdate")
    return t(spark, d, "orders").select("o_orderkey", F.year(c).alias("y"), F.month(c).alias("m"), F.date_format(F.date_trunc("month", c), "yyyy-MM-dd").alias("first"), F.datediff(c.cast("date"), F.lit("1992-01-01").cast("date")).alias("days"))


@_q("fn_math", "SELECT p_partkey, CAST(ceil(p_retailprice / 7) AS BIGINT) AS c, CAST(floor(sqrt(p_retailprice)) AS BIGINT) AS f, round(log2(p_retailprice), 6) AS l, greatest(p_size, 10) AS g, round(power(p_size, 0.5), 6) AS p FROM part")
def fn_math(spark, d):
    x = F.col("p_retailprice")
    return t(spark, d, "part").select("p_partkey", F.ceil(x / 7).alias("c"), F.floor(F.sqrt(x)).alias("f"), F.round(F.log2(x), 6).alias("l"), F.greatest("p_size", F.lit(10)).alias("g"), F.round(F.pow("p_size", F.lit(0.5)), 6).alias("p"))


@_q("fn_array", "SELECT vec_id, len(embedding) AS n, len(list_filter(embedding, lambda x: x > 0)) AS positive, round(list_sum(list_transform(embedding, lambda x: CAST(x AS DOUBLE) * x)), 5) AS norm, round(CAST(list_max(embedding) AS DOUBLE), 6) AS top FROM embeddings")
def fn_array(spark, d):
    e = F.col("embedding")
    norm = F.aggregate(F.transform(e, lambda x: x.cast("double") * x), F.lit(0.0), lambda a, x: a + x)
    return t(spark, d, "embeddings").select("vec_id", F.size(e).alias("n"), F.size(F.filter(e, lambda x: x > 0)).alias("positive"), F.round(norm, 5).alias("norm"), F.round(F.array_max(e).cast("double"), 6).alias("top"))


@_q("fn_map", "SELECT event_id, event_type || '=' || CAST(CAST(value * 2 AS BIGINT) AS VARCHAR) AS pair FROM (SELECT event_id, event_type, floor(value) AS value FROM events)")
def fn_map(spark, d):
    m = F.transform_values(F.map_from_arrays(F.array("event_type"), F.array(F.floor("value"))), lambda k, v: v * 2)
    return t(spark, d, "events").select("event_id", F.explode(m).alias("k", "v")).select("event_id", F.concat("k", F.lit("="), F.col("v").cast("string")).alias("pair"))


@_q("fn_json", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")
def fn_json(spark, d):
    return t(spark, d, "events").select("event_id", F.from_json("props", "k bigint")["k"].alias("k"))


@_q("fn_html", "SELECT page_id, len(regexp_extract_all(html, '<p[ >]')) AS paragraphs, len(regexp_extract_all(html, '<a ')) AS links, length(regexp_extract(html, '<title>([^<]*)', 1)) AS title FROM pages")
def fn_html(spark, d):
    h = F.col("html")
    return t(spark, d, "pages").select("page_id", F.regexp_count(h, F.lit("<p[ >]")).alias("paragraphs"), F.regexp_count(h, F.lit("<a ")).alias("links"), F.length(F.regexp_extract(h, "<title>([^<]*)", 1)).alias("title"))


@_q("fn_conv", "SELECT conv_id, count(*) AS turns, count(*) FILTER (role = 'user') AS user_turns, CAST(sum(length(text)) AS BIGINT) AS chars, arg_max(role, turn) AS last_role FROM conversations GROUP BY 1")
def fn_conv(spark, d):
    return t(spark, d, "conversations").groupBy("conv_id").agg(F.count("*").alias("turns"), F.count_if(F.col("role") == "user").alias("user_turns"), F.sum(F.length("text")).alias("chars"), F.max_by("role", "turn").alias("last_role"))


# -- subqueries, recursion, samples, reshaping --------------------------------------------
@_q("sub_scalar", "SELECT o_orderkey FROM orders WHERE o_totalprice > (SELECT avg(o_totalprice) * 1.8 FROM orders)")
def sub_scalar(spark, d):
    return spark.sql("select o_orderkey from {o} where o_totalprice > (select avg(o_totalprice) * 1.8 from {o})", o=t(spark, d, "orders"))


@_q("sub_correlated", "SELECT o_orderkey FROM orders o WHERE o_totalprice = (SELECT max(o_totalprice) FROM orders i WHERE i.o_custkey = o.o_custkey)")
def sub_correlated(spark, d):
    return spark.sql("select o_orderkey from {o} o where o_totalprice = (select max(o_totalprice) from {o} i where i.o_custkey = o.o_custkey)", o=t(spark, d, "orders"))


@_q("sub_exists", "SELECT c_custkey, n FROM customer, LATERAL (SELECT count(*) AS n FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 100000) WHERE n > 0")
def sub_exists(spark, d):
    o, c = t(spark, d, "orders", "customer")
    return spark.sql("select c_custkey, n from {c} c, lateral (select count(*) as n from {o} o where o.o_custkey = c.c_custkey and o_totalprice > 100000) where n > 0", o=o, c=c)


_LEVELS = "lev(q, p, n) AS (SELECT l_linenumber, 1, count(*) FROM {li} GROUP BY l_linenumber UNION ALL SELECT q, p + 1, n * (12 - p) FROM lev WHERE p < 6) SELECT q, p, n FROM lev"


@_q("cte_recursive", "WITH RECURSIVE " + _LEVELS.format(li="lineitem"))
def cte_recursive(spark, d):
    """Level by level, from the numbers of lines at each place in an order."""
    return spark.sql("WITH RECURSIVE " + _LEVELS, li=t(spark, d, "lineitem"))


@_q("sample_hash", "SELECT o_orderkey FROM orders WHERE CAST('0x' || substr(md5(o_orderkey || ':s'), 1, 8) AS BIGINT) % 100 < 10")
def sample_hash(spark, d):
    return t(spark, d, "orders").where("cast(conv(substr(md5(concat(o_orderkey, ':s')), 1, 8), 16, 10) as bigint) % 100 < 10").select("o_orderkey")


@_q("sample_bernoulli")
def sample_bernoulli(spark, d):
    return t(spark, d, "orders").sample(0.1, seed=7).select("o_orderkey")


@_q("sample_strat")
def sample_strat(spark, d):
    return t(spark, d, "orders").sampleBy("o_orderstatus", {"F": 0.2, "O": 0.1, "P": 0.5}, seed=7).select("o_orderkey", "o_orderstatus")


@_q("unpivot_long", "SELECT o_orderkey AS id, 0 AS attr, o_totalprice AS x FROM orders UNION ALL SELECT o_orderkey, 1, CAST(o_custkey AS DOUBLE) FROM orders")
def unpivot_long(spark, d):
    from projclust.operators.points import to_long

    df = t(spark, d, "orders").select(F.col("o_orderkey").alias("id"), F.col("o_totalprice").alias("a0"), F.col("o_custkey").cast("double").alias("a1"))
    return to_long(df, ["a0", "a1"])


# -- Python surface -----------------------------------------------------------------------
_EIGEN_SQL = """WITH e AS (SELECT l_orderkey, l_linenumber, CAST(l_quantity AS DOUBLE) AS x, CAST(l_extendedprice AS DOUBLE) AS y FROM lineitem),
m AS (SELECT avg(x) AS mx, avg(y) AS my, covar_samp(x, x) AS xx, covar_samp(y, y) AS yy, covar_samp(x, y) AS xy FROM e)
SELECT l_orderkey, l_linenumber, round((yy * (x - mx) ^ 2 - 2 * xy * (x - mx) * (y - my) + xx * (y - my) ^ 2) / (xx * yy - xy * xy), 6) AS d2 FROM e, m"""


@_q("udf_eigen", _EIGEN_SQL)
def udf_eigen(spark, d):
    """Scalar pandas function: squared Mahalanobis distance, by the eigenvectors of the
    covariance (one pass finds the moments, the second scores)."""
    import numpy as np

    df = t(spark, d, "lineitem").select("l_orderkey", "l_linenumber", F.col("l_quantity").cast("double").alias("x"), F.col("l_extendedprice").cast("double").alias("y"))
    r = df.agg(F.avg("x"), F.avg("y"), F.var_samp("x"), F.covar_samp("x", "y"), F.var_samp("y")).first()
    value, vector = np.linalg.eigh(np.array([[r[2], r[3]], [r[3], r[4]]]))
    to_axes, mean = vector / np.sqrt(value), np.array([r[0], r[1]])

    @F.pandas_udf("double")
    def distance(x: pd.Series, y: pd.Series) -> pd.Series:
        z = (np.stack([x.to_numpy(), y.to_numpy()], 1) - mean) @ to_axes
        return pd.Series((z**2).sum(axis=1))

    return df.select("l_orderkey", "l_linenumber", F.round(distance("x", "y"), 6).alias("d2"))


@_q("udaf_moments", "SELECT event_type, round(var_samp(value), 4) AS var FROM events GROUP BY 1")
def udaf_moments(spark, d):
    @F.pandas_udf("double")
    def variance(x: pd.Series) -> float:
        return float(x.var())

    return t(spark, d, "events").groupBy("event_type").agg(F.round(variance("value"), 4).alias("var"))


@_q("udtf_signatures", f"WITH {_BANDS_SQL} SELECT event_id, band FROM events JOIN b ON value >= lo AND value < hi")
def udtf_signatures(spark, d):
    """Table function: a point gives a row for each interval that holds it."""
    from pyspark.sql.functions import udtf

    bands = list(_BANDS)

    @udtf(returnType="band int")
    class Covering:
        def eval(self, value: float):
            for band, lo, hi in bands:
                if value is not None and lo <= value < hi:
                    yield (band,)

    spark.udtf.register("covering", Covering)
    return spark.sql("select event_id, band from {e} e, lateral covering(e.value)", e=t(spark, d, "events"))


_FOUND_SQL = """WITH f AS (SELECT event_id AS id, CASE WHEN value < 20 THEN 0 WHEN value < 80 THEN 1 ELSE 2 END AS cluster FROM events), tr AS (SELECT event_id AS id, event_type AS truth FROM events WHERE event_id % 5 > 0)
SELECT f.cluster, tr.truth, count(*) AS n FROM f JOIN tr USING (id) GROUP BY ALL"""


@_q("cogroup_found_truth", _FOUND_SQL)
def cogroup_found_truth(spark, d):
    """Found clusters and truth cogrouped by hash of the point: each group gives its part of
    the contingency table, which a sum then completes."""
    ship_package(spark)
    events = t(spark, d, "events")
    slot = F.pmod(F.xxhash64("id"), F.lit(int(spark.conf.get("spark.sql.shuffle.partitions")))).alias("slot")
    found = events.select(F.col("event_id").alias("id"), F.when(F.col("value") < 20, 0).when(F.col("value") < 80, 1).otherwise(2).alias("cluster")).select(slot, "*")
    truth = events.where("event_id % 5 > 0").select(F.col("event_id").alias("id"), F.col("event_type").alias("truth")).select(slot, "*")

    def both(a: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
        met = a.merge(b, on="id")
        return met.groupby(["cluster", "truth"], as_index=False).size()[["cluster", "truth", "size"]].rename(columns={"size": "n"})

    parts = found.groupBy("slot").cogroup(truth.groupBy("slot")).applyInPandas(both, "cluster int, truth string, n bigint")
    return parts.groupBy("cluster", "truth").agg(F.sum("n").alias("n"))


# -- sources and sinks --------------------------------------------------------------------
@_q("io_round_trip", "SELECT fmt, n, CAST(s AS BIGINT) AS s FROM (VALUES ('csv'), ('json'), ('orc'), ('parquet')) f(fmt), (SELECT count(*) AS n, sum(n_nationkey) AS s FROM nation)")
def io_round_trip(spark, d):
    from projclust.sources.sinks import read_back, write_result

    n = t(spark, d, "nation")
    out: DataFrame | None = None
    for fmt in ("csv", "json", "orc", "parquet"):
        back = read_back(spark, write_result(n, fmt=fmt), fmt, n.schema)
        one = back.agg(F.count("*").alias("n"), F.sum("n_nationkey").alias("s")).select(F.lit(fmt).alias("fmt"), "n", "s")
        out = one if out is None else out.unionByName(one)
    return out


@_q("bucketed_join", "SELECT c_mktsegment, count(*) AS n FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 1")
def bucketed_join(spark, d):
    from projclust.sources.sinks import write_bucketed

    o, c = t(spark, d, "orders", "customer")
    left, right = spark.table(write_bucketed(o, "o_custkey", 8)), spark.table(write_bucketed(c, "c_custkey", 8))
    return left.join(right, left.o_custkey == right.c_custkey).groupBy("c_mktsegment").agg(F.count("*").alias("n"))


@_q("source_planted", "WITH " + planted_sql(Spec(k=3, table="events")) + " SELECT * FROM points")
def source_planted(spark, d):
    """The source's points of all keys of events."""
    from projclust.sources.datasource import PlantedSource

    ship_package(spark)
    spark.dataSource.register(PlantedSource)
    keys = t(spark, d, "events").select(F.col("event_id").alias("id"))
    most = keys.agg(F.max("id")).first()[0]
    points = spark.read.format("planted_points").option("rows", 0 if most is None else most + 1).option("clusters", 3).load()
    return points.join(keys, "id")
