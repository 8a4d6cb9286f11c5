"""Queries of the methods, each with the DuckDB SQL of the same result where SQL has it.

The SQL is put together from common table expressions that repeat the method's own
steps (points, histogram, marking, intervals, bit words, level-wise proofs).
"""

from __future__ import annotations

from functools import partial
from itertools import combinations

import numpy as np
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from projclust.functions import stats
from projclust.operators import cores as C
from projclust.operators import hist as H
from projclust.operators import inspect_attrs as A
from projclust.operators import intervals as I  # noqa: E741
from projclust.operators import measures as Q
from projclust.operators import mixture as M
from projclust.operators import outliers as O  # noqa: E741
from projclust.operators import points as P
from projclust.operators import support as S
from projclust.plans import pipelines as L
from projclust.registry import query
from projclust.session import load, ship_package
from projclust.sources.planted import Spec, planted, planted_sql

SPEC = Spec(k=5, noise=0.1, table="events")
WIDTHS = range(SPEC.d)
Z01 = stats.normal_upper(1e-2)
THETA = 0.35


def _m_sql(n: str) -> str:
    return f"(SELECT min(k) FROM range(1, 20001) t(k) WHERE k * k * k >= ({n}))"


def _crit_sql(most: int = 400) -> str:
    values = ", ".join(f"({k}, {stats.chi2_quantile(0.999, k)!r}::DOUBLE)" for k in range(1, most + 1))
    return f"crit(df, value) AS (VALUES {values})"


def _cells_sql(names: list[str], source: str = "points") -> str:
    return " UNION ALL ".join(f"SELECT id, {j} AS attr, greatest(1, CAST(ceil(m * {a}) AS INTEGER)) AS bin FROM {source}, mm" for j, a in enumerate(names))


def hist_ctes(points_cte: str, names: list[str]) -> str:
    """mm, cells, hist (with empty bins), over a CTE ``points``."""
    return (
        f"WITH {points_cte},\nmm AS (SELECT CAST({_m_sql('SELECT count(*) FROM points')} AS BIGINT) AS m),\n"
        f"cells AS ({_cells_sql(names)}),\nfull_hist AS (SELECT g.attr, g.bin, count(c.id) AS n FROM (SELECT a.range AS attr, b.range + 1 AS bin FROM range({len(names)}) a, mm, range(mm.m) b) g LEFT JOIN cells c ON c.attr = g.attr AND c.bin = g.bin GROUP BY 1, 2)"
    )


_MARK = """,
ranked AS (SELECT attr, bin, n, row_number() OVER (PARTITION BY attr ORDER BY n DESC, bin) AS pos,
  sum(n) OVER rest AS s1, sum(n * n) OVER rest AS s2 FROM full_hist
  WINDOW rest AS (PARTITION BY attr ORDER BY n DESC, bin ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING)),
tested AS (SELECT r.*, CASE WHEN s1 > 0 AND (m - pos + 1) * CAST(s2 AS DOUBLE) / s1 - s1 > value THEN 0 ELSE 1 END AS even
  FROM ranked r CROSS JOIN mm LEFT JOIN crit ON df = m - pos),
marked AS (SELECT attr, bin, n FROM (SELECT *, sum(even) OVER (PARTITION BY attr ORDER BY pos) AS evens FROM tested) WHERE evens = 0),
iv0 AS (SELECT attr, min(bin) AS lo_bin, max(bin) AS hi_bin, sum(n) AS n FROM (SELECT *, bin - row_number() OVER (PARTITION BY attr ORDER BY bin) AS island FROM marked) GROUP BY attr, island),
iv AS (SELECT row_number() OVER (ORDER BY attr, lo_bin) - 1 AS k, attr, lo_bin, hi_bin, (hi_bin - lo_bin + 1)::DOUBLE / m AS width FROM iv0, mm WHERE hi_bin - lo_bin + 1 < m),
tx AS (SELECT p.id, CAST(coalesce(sum(CAST(1 AS BIGINT) << CAST(k AS INTEGER)), 0) AS BIGINT) AS w0 FROM points p LEFT JOIN (SELECT c.id, k FROM cells c JOIN iv ON iv.attr = c.attr AND c.bin BETWEEN lo_bin AND hi_bin) h ON h.id = p.id GROUP BY p.id),
pat AS (SELECT w0, count(*) AS n FROM tx GROUP BY w0), nn AS (SELECT count(*) AS total FROM points)"""


def method_ctes(spec: Spec = SPEC) -> str:
    return hist_ctes(planted_sql(spec), spec.attrs).replace("WITH ", f"WITH {_crit_sql()},\n", 1) + _MARK


def _test_sql(n: str, e: str, theta: float = THETA) -> str:
    return f"({n} > {e} AND {n} - {e} > {Z01!r} * sqrt({e}) AND ({n} - {e}) / {e} >= {theta})"


def core_ctes(spec: Spec = SPEC, depth: int = 6) -> str:
    """Level-wise proofs over bit masks, maximal cores, interest and the filter."""
    out = [method_ctes(spec), "clash AS (SELECT (CAST(1 AS BIGINT) << CAST(a.k AS INTEGER)) | (CAST(1 AS BIGINT) << CAST(b.k AS INTEGER)) AS two FROM iv a JOIN iv b ON a.attr = b.attr AND a.k < b.k)"]
    out.append(f"sup1 AS (SELECT CAST(1 AS BIGINT) << CAST(k AS INTEGER) AS mask, coalesce(sum(n), 0) AS n, any_value(width) AS width FROM iv JOIN pat ON (w0 >> CAST(k AS INTEGER)) & 1 = 1 GROUP BY k), lev1 AS (SELECT mask, n FROM sup1, nn WHERE {_test_sql('n', '(total * width)')})")
    for p in range(2, depth + 1):
        q = p - 1
        out.append(f"cand{p} AS (SELECT DISTINCT a.mask | b.mask AS mask FROM lev{q} a JOIN lev{q} b ON a.mask < b.mask WHERE bit_count(a.mask | b.mask) = {p})")
        out.append(f"free{p} AS (SELECT mask FROM cand{p} c WHERE NOT EXISTS (SELECT 1 FROM clash WHERE c.mask & two = two))")
        out.append(f"part{p} AS (SELECT c.mask, c.mask - (CAST(1 AS BIGINT) << CAST(k AS INTEGER)) AS part, width FROM free{p} c JOIN iv ON (c.mask >> CAST(k AS INTEGER)) & 1 = 1)")
        out.append(f"sup{p} AS (SELECT c.mask, CAST(sum(n) AS BIGINT) AS n FROM free{p} c JOIN pat ON w0 & c.mask = c.mask GROUP BY c.mask)")
        out.append(f"lev{p} AS (SELECT s.mask, any_value(s.n) AS n FROM sup{p} s JOIN part{p} USING (mask) JOIN lev{q} l ON l.mask = part GROUP BY s.mask HAVING count(*) = {p} AND bool_and({_test_sql('s.n', '(l.n * width)')}))")
    union = " UNION ALL ".join(f"SELECT mask, n FROM lev{p}" for p in range(1, depth + 1))
    out.append(f"proven AS ({union})")
    out.append("maxi AS (SELECT mask, n FROM proven p WHERE NOT EXISTS (SELECT 1 FROM proven q WHERE q.mask <> p.mask AND q.mask & p.mask = p.mask))")
    out.append("core AS (SELECT mask, any_value(m.n) AS n, any_value(m.n) / (any_value(total) * product(width)) AS ratio, string_agg(k, ',' ORDER BY k) AS items FROM maxi m JOIN iv ON (mask >> CAST(k AS INTEGER)) & 1 = 1, nn GROUP BY mask)")
    out.append("kept AS (SELECT c.* FROM core c LEFT JOIN core b ON b.ratio > c.ratio + 1e-9 GROUP BY ALL HAVING c.mask & coalesce(bit_or(b.mask), 0) <> c.mask)")
    return ",\n".join(out)


# -- the same on Spark --------------------------------------------------------------------
class Run:
    """Steps of the method on the planted points, computed as needed."""

    def __init__(self, spark: SparkSession, sf_dir: str, spec: Spec = SPEC):
        self.spark, self.spec = spark, spec
        self.points = planted(spark, sf_dir, spec, True)
        self.attrs = spec.attrs
        self.n = self.points.count()
        self.m = stats.bins_cuberoot(self.n)

    def hist(self, engine: str = "native") -> DataFrame:
        return H.histogram(self.points, self.attrs, self.m, engine=engine)

    def intervals(self) -> list[I.Interval]:
        return I.relevant_intervals(H.collected(self.hist(), len(self.attrs), self.m))

    def proofs(self, intervals, **how) -> C.Proofs:
        return C.grow(intervals, S.PatternCounter(S.patterns(self.points, self.attrs, intervals)), self.n, **how)

    def cores(self, redundancy: bool = True):
        iv = self.intervals()
        found = C.maximal(self.proofs(iv), iv, self.n)
        return iv, (C.drop_redundant(found) if redundancy else found)

    def covered(self, iv, found) -> DataFrame:
        return C.cover(self.points, found, iv, self.attrs)

    def table(self, rows, ddl: str) -> DataFrame:
        return self.spark.createDataFrame(rows, ddl)


def items_str(items) -> str:
    return ",".join(map(str, items))


_hist_tail = "\nSELECT attr, bin, n FROM full_hist WHERE n > 0"


@query("hist_planted", hist_ctes(planted_sql(SPEC), SPEC.attrs) + _hist_tail)
def hist_planted(spark, sf_dir):
    return Run(spark, sf_dir).hist()


@query("hist_planted_arrow", hist_ctes(planted_sql(SPEC), SPEC.attrs) + _hist_tail)
def hist_planted_arrow(spark, sf_dir):
    return Run(spark, sf_dir).hist("arrow")


_LI = ["l_extendedprice", "l_quantity", "l_discount", "l_tax"]
_LI_SQL = "points AS (SELECT row_number() OVER () AS id, " + ", ".join(f"(CAST({c} AS DOUBLE) - min({c}) OVER ()) / (max({c}) OVER () - min({c}) OVER ()) AS {c}" for c in _LI) + " FROM lineitem)"


@query("hist_lineitem", hist_ctes(_LI_SQL, _LI) + _hist_tail)
def hist_lineitem(spark, sf_dir):
    df = P.normalise(load(spark, sf_dir, "lineitem"), _LI, "l_orderkey")
    return H.histogram(df, _LI, stats.bins_cuberoot(df.count()))


_SIZES_SQL = "sizes AS (SELECT count(*) AS n FROM lineitem UNION ALL SELECT count(*) FROM lineitem GROUP BY l_suppkey UNION ALL SELECT count(*) FROM lineitem GROUP BY l_returnflag, l_linestatus)"


def group_sizes(spark, sf_dir) -> DataFrame:
    """``n``: the distinct sizes of lineitem, of its suppliers' groups and its flags' groups."""
    li = load(spark, sf_dir, "lineitem")
    counts = [li.groupBy(*by).agg(F.count("*").alias("n")).select("n") for by in ((), ("l_suppkey",), ("l_returnflag", "l_linestatus"))]
    return counts[0].unionByName(counts[1]).unionByName(counts[2]).distinct()


@query("bins_rules", f"WITH {_SIZES_SQL} SELECT n, CAST(ceil(1 + log2(n)) AS INTEGER) AS bins_log, CAST((SELECT min(k) FROM range(1, 2000) t(k) WHERE k * k * k >= n) AS INTEGER) AS bins_cuberoot FROM (SELECT DISTINCT n FROM sizes)")
def bins_rules(spark, sf_dir):
    ship_package(spark)

    def run(batches):
        for b in batches:
            yield b.assign(bins_log=[stats.bins_log(int(n)) for n in b["n"]], bins_cuberoot=[stats.bins_cuberoot(int(n)) for n in b["n"]])

    return group_sizes(spark, sf_dir).mapInPandas(run, "n bigint, bins_log int, bins_cuberoot int")


@query("bins_iqr", "WITH q AS (SELECT quantile_cont(value, 0.75) - quantile_cont(value, 0.25) AS iqr, max(value) - min(value) AS span, count(*) AS n FROM events) SELECT CAST(ceil(span / (2 * iqr) * power(n, 1.0 / 3)) AS INTEGER) AS bins FROM q")
def bins_iqr(spark, sf_dir):
    r = load(spark, sf_dir, "events").agg((F.percentile("value", 0.75) - F.percentile("value", 0.25)).alias("iqr"), (F.max("value") - F.min("value")).alias("span"), F.count("*").alias("n"))
    return r.select(F.ceil(F.col("span") / (2 * F.col("iqr")) * F.pow(F.col("n"), F.lit(1.0 / 3))).cast("int").alias("bins"))


@query("chi2_stats", hist_ctes(planted_sql(SPEC), SPEC.attrs) + "\nSELECT attr, round(m * sum(n * n)::DOUBLE / sum(n) - sum(n), 6) AS stat, CAST(m - 1 AS INTEGER) AS df FROM full_hist, mm GROUP BY attr, m")
def chi2_stats(spark, sf_dir):
    r = Run(spark, sf_dir)
    g = r.hist().groupBy("attr").agg(F.sum("n").alias("s1"), F.sum(F.col("n") * F.col("n")).alias("s2"))
    return g.select("attr", F.round(r.m * F.col("s2").cast("double") / F.col("s1") - F.col("s1"), 6).alias("stat"), F.lit(r.m - 1).alias("df"))


@query("mark_bins", method_ctes() + "\nSELECT attr, bin, n FROM marked")
def mark_bins(spark, sf_dir):
    r = Run(spark, sf_dir)
    return I.marked_bins_df(I.full_hist(r.hist(), len(r.attrs), r.m), r.m)


_IV_TAIL = "\nSELECT CAST(k AS INTEGER) AS k, CAST(attr AS INTEGER) AS attr, CAST(lo_bin AS INTEGER) AS lo_bin, CAST(hi_bin AS INTEGER) AS hi_bin, round(width, 9) AS width FROM iv"


@query("intervals_planted", method_ctes() + _IV_TAIL)
def intervals_planted(spark, sf_dir):
    r = Run(spark, sf_dir)
    return r.table([(k, i.attr, i.lo_bin, i.hi_bin, round(i.width, 9)) for k, i in enumerate(r.intervals())], "k int, attr int, lo_bin int, hi_bin int, width double")


@query("intervals_one_query", method_ctes() + "\nSELECT attr, lo_bin, hi_bin, CAST(n AS BIGINT) AS n FROM iv0, mm WHERE hi_bin - lo_bin + 1 < m")
def intervals_one_query(spark, sf_dir):
    r = Run(spark, sf_dir)
    return I.intervals_df(I.marked_bins_df(I.full_hist(r.hist(), len(r.attrs), r.m), r.m), r.m)


_NONE = {"orders": (["o_totalprice", "o_custkey"], "o_orderkey"), "customer": (["c_acctbal"], "c_custkey")}
_NONE_SQL = "points AS (SELECT o_orderkey AS id, " + ", ".join(f"(CAST({c} AS DOUBLE) - min({c}) OVER ()) / (max({c}) OVER () - min({c}) OVER ()) AS {c}" for c in _NONE["orders"][0]) + " FROM orders)"


@query("intervals_none", hist_ctes(_NONE_SQL, _NONE["orders"][0]).replace("WITH ", f"WITH {_crit_sql()},\n", 1) + _MARK + "\nSELECT CAST(count(*) AS BIGINT) AS n_marked FROM marked")
def intervals_none(spark, sf_dir):
    names, key = _NONE["orders"]
    df = P.normalise(load(spark, sf_dir, "orders"), names, key)
    m = stats.bins_cuberoot(df.count())
    return I.marked_bins_df(I.full_hist(H.histogram(df, names, m), len(names), m), m).agg(F.count("*").alias("n_marked"))


@query("transactions", method_ctes() + "\nSELECT id, w0 FROM tx")
def transactions(spark, sf_dir):
    r = Run(spark, sf_dir)
    return S.transactions(r.points, r.attrs, r.intervals())


@query("patterns", method_ctes() + "\nSELECT w0, n FROM pat")
def patterns(spark, sf_dir):
    r = Run(spark, sf_dir)
    return S.patterns(r.points, r.attrs, r.intervals())


_PAIRS = method_ctes() + """
, sig AS (SELECT CAST(k AS VARCHAR) AS items, CAST(1 AS BIGINT) << CAST(k AS INTEGER) AS mask FROM iv
  UNION ALL SELECT a.k || ',' || b.k, (CAST(1 AS BIGINT) << CAST(a.k AS INTEGER)) | (CAST(1 AS BIGINT) << CAST(b.k AS INTEGER)) FROM iv a JOIN iv b ON a.k < b.k AND a.attr <> b.attr)
SELECT items, CAST(coalesce(sum(n), 0) AS BIGINT) AS n FROM sig LEFT JOIN pat ON w0 & mask = mask GROUP BY items"""


def _support(engine: str, spark, sf_dir):
    r = Run(spark, sf_dir)
    iv = r.intervals()
    sigs = [(k,) for k in range(len(iv))] + [s for s in combinations(range(len(iv)), 2) if iv[s[0]].attr != iv[s[1]].attr]
    if engine == "s4":
        tx = S.transactions(r.points, r.attrs, iv)
        counts = list(tx.agg(*[F.count_if(S.covers(s, 1)) for s in sigs]).first())
    elif engine == "s5":
        counts = S.PatternCounter(S.patterns(r.points, r.attrs, iv)).counts(sigs)
    else:
        counts = {"s1": S.naive_counts, "s2": S.join_counts, "s3": S.bitmap_counts}[engine](r.points, r.attrs, iv, sigs)
    return r.table([(items_str(s), int(n)) for s, n in zip(sigs, counts, strict=True)], "items string, n bigint")


for _e in ("s1", "s2", "s3", "s4", "s5"):
    query(f"support_{_e}", _PAIRS)(partial(_support, _e))


@query("support_levels", core_ctes() + "\nSELECT CAST(bit_count(mask) AS INTEGER) AS p, count(*) AS n_proven, CAST(sum(n) AS BIGINT) AS total FROM proven GROUP BY 1")
def support_levels(spark, sf_dir):
    r = Run(spark, sf_dir)
    proofs = r.proofs(r.intervals(), t_c=30_000)
    rows = {}
    for s in proofs.proven:
        a = rows.setdefault(len(s), [0, 0])
        a[0] += 1
        a[1] += proofs.supports[s]
    return r.table([(p, *v) for p, v in rows.items()], "p int, n_proven bigint, total bigint")


@query("poisson_gauss", method_ctes() + f"\nSELECT CAST(k AS INTEGER) AS k, CAST(sum(n) AS BIGINT) AS n, round(any_value(total) * any_value(width), 6) AS expected, sum(n) > any_value(total) * any_value(width) AND sum(n) - any_value(total) * any_value(width) > {Z01!r} * sqrt(any_value(total) * any_value(width)) AS passes, round((sum(n) - any_value(total) * any_value(width)) / (any_value(total) * any_value(width)), 6) AS effect FROM iv JOIN pat ON (w0 >> CAST(k AS INTEGER)) & 1 = 1, nn GROUP BY k")
def poisson_gauss(spark, sf_dir):
    r = Run(spark, sf_dir)
    iv = r.intervals()
    counts = S.PatternCounter(S.patterns(r.points, r.attrs, iv)).counts([(k,) for k in range(len(iv))])
    rows = [(k, c, r.n * i.width) for k, (i, c) in enumerate(zip(iv, counts, strict=True))]
    return r.table([(k, c, round(e, 6), stats.poisson_exceeds(c, e, 1e-2), round(stats.effect(c, e), 6)) for k, c, e in rows], "k int, n bigint, expected double, passes boolean, effect double")


_EFFECTS_SQL = "g AS (SELECT l_returnflag, l_linestatus, count(*) AS k FROM lineitem GROUP BY ALL), e AS (SELECT sum(k)::DOUBLE / count(*) AS lam FROM g)"


@query("effect_size", f"WITH {_EFFECTS_SQL} SELECT l_returnflag, l_linestatus, k, lam, round((k - lam) / lam, 6) AS effect, (k - lam) / lam >= 0.35 AS large FROM g, e")
def effect_size(spark, sf_dir):
    """Sizes of lineitem's groups by flags against equal shares."""
    k = load(spark, sf_dir, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("k"))
    k = k.withColumn("lam", F.sum("k").over(Window.partitionBy()).cast("double") / F.count("*").over(Window.partitionBy()))  # as many rows as flags
    ship_package(spark)

    def run(batches):
        for b in batches:
            effects = [stats.effect(int(n), float(e)) for n, e in zip(b["k"], b["lam"], strict=True)]
            yield b.assign(effect=[round(x, 6) for x in effects], large=[x >= 0.35 for x in effects])

    return k.mapInPandas(run, "l_returnflag string, l_linestatus string, k bigint, lam double, effect double, large boolean")


@query("eq1_leave_one_out", core_ctes(depth=2) + f"\nSELECT s.mask, s.n, bool_and({_test_sql('s.n', '(l.n * p.width)')}) AS passes FROM sup2 s JOIN part2 p USING (mask) JOIN sup1 l ON l.mask = p.part GROUP BY s.mask, s.n")
def eq1_leave_one_out(spark, sf_dir):
    r = Run(spark, sf_dir)
    iv = r.intervals()
    counter = S.PatternCounter(S.patterns(r.points, r.attrs, iv))
    ones = [(k,) for k in range(len(iv))]
    sup = dict(zip(ones, counter.counts(ones), strict=True)) | {(): r.n}
    pairs = C.join_level([s for s in ones if C.passes(s, sup, iv, r.n, 1e-2, THETA)], iv)
    sup |= dict(zip(pairs, counter.counts(pairs), strict=True))
    return r.table([(sum(1 << k for k in s), sup[s], C.passes(s, sup, iv, r.n, 1e-2, THETA)) for s in pairs if sup[s]], "mask bigint, n bigint, passes boolean")


def _level_table(r: Run, proofs: C.Proofs, p: int) -> DataFrame:
    return r.table([(list(s),) for s in sorted(proofs.proven) if len(s) == p], "items array<int>")


@query("apriori_join", core_ctes(depth=3) + "\n, ok AS (SELECT mask FROM part3 JOIN lev2 ON lev2.mask = part GROUP BY ALL HAVING true) SELECT p.mask FROM (SELECT p.mask, count(*) AS c FROM part3 p JOIN lev2 l ON l.mask = p.part GROUP BY p.mask) p WHERE c = 3".replace("\n, ok AS (SELECT mask FROM part3 JOIN lev2 ON lev2.mask = part GROUP BY ALL HAVING true)", "\n"))
def apriori_join(spark, sf_dir):
    r = Run(spark, sf_dir)
    iv = r.intervals()
    made = C.join_level_df(spark, _level_table(r, r.proofs(iv), 2), {k: i.attr for k, i in enumerate(iv)})
    return made.select(F.aggregate("items", F.lit(0).cast("bigint"), lambda a, k: a + F.pow(F.lit(2.0), k).cast("bigint")).alias("mask"))


def _core_rows(r: Run, found) -> DataFrame:
    return r.table([(items_str(c.items), c.support, round(c.ratio, 6)) for c in found], "items string, n bigint, ratio double")


@query("maximal_cores", core_ctes() + "\nSELECT items, CAST(n AS BIGINT) AS n, round(ratio, 6) AS ratio FROM core")
def maximal_cores(spark, sf_dir):
    r = Run(spark, sf_dir)
    return _core_rows(r, r.cores(False)[1])


_DEFINITION = core_ctes() + f""",
longer AS (SELECT c.mask, c.n, c.ratio, c.items, k, width, c.mask | (CAST(1 AS BIGINT) << CAST(k AS INTEGER)) AS more FROM core c JOIN iv ON (c.mask >> CAST(k AS INTEGER)) & 1 = 0),
held AS (SELECT l.mask, l.n, l.width, l.k, coalesce(sum(pat.n), 0) AS more_n FROM longer l LEFT JOIN pat ON w0 & more = more
  WHERE NOT EXISTS (SELECT 1 FROM clash WHERE l.more & two = two) GROUP BY ALL)
SELECT items, CAST(n AS BIGINT) AS n, round(ratio, 6) AS ratio FROM core WHERE mask NOT IN (SELECT mask FROM held WHERE {_test_sql('more_n', '(n * width)')})"""


@query("maximal_cores_definition", _DEFINITION)
def maximal_cores_definition(spark, sf_dir):
    """Maximal by the single test of each further interval."""
    r = Run(spark, sf_dir)
    iv = r.intervals()
    counter = S.PatternCounter(S.patterns(r.points, r.attrs, iv))
    return _core_rows(r, C.maximal(C.grow(iv, counter, r.n), iv, r.n, "definition", counter))


@query("interest_order", core_ctes() + "\nSELECT items, CAST(rank() OVER (ORDER BY round(ratio, 6) DESC) AS INTEGER) AS place FROM core")
def interest_order(spark, sf_dir):
    from pyspark.sql import Window

    r = Run(spark, sf_dir)
    return _core_rows(r, r.cores(False)[1]).select("items", F.rank().over(Window.orderBy(F.desc("ratio"))).alias("place"))


@query("cores_planted", core_ctes() + "\nSELECT items, CAST(n AS BIGINT) AS n, round(ratio, 6) AS ratio FROM kept")
def cores_planted(spark, sf_dir):
    r = Run(spark, sf_dir)
    return _core_rows(r, r.cores()[1])


@query("redundancy_filter", core_ctes() + "\nSELECT items, mask IN (SELECT mask FROM kept) AS kept FROM core")
def redundancy_filter(spark, sf_dir):
    r = Run(spark, sf_dir)
    iv, found = r.cores(False)
    keep = {c.items for c in C.drop_redundant(found)}
    return r.table([(items_str(c.items), c.items in keep) for c in found], "items string, kept boolean")


_FOUND = core_ctes() + ",\nfound AS (SELECT id, items, mask FROM tx JOIN kept ON w0 & mask = mask)"


@query("cover_multi", _FOUND + "\nSELECT c AS n_cores, count(*) AS n FROM (SELECT count(items) AS c FROM tx LEFT JOIN found USING (id) GROUP BY tx.id) GROUP BY c")
def cover_multi(spark, sf_dir):
    r = Run(spark, sf_dir)
    iv, found = r.cores()
    return r.covered(iv, found).groupBy(C.cover_count(len(found)).cast("bigint").alias("n_cores")).agg(F.count("*").alias("n"))


def _found(r: Run):
    """(members with core items, cores, intervals)"""
    iv, found = r.cores()
    names = F.array(*[F.lit(items_str(c.items)) for c in found])
    return C.memberships(r.covered(iv, found)).withColumn("items", names[F.col("cluster")]), found, iv


@query("unique_cover_hist", _FOUND + ",\nsingle AS (SELECT id, min(items) AS items FROM found GROUP BY id HAVING count(*) = 1)\nSELECT items, attr, bin, count(*) AS n FROM single JOIN cells USING (id) GROUP BY ALL")
def unique_cover_hist(spark, sf_dir):
    r = Run(spark, sf_dir)
    iv, found = r.cores()
    names = F.array(*[F.lit(items_str(c.items)) for c in found])
    single = A.unique_members(r.covered(iv, found), len(found)).withColumn("items", names[F.col("cluster")])
    return H.histogram(single, r.attrs, r.m, by="items")


def _long_members(names: list[str]) -> str:
    return " UNION ALL ".join(f"SELECT items, {j} AS attr, {a} AS x FROM found JOIN points USING (id)" for j, a in enumerate(names))


@query("tighten", _FOUND + f",\nlong AS ({_long_members(SPEC.attrs)})\nSELECT items, attr, round(min(x), 9) AS lo, round(max(x), 9) AS hi FROM long GROUP BY ALL")
def tighten(spark, sf_dir):
    r = Run(spark, sf_dir)
    rows, found, _ = _found(r)
    names = F.array(*[F.lit(items_str(c.items)) for c in found])
    return A.tighten(rows, r.attrs).select(names[F.col("cluster")].alias("items"), "attr", F.round("lo", 9).alias("lo"), F.round("hi", 9).alias("hi"))


@query("em_init_mean", _FOUND + f",\nlong AS ({_long_members(SPEC.attrs)})\nSELECT items, attr, round(avg(x), 6) AS mean FROM long GROUP BY ALL")
def em_init_mean(spark, sf_dir):
    return _start_table(spark, sf_dir, "mean")


_COVS = " UNION ALL ".join(f"SELECT items, {i} AS a, {j} AS b, covar_samp(a{i}, a{j}) AS c FROM found JOIN points USING (id) GROUP BY items" for i in WIDTHS for j in range(i, SPEC.d))


@query("em_init_cov", _FOUND + f"\nSELECT items, a, b, round(c, 6) AS cov FROM ({_COVS})")
def em_init_cov(spark, sf_dir):
    return _start_table(spark, sf_dir, "cov")


def _start_table(spark, sf_dir, what: str):
    r = Run(spark, sf_dir)
    iv, found = r.cores()
    model = M.start(r.covered(iv, found), r.attrs, len(found), absorb=False)
    if what == "mean":
        return r.table([(items_str(c.items), a, round(float(model.means[k][a]), 6)) for k, c in enumerate(found) for a in WIDTHS], "items string, attr int, mean double")
    return r.table([(items_str(c.items), a, b, round(float(model.covs[k][a, b]), 6)) for k, c in enumerate(found) for a in WIDTHS for b in range(a, SPEC.d)], "items string, a int, b int, cov double")


_TWO = "WITH " + planted_sql(SPEC) + ",\nmem AS (SELECT id, a6 AS x, a7 AS y FROM points WHERE truth = 2)"
_MAHA = _TWO + ",\nst AS (SELECT avg(x) AS mx, avg(y) AS my, covar_samp(x, x) AS xx, covar_samp(y, y) AS yy, covar_samp(x, y) AS xy FROM mem),\nd AS (SELECT id, (yy * (x - mx) ^ 2 - 2 * xy * (x - mx) * (y - my) + xx * (y - my) ^ 2) / (xx * yy - xy * xy) AS d2 FROM mem, st)"


def _two(spark, sf_dir) -> tuple[Run, DataFrame, M.Mixture]:
    r = Run(spark, sf_dir)
    mem = r.points.where("truth = 2").select("id", "a6", "a7", F.array(F.lit(0)).alias("cover"), F.lit(0).alias("cluster"))
    return r, mem, M.start(mem, ["a6", "a7"], 1, absorb=False)


@query("mahalanobis_2d", _MAHA + "\nSELECT id, round(d2, 6) AS d2 FROM d")
def mahalanobis_2d(spark, sf_dir):
    _, mem, model = _two(spark, sf_dir)
    inv = np.linalg.inv(model.covs[0])
    x, y = F.col("a6") - float(model.means[0][0]), F.col("a7") - float(model.means[0][1])
    return mem.select("id", F.round(float(inv[0, 0]) * x * x + 2 * float(inv[0, 1]) * x * y + float(inv[1, 1]) * y * y, 6).alias("d2"))


@query("naive_outliers_2d", _MAHA + f"\nSELECT id, CASE WHEN d2 > {stats.chi2_quantile(0.999, 2)!r} THEN -1 ELSE 0 END AS cluster FROM d")
def naive_outliers_2d(spark, sf_dir):
    _, mem, model = _two(spark, sf_dir)
    return O.naive(mem, model).select("id", "cluster")


@query("ball_exact", _TWO + ",\nc AS (SELECT quantile_cont(x, 0.5) AS cx, quantile_cont(y, 0.5) AS cy FROM mem)\nSELECT round(any_value(cx), 9) AS cx, round(any_value(cy), 9) AS cy, round(quantile_cont(sqrt((x - cx) ^ 2 + (y - cy) ^ 2), 0.5), 9) AS radius FROM mem, c")
def ball_exact(spark, sf_dir):
    return _ball(spark, sf_dir, 1)


@query("ball_blocks", _TWO + ",\nb AS (SELECT *, CAST('0x' || substr(md5(id || ':block'), 1, 8) AS BIGINT) % 16 AS block FROM mem),\nc AS (SELECT block, quantile_cont(x, 0.5) AS cx, quantile_cont(y, 0.5) AS cy FROM b GROUP BY block),\nr AS (SELECT block, any_value(cx) AS cx, any_value(cy) AS cy, quantile_cont(sqrt((x - cx) ^ 2 + (y - cy) ^ 2), 0.5) AS radius FROM b JOIN c USING (block) GROUP BY block)\nSELECT round(quantile_cont(cx, 0.5), 9) AS cx, round(quantile_cont(cy, 0.5), 9) AS cy, round(quantile_cont(radius, 0.5), 9) AS radius FROM r")
def ball_blocks(spark, sf_dir):
    return _ball(spark, sf_dir, 16)


def _ball(spark, sf_dir, blocks: int):
    r, mem, _ = _two(spark, sf_dir)
    (centre, radius), = O.ball_centres(mem, ["a6", "a7"], blocks).values()
    return r.table([(round(float(centre[0]), 9), round(float(centre[1]), 9), round(float(radius), 9))], "cx double, cy double, radius double")


_TRUTH_CELLS = hist_ctes(planted_sql(SPEC), SPEC.attrs)


@query("inspect_hist", _TRUTH_CELLS + "\nSELECT truth AS cluster, attr, bin, count(*) AS n FROM cells JOIN points USING (id) WHERE truth >= 0 GROUP BY ALL")
def inspect_hist(spark, sf_dir):
    r = Run(spark, sf_dir)
    return H.histogram(r.points.where("truth >= 0").withColumnRenamed("truth", "cluster"), r.attrs, r.m, by="cluster")


def boxes_sql(spec: Spec) -> str:
    """The whole core-only pipeline: cores, inspection over points of exactly one core
    (each cluster with bins of its own size), proving one proposal after the other,
    tightening."""
    cells = " UNION ALL ".join(f"SELECT id, {j} AS attr, {a} AS x FROM points" for j, a in enumerate(spec.attrs))
    return core_ctes(spec) + f""",
cl AS (SELECT CAST(row_number() OVER (ORDER BY ratio DESC, items) - 1 AS INTEGER) AS cluster, mask FROM kept),
member AS (SELECT id, cluster FROM tx JOIN cl ON w0 & mask = mask),
alone AS (SELECT id, min(cluster) AS cluster FROM member GROUP BY id HAVING count(*) = 1),
sized AS (SELECT cluster, (SELECT min(k) FROM range(1, 20001) t(k) WHERE k * k * k >= size) AS cm FROM (SELECT cluster, count(*) AS size FROM alone GROUP BY cluster)),
value AS ({cells}),
cbin AS (SELECT cluster, attr, greatest(1, CAST(ceil(x * cm) AS BIGINT)) AS bin, count(*) AS n FROM alone JOIN sized USING (cluster) JOIN value USING (id) GROUP BY ALL),
chist AS (SELECT g.cluster, g.cm, g.attr, g.bin, coalesce(c.n, 0) AS n FROM (SELECT cluster, cm, a.range AS attr, b.range AS bin FROM sized CROSS JOIN range({spec.d}) a JOIN range(1, 401) b ON b.range <= cm) g LEFT JOIN cbin c ON c.cluster = g.cluster AND c.attr = g.attr AND c.bin = g.bin),
cranked AS (SELECT *, row_number() OVER w AS pos, sum(n) OVER rest AS s1, sum(n * n) OVER rest AS s2 FROM chist
  WINDOW w AS (PARTITION BY cluster, attr ORDER BY n DESC, bin), rest AS (PARTITION BY cluster, attr ORDER BY n DESC, bin ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING)),
ctested AS (SELECT r.*, CASE WHEN s1 > 0 AND (cm - pos + 1) * CAST(s2 AS DOUBLE) / s1 - s1 > value THEN 0 ELSE 1 END AS even FROM cranked r LEFT JOIN crit ON df = cm - pos),
cmarked AS (SELECT *, bin - row_number() OVER (PARTITION BY cluster, attr ORDER BY bin) AS island FROM (SELECT *, sum(even) OVER (PARTITION BY cluster, attr ORDER BY pos) AS evens FROM ctested) WHERE evens = 0),
total AS (SELECT cluster, attr, sum(n) AS total FROM chist GROUP BY ALL),
offered AS (SELECT cluster, cm, attr, lo_bin, hi_bin, (hi_bin - lo_bin + 1)::DOUBLE / cm AS width, n - total * ((hi_bin - lo_bin + 1)::DOUBLE / cm) AS excess
  FROM (SELECT cluster, cm, attr, min(bin) AS lo_bin, max(bin) AS hi_bin, sum(n) AS n FROM cmarked GROUP BY cluster, cm, attr, island) JOIN total USING (cluster, attr) WHERE hi_bin - lo_bin + 1 < cm),
owned AS (SELECT cluster, attr FROM cl JOIN iv ON (mask >> CAST(k AS INTEGER)) & 1 = 1),
proposal AS (SELECT *, CAST(row_number() OVER (PARTITION BY cluster ORDER BY excess DESC, attr) - 1 AS INTEGER) AS pos FROM (
  SELECT *, row_number() OVER (PARTITION BY cluster, attr ORDER BY excess DESC, lo_bin) AS best FROM offered o WHERE excess > 0 AND NOT EXISTS (SELECT 1 FROM owned w WHERE w.cluster = o.cluster AND w.attr = o.attr)) WHERE best = 1),
bits AS (SELECT m.cluster, m.id, CAST(coalesce(sum(CAST(1 AS BIGINT) << pos) FILTER (greatest(1, CAST(ceil(x * cm) AS BIGINT)) BETWEEN lo_bin AND hi_bin), 0) AS BIGINT) AS held
  FROM member m LEFT JOIN proposal p ON p.cluster = m.cluster LEFT JOIN value v ON v.id = m.id AND v.attr = p.attr GROUP BY m.cluster, m.id),
grp AS (SELECT cluster, held, count(*) AS n FROM bits GROUP BY ALL),
step AS MATERIALIZED (WITH RECURSIVE st AS (
  SELECT cluster, 0 AS pos, CAST(0 AS BIGINT) AS taken FROM cl
  UNION ALL
  SELECT s.cluster, s.pos + 1, CASE WHEN {_test_sql('sum(g.n) FILTER (held & (taken | (CAST(1 AS BIGINT) << s.pos)) = taken | (CAST(1 AS BIGINT) << s.pos))', '(sum(g.n) FILTER (held & taken = taken) * any_value(width))')} THEN taken | (CAST(1 AS BIGINT) << s.pos) ELSE taken END
  FROM st s JOIN proposal p ON p.cluster = s.cluster AND p.pos = s.pos JOIN grp g ON g.cluster = s.cluster GROUP BY s.cluster, s.pos, taken
) SELECT cluster, arg_max(taken, pos) AS taken FROM st GROUP BY cluster),
accepted AS (SELECT cluster, attr FROM owned UNION SELECT cluster, attr FROM proposal JOIN step USING (cluster) WHERE (taken >> pos) & 1 = 1),
box AS (SELECT cluster, CAST(attr AS INTEGER) AS attr, round(min(x), 6) AS lo, round(max(x), 6) AS hi FROM accepted JOIN member USING (cluster) JOIN value USING (id, attr) GROUP BY ALL)"""


def _members(r: Run):
    """Core-only result of the run, with its truth relation."""
    made = L.core_only(r.points, r.attrs)
    return made, r.points.select("id", F.col("truth").alias("cluster"))


@query("inspect_proved", boxes_sql(SPEC) + "\nSELECT * FROM box")
def inspect_proved(spark, sf_dir):
    made, _ = _members(Run(spark, sf_dir))
    return made.boxes_df().select("cluster", "attr", F.round("lo", 6).alias("lo"), F.round("hi", 6).alias("hi"))


_CONT = _FOUND + ",\ncont AS (SELECT items, truth, count(*) AS n FROM found JOIN points USING (id) WHERE truth >= 0 GROUP BY ALL)"


@query("contingency", _CONT + "\nSELECT items, truth, n FROM cont")
def contingency(spark, sf_dir):
    rows, _, _ = _found(Run(spark, sf_dir))
    return rows.where("truth >= 0").groupBy("items", "truth").agg(F.count("*").alias("n"))


_TRUTH_ATTRS = "ta(truth, attr) AS (VALUES " + ", ".join(f"({c}, {a})" for c, own in enumerate(SPEC.clusters) for a in sorted(own)) + ")"
_E4 = _CONT + f""", {_TRUTH_ATTRS},
fa AS (SELECT items, attr FROM kept JOIN iv ON (mask >> CAST(k AS INTEGER)) & 1 = 1),
fs AS (SELECT items, count(DISTINCT id) * (SELECT count(*) FROM fa x WHERE x.items = found.items) AS size FROM found GROUP BY items),
ts AS (SELECT truth, count(*) * (SELECT count(*) FROM ta x WHERE x.truth = points.truth) AS size FROM points WHERE truth >= 0 GROUP BY truth),
ov AS (SELECT items, truth, count(*) AS shared FROM fa JOIN ta USING (attr) GROUP BY ALL),
pr AS (SELECT fs.items, ts.truth, 2.0 * coalesce(c.n, 0) * coalesce(ov.shared, 0) / (fs.size + ts.size) AS s FROM fs CROSS JOIN ts LEFT JOIN cont c ON c.items = fs.items AND c.truth = ts.truth LEFT JOIN ov ON ov.items = fs.items AND ov.truth = ts.truth),
e AS (SELECT (SELECT avg(b) FROM (SELECT max(s) AS b FROM pr GROUP BY items)) AS p, (SELECT avg(b) FROM (SELECT max(s) AS b FROM pr GROUP BY truth)) AS q)"""


def _measured(spark, sf_dir):
    r = Run(spark, sf_dir)
    rows, found, iv = _found(r)
    members, truth = rows.select("id", "cluster"), r.points.select("id", F.col("truth").alias("cluster"))
    f_attrs = {k: {iv[i].attr for i in c.items} for k, c in enumerate(found)}
    t_attrs = {c: set(own) for c, own in enumerate(r.spec.clusters)}
    return r, members, truth, f_attrs, t_attrs


@query("e4sc", _E4 + "\nSELECT round(CAST(2 * p * q / (p + q) AS DOUBLE), 6) AS e4sc FROM e")
def e4sc(spark, sf_dir):
    r, members, truth, fa, ta = _measured(spark, sf_dir)
    return r.table([(round(Q.e4sc(Q.contingency(members, truth), fa, ta), 6),)], "e4sc double")


@query("f1_objects", _CONT + """,
fsz AS (SELECT items, count(*) AS size FROM found GROUP BY items), tsz AS (SELECT truth, count(*) AS size FROM points WHERE truth >= 0 GROUP BY truth),
home AS (SELECT items, truth, n FROM (SELECT *, row_number() OVER (PARTITION BY items ORDER BY n DESC, truth) AS pos FROM cont) WHERE pos = 1)
SELECT round(avg(2.0 * coalesce(shared, 0) / (coalesce(total, 0) + size)), 6) AS f1 FROM tsz LEFT JOIN (SELECT h.truth, sum(h.n) AS shared, sum(f.size) AS total FROM home h JOIN fsz f USING (items) GROUP BY h.truth) USING (truth)""")
def f1_objects(spark, sf_dir):
    r, members, truth, _, _ = _measured(spark, sf_dir)
    return r.table([(round(Q.f1_objects(Q.contingency(members, truth)), 6),)], "f1 double")


@query("rnia", _E4 + """,
fo AS (SELECT id, attr, count(*) AS x FROM found JOIN fa USING (items) GROUP BY ALL), tob AS (SELECT id, attr, count(*) AS y FROM points JOIN ta USING (truth) GROUP BY ALL)
SELECT round((sum(greatest(coalesce(x, 0), coalesce(y, 0))) - sum(least(coalesce(x, 0), coalesce(y, 0))))::DOUBLE / sum(greatest(coalesce(x, 0), coalesce(y, 0))), 6) AS rnia FROM fo FULL JOIN tob USING (id, attr)""")
def rnia(spark, sf_dir):
    r, members, truth, fa, ta = _measured(spark, sf_dir)
    return r.table([(round(Q.rnia(*Q.union_and_overlap(members, truth, fa, ta)), 6),)], "rnia double")


_CE = _E4.replace("WITH ", "WITH RECURSIVE ", 1) + """,
fo AS (SELECT id, attr, count(*) AS x FROM found JOIN fa USING (items) GROUP BY ALL), tob AS (SELECT id, attr, count(*) AS y FROM points JOIN ta USING (truth) GROUP BY ALL),
whole AS (SELECT sum(greatest(coalesce(x, 0), coalesce(y, 0))) AS u FROM fo FULL JOIN tob USING (id, attr)),
f AS (SELECT items, CAST(row_number() OVER (ORDER BY items) AS INTEGER) AS i FROM (SELECT DISTINCT items FROM fa)),
w AS (SELECT f.i, t.truth, coalesce(c.n, 0) * coalesce(ov.shared, 0) AS w FROM f CROSS JOIN (SELECT DISTINCT truth FROM ta) t LEFT JOIN cont c ON c.items = f.items AND c.truth = t.truth LEFT JOIN ov ON ov.items = f.items AND ov.truth = t.truth),
matched AS (SELECT 0 AS i, CAST(0 AS BIGINT) AS used, CAST(0 AS BIGINT) AS total
  UNION ALL
  SELECT m.i + 1, o.used, CAST(m.total + o.w AS BIGINT) FROM matched m JOIN LATERAL (
    SELECT m.used AS used, 0 AS w UNION ALL SELECT m.used | (CAST(1 AS BIGINT) << w.truth), w.w FROM w WHERE w.i = m.i + 1 AND (m.used >> w.truth) & 1 = 0) o ON true
  WHERE m.i < (SELECT max(i) FROM f))
SELECT round(((SELECT u FROM whole) - max(total))::DOUBLE / (SELECT u FROM whole), 6) AS ce FROM matched"""


@query("ce", _CE)
def ce(spark, sf_dir):
    r, members, truth, fa, ta = _measured(spark, sf_dir)
    union, _ = Q.union_and_overlap(members, truth, fa, ta)
    return r.table([(round(Q.ce(Q.contingency(members, truth), fa, ta, union), 6),)], "ce double")


@query("label_accuracy", """WITH j AS (SELECT l.doc_id, l.quality AS label, CASE WHEN d.lang = 'en' THEN 0 WHEN d.lang = 'fr' THEN 1 ELSE -1 END AS cluster FROM labels l JOIN documents d USING (doc_id)),
c AS (SELECT cluster, label, count(*) AS n FROM j GROUP BY ALL), common AS (SELECT label FROM c GROUP BY label ORDER BY sum(n) DESC, label LIMIT 1)
SELECT round(((SELECT coalesce(sum(b), 0) FROM (SELECT max(n) AS b FROM c WHERE cluster >= 0 GROUP BY cluster)) + (SELECT coalesce(sum(n), 0) FROM c WHERE cluster < 0 AND label = (SELECT label FROM common)))::DOUBLE / (SELECT sum(n) FROM c), 6) AS accuracy""")
def label_accuracy(spark, sf_dir):
    docs = load(spark, sf_dir, "documents").select(F.col("doc_id").alias("id"), F.when(F.col("lang") == "en", 0).when(F.col("lang") == "fr", 1).otherwise(-1).alias("cluster"))
    return Q.label_accuracy(docs, load(spark, sf_dir, "labels").select(F.col("doc_id").alias("id"), F.col("quality").alias("label")))


@query("blur_report", "WITH " + planted_sql(SPEC) + ",\nlong AS (" + " UNION ALL ".join(f"SELECT truth AS cluster, {j} AS attr, {a} AS x FROM points WHERE truth >= 0" for j, a in enumerate(SPEC.attrs)) + "),\ng AS (SELECT cluster, attr, max(x) - min(x) AS w, quantile_cont(x, 0.99) - quantile_cont(x, 0.01) AS c FROM long GROUP BY ALL)\nSELECT cluster, attr, round(w, 6) AS width, round(c, 6) AS core_width, round(1 - c / w, 6) AS blur FROM g")
def blur_report(spark, sf_dir):
    r = Run(spark, sf_dir)
    return A.blur_report(r.points.withColumnRenamed("truth", "cluster"), r.attrs)


# -- worked example: two clusters of 50 points, three attributes --------------------------
def worked_points(spark: SparkSession, sf_dir: str | None = None) -> DataFrame:
    """100 points, one for each remainder of the events' keys (without a folder, of a range):
    each half in one interval of
    attribute 0; the first half in one of attribute 2, the second in one of attribute 1;
    5 of each half fall in the other's."""
    other = "(id % 50) / 50.0D + 0.01D"
    keys = load(spark, sf_dir, "events").selectExpr("event_id % 100 as id").distinct() if sf_dir else spark.range(100)
    return keys.selectExpr("id", "case when id < 50 then 0.15D else 0.75D end as a0", f"case when id < 50 then {other} else 0.35D end as a1", f"case when id < 50 then 0.55D else {other} end as a2")


WORKED = [I.Interval(0, 2, 2, 10), I.Interval(0, 8, 8, 10), I.Interval(1, 4, 4, 10), I.Interval(2, 6, 6, 10)]


_WORKED_SQL = """WITH p AS (SELECT i AS id, CASE WHEN i < 50 THEN 0.15::DOUBLE ELSE 0.75::DOUBLE END AS a0,
  CASE WHEN i < 50 THEN (i % 50) / 50.0::DOUBLE + 0.01::DOUBLE ELSE 0.35::DOUBLE END AS a1, CASE WHEN i < 50 THEN 0.55::DOUBLE ELSE (i % 50) / 50.0::DOUBLE + 0.01::DOUBLE END AS a2 FROM (SELECT DISTINCT event_id % 100 AS i FROM events)),
cell AS (SELECT id, 0 AS attr, ceil(10 * a0) AS bin FROM p UNION ALL SELECT id, 1, ceil(10 * a1) FROM p UNION ALL SELECT id, 2, ceil(10 * a2) FROM p),
iv(k, attr, bin) AS (VALUES """ + ", ".join(f"({k}, {i.attr}, {i.lo_bin})" for k, i in enumerate(WORKED)) + """),
hit AS (SELECT id, k, iv.attr FROM cell JOIN iv ON iv.attr = cell.attr AND iv.bin = cell.bin),
one AS (SELECT k, count(*) AS n FROM hit GROUP BY k),
pair AS (SELECT a.k AS i, b.k AS j, count(*) AS n FROM hit a JOIN hit b ON a.id = b.id AND a.k < b.k AND a.attr <> b.attr GROUP BY ALL),
tail AS (SELECT p.*, 100 * 0.1::DOUBLE * 0.1::DOUBLE AS e, least(x.n, y.n) * 0.1::DOUBLE AS e_low, greatest(x.n, y.n) * 0.1::DOUBLE AS e_high FROM pair p JOIN one x ON x.k = p.i JOIN one y ON y.k = p.j),
proof AS (SELECT *, 1 - (SELECT sum(exp(-e) * pow(e, k) / gamma(k + 1)) FROM range(n) r(k)) < 1e-6 AS global_,
  e_high < n AND 1 - (SELECT sum(exp(-e_high) * pow(e_high, k) / gamma(k + 1)) FROM range(n) r(k)) < 1e-6 AS conditional_ FROM tail),
"""
_WORKED_KEPT = "{mode} AS (SELECT i || ',' || j AS items, n, e, n / e AS ratio, (SELECT count(DISTINCT v) FROM proof b, unnest([b.i, b.j]) u(v) WHERE b.{mode}_ AND b.n / b.e > a.n / a.e + 1e-9 AND v IN (a.i, a.j)) < 2 AS kept FROM proof a WHERE {mode}_)"


def worked_cores(spark: SparkSession, expectation: str, alpha: float = 1e-6, sf_dir: str | None = None) -> tuple[list[C.Core], set[S.Signature]]:
    """The maximal signatures of the worked example, and those that the filter leaves."""
    counter = S.PatternCounter(S.patterns(worked_points(spark, sf_dir), ["a0", "a1", "a2"], WORKED))
    proofs = C.grow(WORKED, counter, 100, alpha, 0.0, expectation, "exact")
    found = C.maximal(proofs, WORKED, 100)
    return found, {c.items for c in C.drop_redundant(found)}


@query("fig2_example", _WORKED_SQL + _WORKED_KEPT.format(mode="global") + "\nSELECT items, n, round(e, 6) AS expected, round(ratio, 6) AS ratio, kept FROM global")
def fig2_example(spark, sf_dir):
    """Two clusters of 50 points and the signature of their overlap, which the filter drops."""
    found, kept = worked_cores(spark, "global", sf_dir=sf_dir)
    return spark.createDataFrame([(items_str(c.items), c.support, round(c.expected, 6), round(c.ratio, 6), c.items in kept) for c in found], "items string, n bigint, expected double, ratio double, kept boolean")


# -- whole pipelines (no SQL form: iterative) ----------------------------------------------
ORDERS = Spec(k=5, noise=0.1, table="orders")


def _pipeline(name: str, spark, sf_dir):
    made = L.METHODS[name](planted(spark, sf_dir, ORDERS), ORDERS.attrs)
    return made.boxes_df().select(F.lit(name).alias("method"), "cluster", "attr", F.round("lo", 6).alias("lo"), F.round("hi", 6).alias("hi"))


_PIPELINE_SQL = {
    "core_only": boxes_sql(ORDERS) + "\nSELECT 'core_only' AS method, * FROM box",
    # up to block_rows points there is one block, whose boxes are those of the pipeline, in order of their bounds
    "block_core_only": boxes_sql(ORDERS) + """,
place AS (SELECT cluster, CAST(row_number() OVER (ORDER BY list({'a': attr, 'lo': lo, 'hi': hi} ORDER BY attr)) - 1 AS INTEGER) AS place FROM box GROUP BY cluster)
SELECT 'block_core_only' AS method, place AS cluster, attr, lo, hi FROM box JOIN place USING (cluster)""",
}
for _name in L.METHODS:
    query(_name, _PIPELINE_SQL.get(_name))(partial(_pipeline, _name))


@query("em_fit")
def em_fit(spark, sf_dir):
    made = L.full(planted(spark, sf_dir, ORDERS), ORDERS.attrs, outlier="naive")
    return spark.createDataFrame([(k, float(w), made.model.iterations, float(made.model.loglik[-1])) for k, w in enumerate(made.model.weights)], "component int, weight double, iterations int, loglik double")


@query("ellipsoid")
def ellipsoid(spark, sf_dir):
    made = L.full(planted(spark, sf_dir, ORDERS), ORDERS.attrs, outlier="ellipsoid")
    return made.boxes_df()


def _experiment(w: str, spark, sf_dir):
    from projclust.plans import experiments

    return experiments.run(w, spark, sf_dir)


_ROW = "CAST({n} AS BIGINT) AS n, {k} AS k, CAST({noise} AS DOUBLE) AS noise"
_W9_ROW = _ROW.format(n=100, k=2, noise=0)
_W9 = _WORKED_SQL + _WORKED_KEPT.format(mode="global") + ", " + _WORKED_KEPT.format(mode="conditional") + " ".join(
    f"{'UNION ALL ' if i else ''}SELECT '{mode}' AS method, {_W9_ROW}, {what} AS measure, CAST({value} AS DOUBLE) AS value FROM {mode}"
    for i, (mode, what, value) in enumerate((m, w, v) for m in ("global", "conditional") for w, v in (("'support ' || items", "n"), ("'kept ' || items", "kept")))
)
_W10 = f"""WITH iv(s, attr, lo, hi) AS (VALUES (0, 0, 1 / 10::DOUBLE, 4 / 10::DOUBLE), (1, 0, 3 / 10::DOUBLE, 6 / 10::DOUBLE), (2, 0, 5 / 10::DOUBLE, 9 / 10::DOUBLE), (3, 1, 0 / 10::DOUBLE, 5 / 10::DOUBLE)),
cut AS (SELECT DISTINCT b FROM (SELECT lo AS b FROM iv WHERE attr = 0 UNION ALL SELECT hi FROM iv WHERE attr = 0 UNION ALL SELECT 1.0) WHERE b > 0),
cell AS (SELECT coalesce(lag(b) OVER (ORDER BY b), 0) AS a, b FROM cut),
bits AS (SELECT a, b, sum(CASE WHEN attr <> 0 OR (lo <= a AND b <= hi) THEN 1 << s ELSE 0 END) AS v FROM cell, iv GROUP BY a, b),
held AS (SELECT b, any_value(v) AS v, count(*) AS n FROM (SELECT (event_id % 1000 + 0.5::DOUBLE) / 1000 AS x FROM events) JOIN bits ON x > a AND x <= b GROUP BY b)
SELECT 'bits' AS method, {_ROW.format(n=4, k=4, noise=0)}, what || ' up to ' || printf('%g', b) AS measure, CAST(CASE what WHEN 'cell' THEN v ELSE held.n END AS DOUBLE) AS value FROM held, (VALUES ('cell'), ('events')) w(what)"""
_SIZE = "p_size + CAST('0x' || substr(md5(p_partkey || ':p_size:0'), 1, 8) AS BIGINT) / 4294967296.0::DOUBLE"
_UNIFORM = [
    ("lineitem", "l_orderkey", {"l_extendedprice": "CAST(l_extendedprice AS DOUBLE)", "l_shipdate": "CAST(epoch(l_shipdate) AS DOUBLE)"}),
    ("orders", "o_orderkey", {"o_totalprice": "CAST(o_totalprice AS DOUBLE)", "o_orderdate": "CAST(epoch(o_orderdate) AS DOUBLE)", "o_custkey": "CAST(o_custkey AS DOUBLE)"}),
    ("customer", "c_custkey", {"c_acctbal": "CAST(c_acctbal AS DOUBLE)"}),
    ("part", "p_partkey", {"p_size": _SIZE, "p_retailprice": "CAST(p_retailprice AS DOUBLE)"}),
]


def _no_cores_sql(table: str, key: str, columns: dict[str, str]) -> str:
    """No interval, hence no core (null if there are intervals)."""
    scaled = ", ".join(f"({x} - min({x}) OVER ()) / (max({x}) OVER () - min({x}) OVER ()) AS {c}" for c, x in columns.items())
    ctes = hist_ctes(f"points AS (SELECT {key} AS id, {scaled} FROM {table})", list(columns)).replace("WITH ", f"WITH {_crit_sql()},\n", 1) + _MARK
    return f"SELECT * FROM ({ctes}\nSELECT '{table}' AS method, (SELECT count(*) FROM points) AS n, 0 AS k, 1.0::DOUBLE AS noise, 'cores' AS measure, CASE WHEN (SELECT count(*) FROM iv) = 0 THEN 0.0::DOUBLE END AS value)"


_EXPERIMENT_SQL = {"W9": _W9, "W10": _W10, "W11": " UNION ALL ".join(_no_cores_sql(*u) for u in _UNIFORM)}

for _w in ("W1", "W2", "W3", "W4", "W5_k3", "W5_k5", "W5_k7", "W6", "W7", "W8", "W9", "W10", "W11", "W12", "ablation"):
    query(f"experiment_{_w.lower()}", _EXPERIMENT_SQL.get(_w))(partial(_experiment, _w))


@query("poisson_drift")
def poisson_drift(spark, sf_dir):
    """For the sizes of lineitem and of its groups as expected numbers."""
    ship_package(spark)

    def run(batches):
        import pandas as pd

        for b in batches:
            yield pd.DataFrame([(float(n), *stats.poisson_drift(int(n))) for n in b["n"]], columns=["mu", "upper", "lower"])

    return group_sizes(spark, sf_dir).mapInPandas(run, "mu double, upper double, lower double")


# -- full-space references from the library -------------------------------------------------
@query("ref_kmeans")
def ref_kmeans(spark, sf_dir):
    """k-means over all attributes: every cluster has every attribute."""
    from pyspark.ml.clustering import KMeans
    from pyspark.ml.feature import VectorAssembler

    r = Run(spark, sf_dir)
    x = VectorAssembler(inputCols=r.attrs, outputCol="features").transform(r.points)
    model = KMeans(k=r.spec.k, seed=1, maxIter=20).fit(x)
    members = model.transform(x).select("id", F.col("prediction").alias("cluster"))
    table = Q.contingency(members, r.points.select("id", F.col("truth").alias("cluster")))
    every = {k: set(WIDTHS) for k in range(r.spec.k)}
    return r.table([("kmeans", Q.e4sc(table, every, {c: set(own) for c, own in enumerate(r.spec.clusters)}), Q.f1_objects(table))], "method string, e4sc double, f1 double")


def library_mixture(points: DataFrame, start: M.Mixture, iterations: int) -> M.Mixture:
    """The library's EM (on RDDs, the only form with an initial model) from ``start``."""
    from types import SimpleNamespace

    from pyspark.mllib.clustering import GaussianMixture
    from pyspark.mllib.linalg import Matrices, Vectors

    d, k = len(start.attrs), len(start.weights)
    parts = [SimpleNamespace(mu=Vectors.dense(m), sigma=Matrices.dense(d, d, c.T.ravel())) for m, c in zip(start.means, start.covs, strict=True)]
    first = SimpleNamespace(k=k, weights=[float(w) for w in start.weights], gaussians=parts)
    rows = points.select(*start.attrs).rdd.map(lambda r: Vectors.dense([float(v) for v in r]))
    made = GaussianMixture.train(rows, k, convergenceTol=0.0, maxIterations=iterations, initialModel=first)
    return M.Mixture(np.array(made.weights), np.stack([g.mu.toArray() for g in made.gaussians]), np.stack([g.sigma.toArray() for g in made.gaussians]), start.attrs)


@query("ref_mixture")
def ref_mixture(spark, sf_dir):
    """Three steps of EM from the cores, here and in the library."""
    r = Run(spark, sf_dir)
    iv, found = r.cores()
    rel = [r.attrs[a] for a in C.relevant_attrs(found, iv)]
    start = M.start(r.covered(iv, found), rel, len(found))
    ours, theirs = M.fit(r.points, start, r.n, 3, 0.0), library_mixture(r.points, start, 3)
    rows = [(k, float(ours.weights[k]), float(theirs.weights[k]), float(np.abs(ours.means[k] - theirs.means[k]).max()), float(np.abs(ours.covs[k] - theirs.covs[k]).max())) for k in range(len(found))]
    return r.table(rows, "component int, weight double, library_weight double, mean_diff double, cov_diff double")
