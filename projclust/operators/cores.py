"""Cluster cores: candidate signatures, proofs, maximal and redundancy filters."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass, field
from functools import reduce
from itertools import combinations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from projclust.functions.stats import expected_given, expected_uniform, is_significant
from projclust.operators.intervals import Interval
from projclust.operators.support import Signature


@dataclass(frozen=True)
class Core:
    items: Signature
    support: int
    expected: float
    ratio: float


@dataclass
class Proofs:
    """What a run of the core search did."""

    supports: dict[Signature, int] = field(default_factory=dict)
    proven: set[Signature] = field(default_factory=set)
    candidates: int = 0
    levels: int = 0
    rounds: int = 0


class TooManyCandidates(RuntimeError):
    pass


def join_level(level: Sequence[Signature], intervals: Sequence[Interval], allowed: set[Signature] | None = None) -> list[Signature]:
    """Signatures one longer: pairs that share all but the last interval, on different
    attributes, all of whose one-shorter parts are in ``allowed`` (default: the level)."""
    known = set(level) if allowed is None else allowed
    by_head: dict[Signature, list[int]] = {}
    for s in level:
        by_head.setdefault(s[:-1], []).append(s[-1])
    out = []
    for head, lasts in by_head.items():
        for a, b in combinations(sorted(lasts), 2):
            if intervals[a].attr != intervals[b].attr:
                s = (*head, a, b)
                if all(p in known for p in combinations(s, len(s) - 1)):
                    out.append(s)
    return sorted(out)


def join_level_df(spark: SparkSession, level: DataFrame, attrs_of: dict[int, int]) -> DataFrame:
    """The same join as a query over ``items array<int>``: a self equi-join on the shared
    head, then a semi-join count of the shorter parts. Used above ``t_gen`` pairs."""
    attr = F.create_map(*[x for k, v in attrs_of.items() for x in (F.lit(k), F.lit(v))])
    head = F.slice("items", 1, F.size("items") - 1)
    side = level.select(head.alias("head"), F.element_at("items", -1).alias("last"))
    a, b = side.alias("a"), side.alias("b")
    pair = a.join(b, F.col("a.head") == F.col("b.head")).where("a.last < b.last").where(attr[F.col("a.last")] != attr[F.col("b.last")])
    made = pair.select(F.concat(F.col("a.head"), F.array(F.col("a.last"), F.col("b.last"))).alias("items"))
    part = F.explode(F.transform(F.sequence(F.lit(1), F.size("items")), lambda k: F.concat(F.slice("items", F.lit(1), k - 1), F.slice("items", k + 1, F.size("items"))))).alias("part")
    met = made.select("items", part).join(level.select(F.col("items").alias("part")), "part", "left_semi").groupBy("items").count()
    return met.where(F.col("count") == F.size("items")).select("items")


def join_pairs_df(spark: SparkSession, level: Sequence[Signature], intervals: Sequence[Interval], tasks: int) -> list[Signature]:
    """The pair-index form: index ranges of all pairs dealt to ``tasks``, signatures
    broadcast, duplicates dropped. Kept for comparison with the prefix join."""
    from projclust.session import ship_package

    ship_package(spark)
    k = len(level)
    shared = spark.sparkContext.broadcast((list(level), [i.attr for i in intervals]))

    def run(batches):
        import pandas as pd

        sigs, attr = shared.value
        for pdf in batches:
            out = set()
            for x in pdf["id"]:
                i, j = divmod(int(x), k)
                if i < j:
                    s = tuple(sorted({*sigs[i], *sigs[j]}))
                    if len(s) == len(sigs[i]) + 1 and len({attr[q] for q in s}) == len(s):
                        out.add(s)
            yield pd.DataFrame({"items": [list(s) for s in out]})

    made = spark.range(0, k * k, numPartitions=max(1, tasks)).mapInPandas(run, "items array<int>").dropDuplicates(["items"])
    known = set(level)
    found = (tuple(r["items"]) for r in made.collect())
    return sorted(s for s in found if all(p in known for p in combinations(s, len(s) - 1)))


def passes(sig: Signature, supports: dict[Signature, int], intervals: Sequence[Interval], n: int, alpha: float, theta: float, expectation: str = "conditional", method: str = "gauss") -> bool:
    """The growth condition: for each interval, the signature has more points than the
    one without it lets expect; a missing shorter signature means not proven."""
    own = supports.get(sig)
    if own is None:
        return False
    if expectation == "global":
        return is_significant(own, expected_uniform(n, [intervals[k].width for k in sig]), alpha, theta, method)
    for i, k in enumerate(sig):
        rest = sig[:i] + sig[i + 1 :]
        base = supports.get(rest) if rest else n
        if base is None or not is_significant(own, expected_given(base, intervals[k].width), alpha, theta, method):
            return False
    return True


def check_definition(sig: Signature, supports: dict[Signature, int], intervals, n: int, alpha: float, theta: float, method: str = "gauss") -> bool:
    """The definition in full: every sub-signature passes too (verification only)."""
    return all(passes(p, supports, intervals, n, alpha, theta, "conditional", method) for q in range(1, len(sig) + 1) for p in combinations(sig, q))


def collect_levels(level: list[Signature], intervals: Sequence[Interval], t_c: int) -> list[list[Signature]]:
    """Levels generated from unproven candidates: stops when a level is empty, or when
    more than ``t_c`` are collected and the level grew."""
    levels, total = [level], len(level)
    while level:
        new = join_level(level, intervals)
        if not new:
            break
        levels.append(new)
        total += len(new)
        if total > t_c and len(new) > len(level):
            break
        level = new
    return levels


def grow(intervals: Sequence[Interval], counter, n: int, alpha: float = 1e-2, theta: float = 0.35, expectation: str = "conditional", method: str = "gauss", t_c: int = 0, max_candidates: int | None = 2_000_000, joiner=join_level) -> Proofs:
    """Level-wise search; with ``t_c`` several levels are proved in one call of the
    counter. Proven are signatures that pass and all of whose shorter parts are proven,
    so the result doesn't depend on ``t_c``."""
    out = Proofs(supports={(): n})
    level: list[Signature] = [(k,) for k in range(len(intervals))]
    while level:
        batch = collect_levels(level, intervals, t_c) if t_c else [level]
        flat = [s for x in batch for s in x]
        out.candidates += len(flat)
        if max_candidates is not None and out.candidates > max_candidates:
            raise TooManyCandidates(f"{out.candidates} candidates; raise theta or alpha's strictness")
        out.supports.update(zip(flat, counter.counts(flat), strict=True))
        out.rounds += 1
        for x in batch:
            out.levels += 1
            for s in x:
                parts = all(p in out.proven for p in combinations(s, len(s) - 1)) if len(s) > 1 else True
                if parts and passes(s, out.supports, intervals, n, alpha, theta, expectation, method):
                    out.proven.add(s)
        last = [s for s in batch[-1] if s in out.proven]
        level = joiner(last, intervals)
    return out


def extendable(proofs: Proofs, sigs: Sequence[Signature], intervals: Sequence[Interval], counter, alpha: float, theta: float, method: str) -> set[Signature]:
    """Those of ``sigs`` to which some single interval can be added such that the support
    is significantly above what the signature alone lets expect of that interval. The
    added interval is the only one tested, so the extension needn't be proven."""
    longer = {(s, k): tuple(sorted((*s, k))) for s in sigs for k, i in enumerate(intervals) if all(intervals[x].attr != i.attr for x in s)}
    unknown = sorted(set(longer.values()) - proofs.supports.keys())
    supports = proofs.supports | dict(zip(unknown, counter.counts(unknown) if unknown else [], strict=True))
    return {s for (s, k), e in longer.items() if is_significant(supports[e], expected_given(supports[s], intervals[k].width), alpha, theta, method)}


def maximal(proofs: Proofs, intervals: Sequence[Interval], n: int, mode: str = "superset", counter=None, alpha: float = 1e-2, theta: float = 0.35, method: str = "gauss") -> list[Core]:
    """Proven signatures without a proven extension. ``definition``: to which no single
    interval of the whole list can be added with a passing test of that interval
    (``extendable``; ``counter`` gives the supports that the search didn't count)."""
    sigs = sorted(proofs.proven)
    covered = {p for s in sigs for p in combinations(s, len(s) - 1)}
    keep = [s for s in sigs if s not in covered]
    if mode == "definition":
        more = extendable(proofs, keep, intervals, counter, alpha, theta, method)
        keep = [s for s in keep if s not in more]
    out = []
    for s in keep:
        expected = expected_uniform(n, [intervals[k].width for k in s])
        out.append(Core(s, proofs.supports[s], expected, proofs.supports[s] / expected if expected else 0.0))
    return sorted(out, key=lambda c: (-c.ratio, c.items))


def drop_redundant(cores: Sequence[Core]) -> list[Core]:
    """Without cores whose intervals all occur in strictly more interesting cores."""
    out, union, i = [], set(), 0
    ordered = sorted(cores, key=lambda c: (-c.ratio, c.items))
    while i < len(ordered):
        j = i
        while j < len(ordered) and ordered[j].ratio == ordered[i].ratio:
            j += 1
        out += [c for c in ordered[i:j] if not set(c.items) <= union]
        for c in ordered[i:j]:
            union |= set(c.items)
        i = j
    return out


def relevant_attrs(cores: Sequence[Core], intervals: Sequence[Interval]) -> list[int]:
    return sorted({intervals[k].attr for c in cores for k in c.items})


def cover(points: DataFrame, cores: Sequence[Core], intervals: Sequence[Interval], attrs: list[str]) -> DataFrame:
    """Adds ``cover``: an entry for each core, its number if its support set holds the
    point and null if not. Plain predicates, so it stays within generated code."""
    from projclust.operators.support import inside_all

    flags = [F.when(inside_all(c.items, intervals, attrs), F.lit(k)) for k, c in enumerate(cores)]
    return points.withColumn("cover", F.array(*flags) if flags else F.array().cast("array<int>"))


def cover_count(k: int) -> Column:
    """Number of cores, of ``k``, that hold the point."""
    return reduce(lambda a, b: a + b, [F.col("cover")[i].isNotNull().cast("int") for i in range(k)], F.lit(0))


def first_cover(k: int) -> Column:
    """The first core (the most interesting one) that holds the point."""
    return F.coalesce(*[F.col("cover")[i] for i in range(k)]) if k else F.lit(None).cast("int")


def memberships(covered: DataFrame) -> DataFrame:
    """A row, with ``cluster``, for each core that holds a point."""
    return covered.withColumn("cluster", F.explode("cover")).where("cluster is not null")
