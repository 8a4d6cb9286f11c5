"""URL filter: pattern rules indexed by their rarest literal token.

Every rule is a host and a path prefix (it fits the host and its subdomains) or a
regular expression over the whole URL. A rule's literal tokens are the runs of
``[0-9a-z%_]`` that are delimited on both sides wherever the rule matches, so a URL that
the rule fits must have each of them among its own tokens. The rule is filed under the
one that is rarest in the URL table (counted over all rows); a URL's tokens fetch
candidate rules, and only those run their regular expressions. Rules without such a
token always run.

Of the fitting host/path rules the longest wins; a tie goes to the smaller rule. Where
none fits, the regular-expression rules decide (block before allow), and a URL that no
rule fits is allowed.

Edge cases: a null URL, or one without ``://``, has empty host and path, fits no
host/path rule and is allowed; empty tables give no rows; repeated rows are judged each;
extra columns are ignored. The rules are broadcast in slices of at most
``MAX_RULE_BYTES`` of names, each a written pass that carries the best rule so far along.
A task compiles a rule's regular expression when a URL first fetches it.
"""

from __future__ import annotations

import re
from collections import defaultdict
from collections.abc import Iterator
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from projclust.session import ship_package, written

_TOKEN = re.compile(r"[0-9a-z%_]+")
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
_FOLD = str.maketrans(UPPER, LOWER)
MAX_RULE_BYTES = 64 << 20


@dataclass(frozen=True)
class Rule:
    """A host/path rule (``pattern`` empty) or a regular expression over the URL, which
    names in ``literals`` the tokens that any match is sure to contain."""

    verdict: str
    host: str = ""
    path: str = ""
    pattern: str = ""
    literals: tuple[str, ...] = ()

    @property
    def name(self) -> str:
        return self.pattern or self.host + self.path

    def tokens(self) -> list[str]:
        if self.pattern:
            return list(self.literals)
        host = _TOKEN.findall(self.host)
        # the last token of the path is open: the URL's path may go on
        path = _TOKEN.findall(re.sub(r"[0-9a-z%_]+$", "", self.path.translate(_FOLD)))
        return host + path

    def regex(self) -> str:
        if self.pattern:
            return self.pattern
        return r"(?s)(?:(?!://).)*://(?:[^/?#]*\.)?" + re.escape(self.host) + r"(?![^/?#])" + re.escape(self.path)


def split_url(url: F.Column | str = "url") -> tuple[F.Column, F.Column]:
    """Host (A-Z lower-cased) and path columns of a URL."""
    c = F.col(url) if isinstance(url, str) else url
    at = F.instr(c, "://")
    rest = F.when(at > 0, F.substring(c, at + 3, F.length(c))).otherwise(F.lit(""))
    rest = F.coalesce(rest, F.lit(""))
    return F.translate(F.regexp_extract(rest, r"^[^/?#]*", 0), UPPER, LOWER), F.regexp_extract(rest, r"^[^/?#]*([^?#]*)", 1)


def token_counts(urls: DataFrame, tokens: list[str], url: str = "url") -> dict[str, int]:
    """How many tokens of all URLs equal each of the given ones (as many rows as tokens)."""
    if not tokens:
        return {}
    own = F.explode(F.regexp_extract_all(F.translate(F.col(url), UPPER, LOWER), F.lit(r"([0-9a-z%_]+)")))
    wanted = urls.sparkSession.createDataFrame([(x,) for x in tokens], "token string")
    found = urls.select(own.alias("token")).join(F.broadcast(wanted), "token", "left_semi").groupBy("token").count()
    return {r["token"]: r["count"] for r in found.collect()}


class RuleIndex:
    """Rules by their rarest token."""

    def __init__(self, rules: list[Rule], counts: dict[str, int]):
        self.by_token: dict[str, list[int]] = defaultdict(list)
        self.always: list[int] = []
        self.rules = rules
        self.compiled: dict[int, re.Pattern] = {}
        for i, rule in enumerate(rules):
            tokens = rule.tokens()
            if tokens:
                self.by_token[min(tokens, key=lambda t: (counts.get(t, 0), t))].append(i)
            else:
                self.always.append(i)

    def _fits(self, i: int, url: str) -> bool:
        if i not in self.compiled:
            self.compiled[i] = re.compile(self.rules[i].regex())
        own = self.compiled[i]
        return bool(own.search(url) if self.rules[i].pattern else own.match(url))

    def fitting(self, url: str, host: str) -> list[Rule]:
        at = url.find("://")
        folded = (url[: at + 3] + host + url[at + 3 + len(host) :]) if at >= 0 else url
        tokens = set(_TOKEN.findall(folded.translate(_FOLD)))
        some = [i for t in tokens if t in self.by_token for i in self.by_token[t]] + self.always
        return [self.rules[i] for i in some if self._fits(i, folded)]


def best(fit: list[Rule]) -> Rule | None:
    """The longest host/path rule of those that fit, the smaller name on ties."""
    return min((r for r in fit if not r.pattern), key=lambda r: (-len(r.name), r.name), default=None)


def rule_slices(rules: list[Rule], most: int) -> list[list[Rule]]:
    """The rules in runs of at most ``most`` bytes of names (one rule at least)."""
    out, size = [[]], 0
    for r in rules:
        own = len(r.name.encode())
        if out[-1] and size + own > most:
            out.append([])
            size = 0
        out[-1].append(r)
        size += own
    return out


def judge_urls(pages: DataFrame, rules: list[Rule], key: str = "page_id", url: str = "url", rule_bytes: int = MAX_RULE_BYTES) -> DataFrame:
    """``key, host, path, rule, verdict, n_fitting``: one row for each row of ``pages``."""
    spark = pages.sparkSession
    ship_package(spark)
    host, path = split_url(url)
    state = {"rule": "string", "plain": "string", "blocked": "boolean", "n_fitting": "bigint"}
    start = [F.lit(None).cast("string"), F.lit(None).cast("string"), F.lit(False), F.lit(0).cast("bigint")]
    rows = pages.select(F.col(key).alias("k"), F.col(url).alias("u"), host.alias("host"), path.alias("path"), *[c.alias(n) for c, n in zip(start, state, strict=True)])
    ddl = f"k {dict(pages.dtypes)[key]}, u string, host string, path string, " + ", ".join(f"{n} {t}" for n, t in state.items())
    slices = rule_slices(rules, rule_bytes)
    for number, part in enumerate(slices):
        shared = spark.sparkContext.broadcast((part, token_counts(pages, sorted({t for r in part for t in r.tokens()}), url)))

        def run(batches: Iterator[pa.RecordBatch], shared=shared) -> Iterator[pa.RecordBatch]:
            index = RuleIndex(*shared.value)
            for b in batches:
                out = []
                for u, h, rule, plain, blocked, n in zip(*(b[c].to_pylist() for c in ("u", "host", *state)), strict=True):
                    fit = index.fitting(u or "", h)
                    top = best(fit)
                    if top and (rule is None or (-len(top.name), top.name) < (-len(rule), rule)):
                        rule, plain = top.name, top.verdict
                    out.append((rule, plain, blocked or any(r.pattern and r.verdict == "block" for r in fit), n + len(fit)))
                made = [pa.array(c, t) for c, t in zip(zip(*out, strict=True) if out else [()] * 4, (pa.string(), pa.string(), pa.bool_(), pa.int64()), strict=True)]
                yield pa.RecordBatch.from_arrays([b["k"], b["u"], b["host"], b["path"], *made], ["k", "u", "host", "path", *state])

        rows = rows.mapInArrow(run, ddl)
        if number < len(slices) - 1:
            rows = written(rows, "judged-urls")
            shared.destroy()
    verdict = F.coalesce("plain", F.when(F.col("blocked"), "block").otherwise("allow"))
    return rows.select(F.col("k").alias(key), "host", "path", "rule", verdict.alias("verdict"), "n_fitting")
