"""Point sets: normalising, dithering, wide / array / long forms."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from projclust.functions.stats import bins_cuberoot


def as_number(df: DataFrame, name: str) -> Column:
    """Any numeric, boolean, date or timestamp column as a double."""
    kind = dict(df.dtypes)[name]
    c = F.col(name)
    if kind in ("timestamp", "timestamp_ntz"):
        return F.unix_micros(c.cast("timestamp")).cast("double") / 1e6
    if kind == "date":
        return F.unix_date(c).cast("double") * 86400
    return c.cast("double")


def bounds_of(df: DataFrame, attrs: list[str]) -> dict[str, tuple[float, float]]:
    """Smallest and largest value of each attribute, in one pass."""
    clean = {a: F.when(~F.isnan(as_number(df, a)), as_number(df, a)) for a in attrs}
    row = df.agg(*[f(c).alias(f"{k}_{a}") for a, c in clean.items() for k, f in (("lo", F.min), ("hi", F.max))]).first()
    return {a: (row[f"lo_{a}"] or 0.0, row[f"hi_{a}"] or 0.0) for a in attrs}


def normalise(df: DataFrame, attrs: list[str], id_col: str, bounds: dict[str, tuple[float, float]] | None = None, nulls: str = "drop", degenerate: float = 0.0) -> DataFrame:
    """``id`` and the attributes mapped to [0, 1]. Nulls and NaN: ``drop`` the row, set
    the attribute to its ``min``, or ``error``. A constant attribute is ``degenerate``."""
    bounds = bounds or bounds_of(df, attrs)
    columns = []
    for a in attrs:
        lo, hi = bounds[a]
        x = as_number(df, a)
        x = F.when(~F.isnan(x), x)
        if nulls == "error":
            x = F.coalesce(x, F.raise_error(F.lit(f"null in {a}")).cast("double"))
        y = (x - F.lit(lo)) / F.lit(hi - lo) if hi > lo else F.when(x.isNotNull(), F.lit(degenerate))
        columns.append((F.coalesce(y, F.lit(0.0)) if nulls == "min" else y).alias(a))
    out = df.select(F.col(id_col).alias("id"), *columns)
    return out.dropna(subset=attrs) if nulls == "drop" else out


def dither(df: DataFrame, col: str, step: float, key: str, seed: int = 0) -> DataFrame:
    """Adds uniform noise within a discrete column's grid cell, from a hash of the key."""
    u = F.conv(F.substring(F.md5(F.concat(F.col(key).cast("string"), F.lit(f":{col}:{seed}"))), 1, 8), 16, 10).cast("bigint") / 4294967296.0
    return df.withColumn(col, F.col(col).cast("double") + step * u)


def to_array(df: DataFrame, attrs: list[str]) -> DataFrame:
    return df.select("id", F.array(*attrs).alias("x"))


def to_wide(df: DataFrame, attrs: list[str]) -> DataFrame:
    return df.select("id", *[F.col("x")[i].alias(a) for i, a in enumerate(attrs)])


def to_long(df: DataFrame, attrs: list[str]) -> DataFrame:
    return df.unpivot("id", attrs, "attr_name", "x").select("id", F.substring("attr_name", 2, 9).cast("int").alias("attr"), "x")


def bin_of(x: Column, m: int) -> Column:
    """Bin 1..m of a value: intervals ``(lo, hi]``, zero in the first."""
    return F.greatest(F.lit(1), F.ceil(x * F.lit(m))).cast("int")


def iqr_bins(df: DataFrame, attrs: list[str], n: int, accuracy: int = 10_000) -> list[int]:
    """Bins of each attribute from its own spread: bins as wide as twice the interquartile
    range over the cube root of n. Quartiles are approximate (one pass, bounded buffers);
    an attribute whose quartiles agree gets the cube root of n."""
    row = df.agg(*[f.alias(f"{k}{j}") for j, a in enumerate(attrs) for k, f in (("q", F.percentile_approx(a, [0.25, 0.75], accuracy)), ("s", F.max(a) - F.min(a)))]).first()
    out = []
    for j in range(len(attrs)):
        iqr = row[f"q{j}"][1] - row[f"q{j}"][0] if row[f"q{j}"] else 0.0
        out.append(max(1, math.ceil(row[f"s{j}"] / (2 * iqr) * n ** (1 / 3))) if iqr > 0 else bins_cuberoot(n))
    return out


def block_of(key: Column, blocks: int) -> Column:
    """Deterministic block of a row, whatever the partitioning."""
    return F.pmod(F.conv(F.substring(F.md5(F.concat(key.cast("string"), F.lit(":block"))), 1, 8), 16, 10).cast("bigint"), F.lit(blocks)).cast("int")
