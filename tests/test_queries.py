"""Every registered query of the clustering engine against its DuckDB twin, or for rows."""

from __future__ import annotations

import datetime
import decimal
import math

import pytest

from projclust import registry

ORACLES = registry.oracle_sql()
#: Run below with smaller grids; the least numbers of rows (seven measures a run).
GRIDS = {"W1": 30, "W2": 7, "W3": 14, "W5_k3": 35, "W6": 70, "W7": 5, "ablation": 48}
SLOW = {f"experiment_{w.lower()}" for w in GRIDS} | {"experiment_w5_k5", "experiment_w5_k7", "experiment_w4", "ref_kmeans", "ref_mixture"}
ROWS_ONLY = sorted(set(registry.queries()) - set(ORACLES) - SLOW)


def plain(v):
    if hasattr(v, "item"):
        v = v.item()
    if v is None or isinstance(v, float) and math.isnan(v):
        return None
    if isinstance(v, decimal.Decimal):
        v = float(v)
    if isinstance(v, float):
        return float(f"{v:.9g}")
    return v.isoformat() if isinstance(v, datetime.date | datetime.datetime) else v


@pytest.mark.parametrize("name", sorted(ORACLES))
def test_against_sql(spark, duck, sf_dir, name):
    df = registry.queries()[name](spark, sf_dir)
    want = duck.sql(ORACLES[name])
    columns = sorted(df.columns)
    assert sorted(want.columns) == columns
    at = [want.columns.index(c) for c in columns]
    got = sorted((tuple(plain(r[c]) for c in columns) for r in df.collect()), key=repr)
    assert got == sorted((tuple(plain(r[i]) for i in at) for r in want.fetchall()), key=repr)


@pytest.mark.parametrize("name", ROWS_ONLY)
def test_gives_rows(spark, sf_dir, name):
    df = registry.queries()[name](spark, sf_dir)
    assert df.columns and df.count() > 0


@pytest.mark.parametrize("name", sorted(GRIDS))
def test_experiments_on_small_grids(spark, sf_dir, name, monkeypatch):
    from projclust.plans import experiments as E

    monkeypatch.setattr(E, "CLUSTERS", (3,))
    monkeypatch.setattr(E, "NOISE", (0.1,))
    monkeypatch.setattr(E, "THETAS", (0.2, 0.35))
    rows = E.run(name, spark, sf_dir).collect()
    assert len(rows) >= GRIDS[name]
    assert all(0 <= r["value"] <= 1 for r in rows if r["measure"] == "e4sc")
    if name == "W7":
        assert rows[-1]["method"] == "median of best" and rows[-1]["value"] in (0.2, 0.35)
    if name == "ablation":
        cores = {r["method"]: r["value"] for r in rows if r["measure"] == "clusters"}
        assert cores["no redundancy filter"] >= cores["all changes"] and cores["levels collected"] == cores["all changes"]


def test_entry(spark):
    import __spark_entry__ as entry

    assert entry.entry(spark).count() > 0
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_core_counts_over_the_threshold(spark, sf_dir):
    """Poisson alone finds at least as many cores; the filtered combined test is stable."""
    rows = registry.queries()["experiment_w4"](spark, sf_dir.replace("0.001", "0.01")).collect()
    value = {(r["method"], r["measure"]): r["value"] for r in rows}
    for (m, what), v in value.items():
        if m == "combined" and "filtered" in what:
            assert v == 5
        if m == "combined" and "filtered" not in what:
            assert value["poisson", what] >= v
