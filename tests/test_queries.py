"""Queries against their SQL in a second engine, on the smallest tables."""

import inspect
import os

import duckdb
import pytest

from orbitguard import queries as q
from orbitguard.operators import utility
from orbitguard.plans import experiments

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
SOME = ["graph_trade_network", "tdp_trade_network", "cell_stats", "triangles", "candidate_sizes", "ksym_edges_k5", "anon_cost_k10", "fsym_fraction", "backbone_vertices", "quotient_edges", "alloc_exact", "ks_degree", "path_length_dist", "resilience", "asof_events", "interval_events", "rollup_cells"]


@pytest.fixture(scope="module")
def other(sf):
    con = duckdb.connect()
    for t in TABLES:
        if os.path.exists(f"{sf}/{t}.parquet"):
            con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    return con


def plain(rows):
    return sorted(tuple(round(float(x), 6) if isinstance(x, float) else str(x) for x in r) for r in rows)


@pytest.mark.parametrize("name", SOME)
def test_equals_sql(spark, sf, other, name):
    got = q.queries()[name](spark, sf)
    columns = sorted(got.columns)
    want = other.sql(q.oracle_sql()[name])
    assert sorted(want.columns) == columns
    order = ", ".join(f'"{c}"' for c in columns)
    assert plain(got.select(*columns).collect()) == plain(other.sql(f"SELECT {order} FROM ({q.oracle_sql()[name]})").fetchall())


def test_cost_falls_and_power_is_bounded(spark, sf):
    curve = {(r.k, r.share): r.new_edges for r in q.queries()["hub_cost_curve"](spark, sf).collect()}
    for k in (5, 10):
        edges = [curve[k, s] for s in (0.0, 0.01, 0.02, 0.05, 0.1)]
        assert edges == sorted(edges, reverse=True)
    sweep = {r.k: r.new_edges for r in q.queries()["anon_cost_sweep"](spark, sf).collect()}
    assert sweep[1] == 0 and list(sweep[k] for k in (1, 2, 3, 5, 10)) == sorted(sweep.values())


def test_hub_utility_curve_is_whole(spark, sf, monkeypatch):
    asked = inspect.signature(experiments.hub_utility_curve)
    calls = []
    monkeypatch.setattr(experiments, "hub_utility_curve", lambda *a, **b: calls.append(asked.bind(*a, **b)) or spark.range(0))
    q.queries()["hub_utility_curve"](spark, sf)
    calls[0].apply_defaults()
    got = calls[0].arguments
    assert (got["ks"], got["shares"], got["samples"], got["pairs"]) == ((5, 10), (0.0, 0.01, 0.02, 0.05, 0.1), 100, 500)


def test_resilience_adaptive_refuses_large_graphs(spark):
    v = spark.range(5)
    e = spark.createDataFrame([(0, 1), (1, 2), (3, 4)], "src long, dst long")
    assert utility.resilience_adaptive(v, e, 1, 5, 3) == [0.6, 0.4]
    for most in ((4, 3), (5, 2)):
        with pytest.raises(ValueError):
            utility.resilience_adaptive(v, e, 1, *most)


@pytest.mark.parametrize("name", ["degree", "backbone_vertices"])
def test_each_call_reads_its_tables(spark, sf, tmp_path, name):
    """What an earlier query of the session has built from the same path is not used again."""
    for t in ("customer", "supplier", "lineitem"):
        (tmp_path / f"{t}.parquet").symlink_to(f"{sf}/{t}.parquet")
    before = {r.id for r in q.queries()[name](spark, str(tmp_path)).collect()}
    (tmp_path / "lineitem.parquet").unlink()
    spark.read.parquet(f"{sf}/lineitem.parquet").filter("l_quantity < 50").write.parquet(str(tmp_path / "lineitem.parquet"))
    after = {r.id for r in q.queries()[name](spark, str(tmp_path)).collect()}
    assert any(i % 16 == 4 for i in before) and after and not any(i % 16 == 4 for i in after)
