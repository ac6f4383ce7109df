"""The closure's size by layers: odd keys, many blocks, and no pairs written."""

import random

import duckdb
import numpy as np
import pytest

from lakecatalog.operators import layers
from lakecatalog.plans import registry
from lakecatalog.sources import staging

COLUMNS = {"lineitem": "l_suppkey long, l_partkey long, l_orderkey long", "orders": "o_orderkey long, o_custkey long", "customer": "c_custkey long, c_nationkey int", "nation": "n_nationkey int, n_regionkey int"}


def _tables(spark, folder, seed, nulls, far):
    r = random.Random(seed)
    some = lambda n, k=1: None if nulls and r.random() < 0.05 else (r.randrange(n) - 2) * k
    rows = {
        "lineitem": [(some(12), some(30, far), some(60)) for _ in range(240)],
        "orders": [(some(55), some(25, far)) for _ in range(70)],
        "customer": [(some(24, far), some(6)) for _ in range(26)],
        "nation": [(some(7), some(3)) for _ in range(7)],
    }
    for t, schema in COLUMNS.items():
        spark.createDataFrame(rows[t], schema).write.parquet(f"{folder}/{t}.parquet")
    con = duckdb.connect()
    for t in COLUMNS:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{folder}/{t}.parquet/*.parquet'")
    return con


@pytest.mark.parametrize(("seed", "nulls", "far", "block"), [(1, False, 1, 1 << 18), (2, False, 10**15, 20), (3, True, 1, 20)])
def test_star_size_of_odd_tables(spark, tmp_path, monkeypatch, seed, nulls, far, block):
    monkeypatch.setattr(layers, "BLOCK", block)
    con = _tables(spark, str(tmp_path), seed, nulls, far)
    want = con.execute(registry.oracle_sql()["closure_star_size"]).fetchall()
    assert [tuple(r) for r in registry.queries()["closure_star_size"](spark, str(tmp_path)).select("n_pairs", "n_src", "n_dst").collect()] == want


def test_star_size_writes_no_pairs(spark, sf):
    before = len(staging.MADE)
    (n,) = (r["n_pairs"] for r in registry.queries()["closure_star_size"](spark, sf).collect())
    made = [spark.read.parquet(f).count() for f in staging.MADE[before:]]
    assert 20 * sum(made) < n


@pytest.mark.parametrize("held", [1, 7, 1 << 18])
def test_composed_pairs_come_once(monkeypatch, held):
    monkeypatch.setattr(layers, "HELD", held)
    r = np.random.default_rng(held)
    mid, src = layers._distinct(r.integers(0, 9, 60), r.integers(-4, 40, 60))
    to, via = layers._distinct(r.integers(0, 20, 50), r.integers(0, 11, 50))
    want = sorted({(t, s) for t, v in zip(to, via) for m, s in zip(mid, src) if m == v})
    assert [(t, s) for ts, ss in layers.composed(mid, src, via, to) for t, s in zip(ts, ss)] == want
    assert layers.n_composed(mid, src, via, to) == len(want)
