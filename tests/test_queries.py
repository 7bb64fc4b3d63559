"""Every registered reference query against its SQL, at the smallest scale."""

import math

import duckdb
import pytest

from shapeclean.queries import ORACLES, QUERIES

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
#: Their expected values hold at the scale at which the driver compares.
AT_0_01 = {"enum_counts", "infer_structures", "infer_structures_shortint", "overfit_min_recall", "lineage_flights"}
SLOW = {"split_orders_agree", "split_cost_counts", "brute_force_agrees", "native_vs_search"}


def _cell(v):
    return None if isinstance(v, float) and math.isnan(v) else round(v, 5) if isinstance(v, float) else v


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for scale in ("sf0.001", "sf0.01"):
        con.execute(f'create schema "{scale}"')
        for t in TABLES:
            con.execute(f"create view \"{scale}\".{t} as select * from '/root/testdata/{scale}/{t}.parquet'")
    return con


@pytest.mark.parametrize("name", sorted(set(ORACLES) - SLOW))
def test_query(spark, duck, name):
    scale = "sf0.01" if name in AT_0_01 else "sf0.001"
    duck.execute(f'use "{scale}"')
    df = QUERIES[name](spark, f"/root/testdata/{scale}")
    cols = sorted(df.columns)
    got = sorted(repr(tuple(_cell(r[c]) for c in cols)) for r in df.collect())
    found = duck.execute(ORACLES[name])
    names = [x[0] for x in found.description]
    want = sorted(repr(tuple(_cell(dict(zip(names, r))[c]) for c in cols)) for r in found.fetchall())
    assert sorted(names) == cols
    assert got == want
