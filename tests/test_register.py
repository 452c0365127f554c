"""Queries of the register against their SQL, on the smallest tables."""

import duckdb
import pandas as pd
import pytest

from planrank import registry

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
#: One of each kind; the driver compares all of them.
NAMES = [
    *(f"kbest_{r}_native" for r in ("ps", "ue", "vl", "cs", "db", "op", "cv", "pg", "dense")),
    *(n for n in registry.SQL if n.startswith(("kbest_small", "kbest_ps", "cursor", "descendants", "fold", "relay", "merge", "weights", "quantity", "selective", "stored", "sql", "stream", "pairs", "plan_", "ties_small", "kbest_by", "counters"))),
    "op_join_asof",
    "op_join_interval",
    "op_udtf",
    "op_agg_cube",
]


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    return con


def plain(frame):
    frame = frame[sorted(frame.columns)].astype(object)
    return sorted(tuple("" if pd.isna(x) else str(x).removesuffix(".0") for x in row) for row in frame.itertuples(index=False))


@pytest.mark.parametrize("name", NAMES)
def test_equals_sql(spark, duck, name):
    got, want = registry.QUERIES[name](spark, SF).toPandas(), duck.sql(registry.SQL[name]).df()
    assert sorted(got.columns) == sorted(want.columns)
    assert plain(got) == plain(want)


def test_no_query_reads_a_slice():
    """Relations are read whole: only the small comparisons, whose methods bear a few lists, and three users who run out of plans are named so."""
    cut = {n for n, q in registry.SQL.items() if " x WHERE object_id < " in q or "o_custkey % 5" in q or "WHERE object_id = 0" in q or "ORDER BY 1 LIMIT 3)" in q}
    assert cut <= {n for n in registry.SQL if n.startswith(("kbest_small", "ties_small", "capacitated_small"))} | {"selective_ue_exhaust"}
