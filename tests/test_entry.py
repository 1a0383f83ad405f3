"""The driver contract: every oracle's query agrees with it on the small tables."""

import duckdb
import pytest

import __spark_entry__ as entry

SMALL = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
#: Networks that the smallest tables leave without a facility, and texts whose tests are elsewhere.
CHECKED = [q for q in entry.oracle_sql() if not q.startswith(("op", "greedy", "relief", "gained", "lost", "kept", "union_of", "edge_sizes_re"))]  # searches have tests of their own


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SMALL}/{t}.parquet'")
    return con


def plain(value):
    return round(value, 6) if isinstance(value, float) else float(value) if type(value).__name__ == "Decimal" else value


@pytest.mark.parametrize("name", CHECKED)
def test_query_equals_oracle(spark, duck, name):
    frame = entry.queries()[name](spark, SMALL)
    found = duck.execute(entry.oracle_sql()[name])
    columns = [c[0] for c in found.description]
    assert sorted(columns) == sorted(frame.columns)
    key = lambda row: tuple((v is None, str(v)) for v in row)
    want = sorted((tuple(map(plain, r)) for r in found.fetchall()), key=key)
    assert sorted((tuple(plain(r[c]) for c in columns) for r in frame.collect()), key=key) == want


def test_entry_runs(spark):
    assert entry.entry(spark).columns[:2] == ["round", "eid"]


def test_oracles_belong_to_queries():
    assert set(entry.oracle_sql()) <= set(entry.queries())
