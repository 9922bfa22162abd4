"""Every query with a twin, on the smallest tables; the others must run."""

import duckdb
import pytest

import __spark_entry__ as entry_module

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
OWN = [n for n in entry_module.core.QUERIES | entry_module.surround.QUERIES]
#: A spread over all groups; the rest is compared by the driver.
SOME = [n for k, n in enumerate(sorted(OWN)) if k % 2 == 0]


@pytest.fixture(scope="module")
def twin(small):
    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{small}/{t}.parquet')")
    return con


def plain(v):
    return round(v, 6) if isinstance(v, float) else v


@pytest.mark.parametrize("name", SOME)
def test_twin(spark, small, twin, name):
    df = entry_module.queries()[name](spark, small)
    columns = sorted(df.columns)
    got = sorted((tuple(plain(r[c]) for c in columns) for r in df.collect()), key=str)
    if name not in entry_module.oracle_sql():
        return
    rel = twin.sql(entry_module.oracle_sql()[name])
    at = [rel.columns.index(c) for c in sorted(rel.columns)]
    assert columns == sorted(rel.columns)
    assert got == sorted((tuple(plain(r[k]) for k in at) for r in rel.fetchall()), key=str)


def test_entry(spark):
    assert set(entry_module.entry(spark).columns) == {"cluster_id", "n_files", "n_links", "total_bytes", "avg_pct_bp", "kind"}


def test_partitioned_and_whole_runs_agree(spark, small):
    q = entry_module.queries()
    a, b = q["links_whole_graph"](spark, small), q["links_partitioned"](spark, small)
    assert a.exceptAll(b).count() == b.exceptAll(a).count() == 0
