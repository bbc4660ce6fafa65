"""Every registered query of the placement engine with an SQL twin, against DuckDB on the smallest tables."""

import duckdb
import pytest

from colocate.plans import catalogue

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="module")
def con(sf):
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"create view {t} as select * from '{sf}/{t}.parquet'")
    return c


def rows(data, columns):
    order = sorted(range(len(columns)), key=lambda i: columns[i])
    return sorted(tuple(repr(round(r[i], 6) if isinstance(r[i], float) else r[i]) for i in order) for r in data)


@pytest.mark.parametrize("name", sorted(catalogue.oracle_sql()))
def test_query_equals_its_sql(spark, sf, con, name):
    df = catalogue.queries()[name](spark, sf)
    result = con.execute(catalogue.oracle_sql()[name])
    columns = [c[0] for c in result.description]
    assert sorted(columns) == sorted(df.columns)
    assert rows(df.collect(), df.columns) == rows(result.fetchall(), columns)


def test_claims_hold_in_direction(spark):
    """Min-hash keeps more neighbors, cuts fewer links and compresses better than round robin at every cluster size."""
    from colocate.plans import workloads as W
    from colocate.sources import records as R

    d = "/root/testdata/sf0.01"
    kept = {(r.policy, r.machines): r.retention for r in W.neighborhoods(R.doc_tokens(spark, d), (4, 8, 32), 100).collect()}
    assert all(kept["minhash", n] > kept["round_robin", n] for n in (4, 8, 32))
    assert kept["minhash", 4] > kept["minhash", 32] and kept["round_robin", 4] > kept["round_robin", 32]
    cut = {(r.policy, r.machines): r.percent_cut for r in W.cuts(W._line_records(spark, d), R.line_graph(spark, d), (4, 8)).collect()}
    assert all(cut["minhash", n] < cut["round_robin", n] / 2 for n in (4, 8))
    ratio = {(r.policy, r.machines): r for r in W.compression(R.page_links(spark, d), (8,)).collect()}
    assert ratio["minhash", 8].ratio_data > ratio["round_robin", 8].ratio_data and ratio["minhash", 8].ratio_lz > ratio["round_robin", 8].ratio_lz
