"""Every registered query of the engine against its DuckDB oracle on the smallest tables."""

from pathlib import Path

import duckdb
import pytest

from semcloak import registry

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events embeddings".split()


@pytest.fixture(scope="module")
def con():
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    return c


def plain(v):
    return round(v, 9) if isinstance(v, float) else v if isinstance(v, bool | int) or v is None else str(v)


@pytest.mark.parametrize("name", sorted(registry.queries()))
def test_query(spark, con, name):
    df = registry.queries()[name](spark, SF)
    rows = df.collect()
    if name not in registry.oracle_sql():
        assert rows
        return
    rel = con.sql(registry.oracle_sql()[name])
    assert sorted(df.columns) == sorted(rel.columns)
    cols = sorted(df.columns)
    mine = sorted([tuple(plain(r[c]) for c in cols) for r in rows], key=str)
    theirs = sorted([tuple(plain(r[rel.columns.index(c)]) for c in cols) for r in rel.fetchall()], key=str)
    assert mine == theirs


def test_rows_without_supplier_and_outside_the_grid(spark, tmp_path):
    """Null is no mover; days before the first column's begin that divide to 0 are in it; the highest price lies above the last row."""
    con = duckdb.connect()
    odd = "l_orderkey % 3 = 0"
    con.execute(f"COPY (SELECT * REPLACE (CASE WHEN {odd} THEN NULL ELSE l_suppkey END AS l_suppkey, CASE WHEN l_orderkey % 7 = 0 THEN TIMESTAMP '1994-12-20' WHEN l_orderkey % 17 = 0 THEN TIMESTAMP '2003-01-01' ELSE l_shipdate END AS l_shipdate, CASE WHEN l_orderkey % 11 = 0 THEN 105000.0 WHEN l_orderkey % 34 = 0 THEN NULL ELSE l_extendedprice END AS l_extendedprice) FROM '{SF}/lineitem.parquet') TO '{tmp_path}/lineitem.parquet' (FORMAT parquet)")
    con.execute(f"COPY (FROM '{SF}/part.parquet') TO '{tmp_path}/part.parquet' (FORMAT parquet)")
    for t in ("lineitem", "part"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{tmp_path}/{t}.parquet'")
    for name in ("cg_lineitem", "p5_observed_lineitem"):
        rel = con.sql(registry.oracle_sql()[name])
        rows = registry.queries()[name](spark, str(tmp_path)).select(*rel.columns).collect()
        assert sorted(map(tuple, rows), key=str) == sorted(rel.fetchall(), key=str)


#: A given table that Spark's tasks read for a query.
READS = {
    "h1_hilbert": "lineitem",
    "h2_hilbert_inverse": "orders",
    "h3_adjacency": "lineitem",
    "m15_adjacent": "lineitem",
    "m16_merge": "lineitem",
    "q1_random": "lineitem",
    "c12_overlap": "events",
    "src_grid": "events",
    "src_grid_curve": "events",
    "u1_hilbert_sql": "lineitem",
    "w11": "events",
    "w12": "lineitem",
}


@pytest.mark.parametrize("name", READS)
def test_query_reads_a_given_table(spark, name):
    assert f"{READS[name]}.parquet" in {Path(f).name for f in registry.queries()[name](spark, SF).inputFiles()}
