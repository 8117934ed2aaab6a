import __spark_entry__ as entry
from conftest import SF

from coreforest import catalog, workloads


def test_entry_and_names(spark):
    df = entry.entry(spark)
    assert df.columns == ["pivot", "k", "n", "m2", "b", "score"] and df.count() == 1
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_graphs_match_duckdb(spark):
    import duckdb
    from conftest import rows

    con = duckdb.connect()
    for t in workloads.TABLES:
        con.execute(f"create view {t} as select * from '{SF}/{t}.parquet'")
    for name in ("geo_hierarchy", "doc_line", "page_link", "user_cohour"):
        want = sorted(con.execute(workloads.duckdb_sql(name)).fetchall(), key=str)
        assert rows(workloads.edges(spark, SF, name)) == want, name
    for name in ("nodes__geo_hierarchy", "best_core_clustering__doc_line"):
        got = sorted(catalog.QUERIES[name](spark, SF).columns)
        assert got == sorted(c[0] for c in con.execute(catalog.ORACLES[name]).description)
