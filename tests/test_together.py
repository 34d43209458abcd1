"""Degrees and triangles come from lineitem, by their SQL and by hand."""

import __spark_entry__ as entry
import duckdb

DATA = "/root/testdata/sf0.001"


def write_lines(spark, path):
    rows = [(1, 1, 7), (1, 2, 8), (1, 3, 9), (1, 4, 7), (2, 1, 8), (2, 2, 9), (2, 4, 7), (3, 1, 5), (3, 1, 5), (3, 2, 5)]
    spark.createDataFrame(rows, "l_orderkey long, l_linenumber int, l_partkey long").write.parquet(f"{path}/lineitem.parquet")
    return str(path)


def test_small_orders(spark, tmp_path):
    d = write_lines(spark, tmp_path / "small")
    v = lambda part: part * 16 + 2
    assert {tuple(r) for r in entry.queries()["rmat_degree_8"](spark, d).collect()} == {(v(7), 1), (v(8), 2), (v(9), 1), (v(5), 2)}
    assert {tuple(r) for r in entry.queries()["static_triangles_rmat"](spark, d).collect()} == {(v(7), 1), (v(8), 1), (v(9), 1)}


def test_sql_on_the_given_table(spark):
    con = duckdb.connect()
    con.execute(f"CREATE VIEW lineitem AS SELECT * FROM '{DATA}/lineitem.parquet'")
    for name in ("rmat_degree_8", "static_triangles_rmat"):
        want = con.execute(entry.oracle_sql()[name]).fetchall()
        out = entry.queries()[name](spark, DATA)
        assert want and sorted(map(tuple, out.collect())) == sorted(want)
        con.execute(entry.oracle_sql()[name])
        assert [c[0] for c in con.description] == out.columns
