"""Adjacency text: every arc is written once and read once, wherever the text is cut."""

import os

import duckdb
import pytest

from walkcover.plans import catalogue
from walkcover.session import ship
from walkcover.sources import connector, tables

DATA = "/root/testdata/sf0.001"


@pytest.mark.skipif(not os.path.isdir(DATA), reason="no tables here")
def test_the_query_carries_all_of_a_given_table(spark):
    got = sorted(map(tuple, catalogue.queries()["src_adjacency_text"](spark, DATA).select("src", "dst", "weight").collect()))
    con = duckdb.connect()
    con.sql(f"create view lineitem as select * from '{DATA}/lineitem.parquet'")
    assert got == sorted(con.sql(f"select src, dst, weight from ({catalogue.oracle_sql()['src_adjacency_text']})").fetchall())
    assert len(got) == con.sql("select count(distinct (l_orderkey, l_partkey)) from lineitem").fetchall()[0][0] > 3


def test_every_arc_comes_back(spark, tmp_path):
    hub = [(7, e, float(e % 3)) for e in range(-60, 60)]
    odd = [(-4, 2**40, 0.1), (2**62, 5, 1e300), (5, 5, 1.0), (5, 6, None), (5, 8, -0.5), (9, 1, 2.0), (9, 1, 3.5), (None, 1, 1.0), (1, None, 1.0)]
    where = f"{tmp_path}/a text"
    tables.write_adjacency(spark.createDataFrame(hub + odd, "src bigint, dst bigint, weight double").repartition(3), where, ends=10)
    want = sorted([*hub, *odd[:3], (5, 6, 1.0), odd[4], (9, 1, 5.5)])
    assert sum(len(x.read_bytes().splitlines()) for x in (tmp_path / "a text").glob("part-*")) == 12 + 4  # node 7 has twelve ranges of ten ends, the others one each
    for split in ("7", "64", "1000000"):
        assert sorted(map(tuple, tables.adjacency(spark, f"file:{where}", split=split).collect())) == want


def test_no_arc_at_all(spark, tmp_path):
    tables.write_adjacency(spark.createDataFrame([], "src bigint, dst bigint, weight double"), f"{tmp_path}/none")
    assert tables.adjacency(spark, f"{tmp_path}/none").collect() == []


def test_each_line_lies_in_one_span(tmp_path, monkeypatch):
    (tmp_path / "_SUCCESS").write_text("")
    (tmp_path / "x.txt").write_bytes(b"1: 2=2.5 3\r\n\n  \n2: 3=4\n40:\n1: 9")
    (tmp_path / "y.txt").write_bytes(b"5: 6\n")
    monkeypatch.setattr(connector, "BATCH_ARCS", 2)
    for size in range(1, 50):
        got = [tuple(r.values()) for s in connector.spans(str(tmp_path), size) for b in connector.arcs_of(connector.lines_of(connector._opened(str(tmp_path))[0], *s)) for r in b.to_pylist()]
        assert got == [(1, 2, 2.5), (1, 3, 1.0), (2, 3, 4.0), (1, 9, 1.0), (5, 6, 1.0)]


def test_text_of_a_configuration(spark):
    ship(spark)
    spark.dataSource.register(connector.AdjacencyText)
    got = spark.read.format("walkcover_adjacency").option("lines", "1: 2=2.5 3\n\n2: 3=4").option("parts", "2").load()
    assert sorted(map(tuple, got.collect())) == [(1, 2, 2.5), (1, 3, 1.0), (2, 3, 4.0)]
