"""Sources, draws, functions and a few registered queries against DuckDB at the smallest size."""

import os

import duckdb
import pandas as pd
import pytest

from walkcover.functions import draws, udfs
from walkcover.operators import graphs
from walkcover.plans import catalogue, workloads
from walkcover.sources import tables

DATA = "/root/testdata/sf0.001"
NAMES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
SOME = ["m22_cost_vector_probability", "m41_gain_ceiling_probability", "m66_densify", "b1_degree_user", "w10_expansion_delta", "rel_asof", "rel_interval", "rel_lateral_topk", "rel_setops", "st_tumbling", "st_late", "udf_map_draws", "udf_arrow_spent", "udtf_walk", "udtf_seeds", "rel_bucketed_arcs", "rel_observe", "a8_linear_fit"]


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for t in NAMES:
        con.sql(f"create view {t} as select * from '{DATA}/{t}.parquet'")
    return con


@pytest.mark.skipif(not os.path.isdir(DATA), reason="no tables here")
@pytest.mark.parametrize("name", SOME)
def test_query_equals_its_sql(spark, duck, name):
    got = catalogue.queries()[name](spark, DATA)
    want = duck.sql(catalogue.oracle_sql()[name])
    cols = sorted(got.columns)
    assert cols == sorted(want.columns)
    rows = sorted(map(str, (tuple(r[c] for c in cols) for r in got.collect())))
    order = [want.columns.index(c) for c in cols]
    assert rows == sorted(str(tuple(r[i] for i in order)) for r in want.fetchall())


def test_draw_is_portable(spark):
    row = spark.range(1).select(draws.unit_draw(*[__import__("pyspark").sql.functions.lit(x) for x in (7, 3, 2)]).alias("u")).first()
    assert row["u"] == 3896289097 / 2**32


@pytest.mark.parametrize("fmt", ["csv", "json", "orc", "parquet"])
def test_edge_list_round_trip(spark, tmp_path, fmt):
    arcs = spark.createDataFrame([(1, 2, 1.5), (2, 3, 2.0)], "src bigint, dst bigint, weight double")
    w = arcs.write.format(fmt)
    (w.option("header", True) if fmt == "csv" else w).save(f"{tmp_path}/a")
    assert sorted(map(tuple, tables.edge_list(spark, f"{tmp_path}/a", fmt).collect())) == [(1, 2, 1.5), (2, 3, 2.0)]


def test_edge_list_text(spark, tmp_path):
    (tmp_path / "e.txt").write_text("# comment\n1 2 0.5\n2\t3\n\n")
    assert sorted(map(tuple, tables.edge_list(spark, str(tmp_path)).collect())) == [(1, 2, 0.5), (2, 3, 1.0)]


def test_greedy_in_memory():
    e = pd.DataFrame([(a, b, w) for x, y, w in [(1, 2, 1.0), (1, 3, 2.0), (2, 3, 1.0), (3, 6, 3.0), (4, 6, 1.0), (5, 6, 1.0), (6, 7, 1.0)] for a, b in ((x, y), (y, x))], columns=["src", "dst", "weight"])
    got = udfs.greedy_on_arcs(e, 3, 4)
    assert got["id"].tolist() == [6, 1, 2] and got["margin"].round(6).tolist() == [16.069444, 6.041667, 1.888889]


def test_node_index_beyond_one_task(spark):
    keys = spark.range(200).selectExpr("lpad(cast(id as string), 4, '0') as key")
    small = {(r["id"], r["key"]) for r in graphs.index_nodes(keys).collect()}
    assert small == {(r["id"], r["key"]) for r in graphs.index_nodes(keys, small=10).collect()}


def test_work_terms():
    assert workloads.work("vector", 10, 40, 2, 4, 19, False) == (4 * 19 * 40, 20)
    assert workloads.work("bounded", 10, 40, 2, 4, 3, True) == ((4 * 3 + 4) * 40, 50)
    assert workloads.work("recursive", 10, 40, 2, 4, 19, False)[0] == 10 * 4 * 19 * 40
    assert workloads.work("sampled", 10, 40, 2, 4, 0, False) == workloads.work("sampled", 10, 4_000, 2, 4, 0, False)


def test_groups_by_arrow_equal_pandas(spark):
    arcs = spark.createDataFrame([(g, a, b, w) for g in ("x", "y") for a, b, w in [(1, 2, 1.0), (2, 1, 1.0), (2, 3, 4.0), (3, 2, 4.0)]], "g string, src bigint, dst bigint, weight double")
    a, b = (sorted(map(tuple, udfs.greedy_per_group(arcs, "g", 2, 4, arrow=x).collect())) for x in (False, True))
    assert a == b and len(a) == 4


def test_entry_has_a_twin_for_most_queries():
    q, o = catalogue.queries(), catalogue.oracle_sql()
    assert set(o) <= set(q) and len(o) > 0.85 * len(q)
