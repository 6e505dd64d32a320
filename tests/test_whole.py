"""Results that must be whole at any size: no line too common, no row past a limit, no graph too large to grow."""

from collections import Counter
from itertools import combinations

from pyspark.sql import functions as F

from walkcover.operators import graphs
from walkcover.plans import catalogue


def test_documents_with_a_very_common_line_stay_linked(spark):
    common, rare = "a line that very many documents hold", "a line that only two documents hold"
    texts = {k: f"{common}\nown text of {k}" for k in range(60)}
    texts[7] += f"\n{rare}\n{rare}"
    texts[9] += f"\n{rare}"
    docs = spark.createDataFrame([*texts.items(), (7, texts[7]), (None, common)], "doc_id bigint, text string")
    held = {}
    for r in graphs.doc_line_graph(docs).arcs.where("src % 2 = 0").collect():
        held.setdefault(r["dst"], []).append(r["src"] // 2)
    want = Counter(combinations(range(60), 2)) + Counter([(7, 9)])
    assert Counter(p for ids in held.values() for p in combinations(sorted(ids), 2)) == want
    pairs = graphs.co_occurrence(graphs.shared_lines(docs), "line", "doc_id")
    assert {(r["src"], r["dst"]): r["weight"] for r in pairs.collect()} == want


def test_every_row_has_its_place(spark):
    rows = [(k, None if k % 7 == 0 else k % 5, None if k % 11 == 0 else float(k * 37 % 50)) for k in range(400)]
    df = spark.createDataFrame(rows, "id bigint, a int, b double").repartition(3)
    got = graphs.places(df, F.desc_nulls_last("a"), F.asc_nulls_first("b"), F.asc("id")).orderBy("place").collect()
    want = sorted(rows, key=lambda r: (r[1] is None, -(r[1] or 0), r[2] is not None, r[2] or 0, r[0]))
    assert [(r["id"], r["place"]) for r in got] == [(r[0], n) for n, r in enumerate(want, 1)]


def test_the_sort_returns_all_orders(spark):
    got = catalogue.queries()["rel_sort_all"](spark, "/root/testdata/sf0.001")
    assert got.count() == spark.read.parquet("/root/testdata/sf0.001/orders.parquet").count() > 100


def test_larger_graphs_grow_too(spark):
    n = 160
    arcs = spark.createDataFrame([(a, b, 1.0) for a in range(n) for b in range(n) if a != b and (a + b) % 3], "src bigint, dst bigint, weight double")
    g = graphs.graph(arcs, directed=True)
    m = g.arcs.count()
    absent = n * (n - 1) - m
    assert m > 16_000
    for share in (0.25, 1.0):
        own = graphs.denser(g, share).arcs
        assert own.count() == own.select("src", "dst").distinct().count() == m + int(share * min(m, absent))


def test_the_denser_workload_counts_its_arcs(spark, monkeypatch):
    arcs = spark.createDataFrame([(a, b, 1.0) for a in range(1, 131) for b in range(1, 131) if a != b], "src bigint, dst bigint, weight double").where("src < 129 or dst < 100")
    monkeypatch.setattr(graphs, "g_user", lambda spark, d: graphs.graph(arcs, directed=True))
    rows = catalogue.queries()["w11_denser_graphs"](spark, "").collect()
    m, absent = arcs.count(), 130 * 129 - arcs.count()
    assert m > 16_000 and [r["arcs"] for r in rows] == [m + absent // 4, m + absent]
