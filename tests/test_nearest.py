"""Nearest neighbours against brute force, with copies, ties and several chunks."""

import numpy as np
from pyspark.sql import functions as F

from walkcover.operators import graphs, nearest


def test_nearest_by_brute_force(spark, monkeypatch):
    rng = np.random.default_rng(7)
    v = rng.normal(size=(90, 8)).astype(np.float32)
    v[40:60] = v[40] * 2
    rows = [(int(i * 7 % 90), [float(x) for x in v[i]]) for i in range(90)]
    frame = spark.createDataFrame(rows, "vec_id bigint, embedding array<float>")
    unit = {i: np.array(x) / np.sqrt(sum(y * y for y in x)) for i, x in rows}
    want = set()
    for i, x in unit.items():
        order = sorted((-round(sum(p * q for p, q in zip(x, y, strict=True)), 9), j) for j, y in unit.items() if j != i)
        want |= {(i, j) for _, j in order[:5]}
    for values in (1 << 22, 100):
        monkeypatch.setattr(nearest, "CHUNK_VALUES", values)
        monkeypatch.setattr(nearest, "BLOCK_VALUES", 300)
        got = graphs.knn(frame, 5)
        assert {(r["src"], r["dst"]) for r in got.collect()} == want
        # No join makes rows of all pairs.
        assert not any(x in got._jdf.queryExecution().toString() for x in ("NestedLoopJoin", "CartesianProduct", "Join Cross"))


def test_nearest_of_few_rows(spark):
    frame = spark.createDataFrame([(1, [1.0, 0.0]), (2, [0.0, 0.0]), (3, None)], "vec_id bigint, embedding array<float>")
    assert {(r["src"], r["dst"], r["weight"]) for r in graphs.knn(frame, 5).collect()} == {(1, 2, 0.0), (2, 1, 0.0)}
    assert graphs.knn(frame.where(F.lit(False)), 5).count() == 0


def test_graph_writes_its_edges_once(spark, monkeypatch):
    found = spark.createDataFrame([(1, 2, 0.5), (2, 1, 0.5), (2, 3, 0.9)], "src bigint, dst bigint, weight double")
    monkeypatch.setattr(graphs, "knn", lambda vectors, k: found.withColumn("weight", F.expr("weight + 0 * rand(1)")))
    g = graphs.knn_graph(found)
    assert "rand(" not in g.arcs._jdf.queryExecution().optimizedPlan().toString()
    assert {(r["src"], r["dst"], r["cost"]) for r in g.arcs.collect()} == {(1, 2, 10), (2, 1, 10), (2, 3, 1), (3, 2, 1)}
