"""Array sweeps against sweeps by joins."""

import pytest

from walkcover.operators import block, graphs, greedy
from walkcover.functions.draws import hash_weights


@pytest.mark.parametrize("model", ["probability", "cost"])
def test_array_sweeps_equal_joins(spark, monkeypatch, model):
    arcs = spark.createDataFrame([(a, (a * k + 1) % 13 + 100, float(k)) for a in range(100, 112) for k in (1, 2, 5) if a != (a * k + 1) % 13 + 100], "src bigint, dst bigint, weight double").coalesce(1)
    g = graphs.graph(arcs, directed=True)
    g = graphs.Graph(g.nodes, hash_weights(g.arcs, 1, 3), True) if model == "cost" else g
    trans, nodes = (graphs.cut(x.coalesce(1)) for x in greedy.prepare(g, 3, model))
    sets = spark.createDataFrame([(c, s) for c in range(100, 113) for s in {c, 105}], "cand bigint, seed bigint").coalesce(1)
    want = {r["cand"]: r["gain"] for r in greedy.set_gains(trans, nodes, sets, 3, model == "cost").collect()}
    held = block.hold(trans, nodes)
    monkeypatch.setattr(block, "BLOCK_VALUES", 100)
    got = {r["cand"]: r["gain"] for r in greedy.set_gains(trans, nodes, sets, 3, model == "cost", held).collect()}
    assert got == {c: pytest.approx(x) for c, x in want.items()} and len(got) == 13
    monkeypatch.setattr(block, "ARCS_HELD", 3)
    assert block.hold(trans, nodes) is None
