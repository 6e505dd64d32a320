"""Gains, walks and draws on arrays against sweeps by joins and brute force, without a cost vector for each candidate or a row for each visit."""

import hashlib

import numpy as np
import pytest

from walkcover.functions import digests
from walkcover.operators import block, graphs, greedy, rankers, sampling
from walkcover.plans import workloads


@pytest.fixture(scope="module")
def graph(spark):
    """With a node that has no arcs out, arcs both ways, and a loop."""
    arcs = {(a, (a * k + 1) % 17, float(k)) for a in range(16) for k in (1, 2, 5, 7)} | {(3, 3, 2.0), (1, 0, 1.0), (2, 1, 4.0)}
    frame = spark.createDataFrame([(a + 100, b + 100, w) for a, b, w in sorted(arcs)], "src bigint, dst bigint, weight double").coalesce(1)
    g = graphs.graph(frame, directed=True, keep_loops=True)
    return graphs.Graph(graphs.cut(g.nodes.coalesce(1)), graphs.cut(g.arcs.coalesce(1)), True)


@pytest.mark.parametrize(("model", "budget"), [("probability", 1), ("uniform", 2), ("probability", 4), ("uniform", 7)])
def test_gains_of_all_candidates(graph, monkeypatch, model, budget):
    own = greedy.ready(graph, budget, model)
    n = len(own.held.ids)
    swept = []
    monkeypatch.setattr(block, "costs", lambda held, sets, b, plain=block.costs: swept.append(len(sets)) or plain(held, sets, b))
    for seeds in ([], [105], [105, 116], [105, 116, 103]):
        left = own.nodes.where(~own.nodes["id"].isin(seeds))
        got = {r["cand"]: r["gain"] for r in greedy.gains_with(own.trans, own.nodes, seeds, left, budget, False, own.held).collect()}
        assert not swept
        sets = [[*seeds, int(i)] for i in own.held.ids if i not in seeds]
        want = dict(zip((s[-1] for s in sets), block.saved(own.held, sets, budget), strict=True))
        swept.clear()
        assert got == {c: pytest.approx(x, abs=1e-9) for c, x in want.items()} and len(got) == n - len(seeds)


@pytest.mark.parametrize("model", ["uniform", "probability"])
def test_walks_and_choices(spark, graph, monkeypatch, model):
    own = greedy.ready(graph, 5, model)
    monkeypatch.setattr(block, "WALKS_MOVED", 40)
    rows = block.walk(own.held, spark, 20, 5).collect()
    got = set()
    for r in rows:
        start = np.frombuffer(r["starts"], dtype=np.int32)
        path = np.frombuffer(r["path"], dtype=np.int32).reshape(4, len(start), 20)
        got |= {(int(own.held.ids[s]), w, h + 1, int(own.held.ids[path[h, i, w]])) for i, s in enumerate(start) for w in range(20) for h in range(4)}
    walks = graphs.cut(sampling.simulate_walks(own.trans, own.nodes, 20, 5).coalesce(2))
    assert got == {tuple(r) for r in walks.where("step > 0").collect()}
    for budget in (2, 5):
        index = graphs.cut(sampling.visit_index(walks.where(walks["step"] < budget)).coalesce(1))
        want = sampling.sampled_select(index, 4, budget, 20)
        monkeypatch.setattr(sampling, "simulate_walks", lambda *a: pytest.fail("a row for each visit"))
        found = sampling.sampled_greedy(graph, 4, budget, model, walks=20, own=own).orderBy("rank").collect()
        assert [r["id"] for r in found] == [i for i, _ in want]
        assert block.sampled_select(own.held, block.walk(own.held, spark, 20, 5), 4, 20, budget) == [(i, pytest.approx(m)) for i, m in want]
        monkeypatch.undo()


def test_pagerank(graph):
    want = {r["id"]: r["score"] for r in rankers.pagerank(graph, iterations=6).collect()}
    got = {r["id"]: r["score"] for r in rankers.pagerank(graph, iterations=6, own=greedy.ready(graph, 2, "probability")).collect()}
    assert got == {i: pytest.approx(x) for i, x in want.items()}


def test_draws_equal_md5(monkeypatch):
    monkeypatch.setattr(digests, "LANES", 3)
    heads, tails = ["0", "-7", "12", "99", "12345", str(-(2**63))], ["4", "17|2", "999", "1000", "8|3", str(2**63 - 1)]
    want = [[int(hashlib.md5(f"{a}|{b}|42".encode()).hexdigest()[:8], 16) for b in tails] for a in heads]
    assert digests.Tails(tails).draws(heads).tolist() == want


def test_rounds_of_choice_read_all_walks_at_once(spark, graph, monkeypatch):
    held = greedy.ready(graph, 3, "uniform").held
    paths = block.walk(held, spark, 20, 3)
    monkeypatch.setattr(type(paths), "toLocalIterator", lambda *a, **b: pytest.fail("one partition after the other"))
    assert len(block.sampled_select(held, paths, 2, 20, 3)) == 2


def test_budgets_share_walks_and_transitions(graph, monkeypatch):
    """Curves over several budgets write one set of transitions and the walks of the greatest budget."""
    written = []
    for module in (block, greedy):
        monkeypatch.setattr(module, "cut", lambda df, plain=module.cut: (lambda out: written.append(out.columns) or out)(plain(df)))
    rows = workloads.gain_rows(graph.nodes.sparkSession, "b", "g", graph, "uniform", ("degree", "sampled", "vector"), (2,), (2, 3, 4), count=False).collect()
    assert len(rows) == 9
    assert written.count(["starts", "path"]) == 1 and sum("p" in c for c in written) == 1
