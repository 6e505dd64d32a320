"""Absent arcs added in the order of their draws, against brute force."""

import hashlib

import pytest

from walkcover.operators import graphs
from walkcover.plans import workloads


def draw(a, b):
    return int(hashlib.md5(f"{a}|{b}|42".encode()).hexdigest()[:8], 16) / 2**32


@pytest.mark.parametrize(("directed", "target"), [(True, 300), (True, 4000), (True, 10**6), (False, 500), (False, 10)])
def test_densify_by_brute_force(spark, directed, target):
    n = 70
    own = {(a, (a * 3 + 1) % n) for a in range(n)}
    own = {(a, b) for a, b in own if a != b}
    own = own if directed else own | {(b, a) for a, b in own}
    arcs = spark.createDataFrame([(a, b, 1.0) for a, b in own], "src bigint, dst bigint, weight double")
    g = graphs.Graph(spark.range(n), arcs, directed)
    absent = sorted((draw(a, b), a, b) for a in range(n) for b in range(n) if (a != b if directed else a < b) and (a, b) not in own)
    new = absent[: max(0, target - len(own)) // (1 if directed else 2)]
    want = {(a, b): 1.0 for a, b in own} | {(a, b): 1 + int(u * 10) for u, a, b in new}
    if not directed:
        want |= {(b, a): w for (a, b), w in want.items()}
    got = [(r["src"], r["dst"], r["weight"]) for r in graphs.densify(g, target).arcs.collect()]
    assert sorted(got) == sorted((a, b, float(w)) for (a, b), w in want.items())


def test_densify_holds_few_pairs(spark, monkeypatch):
    """Of 1.4 million pairs for 2,000 absent arcs, only pairs of small draws are joined and written."""
    held = []
    plain = graphs.cut
    monkeypatch.setattr(graphs, "cut", lambda df: (lambda out: held.append(out.count()) or out)(plain(df)))
    g = graphs.Graph(spark.range(1200), spark.range(1199).selectExpr("id as src", "id + 1 as dst", "1.0D as weight"), True)
    assert graphs.densify(g, 1199 + 2000).arcs.count() == 3199
    assert held and max(held) < 5000


def test_targets_share_the_draws_of_all_pairs(spark, monkeypatch):
    """The denser workload draws for all pairs once, on arrays, and not once for each share in a join of all nodes with all nodes."""
    calls = []
    monkeypatch.setattr(graphs, "_absent", lambda g, share, seed, plain=graphs._absent: calls.append(share) or plain(g, share, seed))
    g = graphs.Graph(spark.range(1, 201), spark.range(1, 200).selectExpr("id as src", "id + 1 as dst", "1.0D as weight"), True)
    monkeypatch.setattr(graphs, "g_user", lambda spark, d: g)
    assert sorted(r["arcs"] for r in workloads.QUERIES["w11_denser_graphs"](spark, "").collect()) == [199 + 49, 199 + 199]
    assert len(calls) == 1
