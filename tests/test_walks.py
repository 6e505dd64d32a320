"""The walk methods against the fixtures, each other and the definition."""

import random

import pytest
from pyspark.sql import functions as F

from walkcover.operators import bounds, expand, graphs, greedy, hitting, matrix, measures, models, rankers, sampling

EDGES = [(1, 2, 1.0), (1, 3, 2.0), (2, 3, 1.0), (3, 6, 3.0), (4, 6, 1.0), (5, 6, 1.0), (6, 7, 1.0)]
COSTS = {
    "probability": [3.25, 3.333333, 2.347222, 1, 1, 0, 1],
    "uniform": [3.583333, 3.583333, 2.888889, 1, 1, 0, 1],
    "cost": [4, 4, 3.666667, 1, 1, 0, 1],
}
SEEDS = {
    "probability": [(6, 16.069444), (1, 6.041667), (2, 1.888889)],
    "uniform": [(6, 14.944444), (1, 6.75), (2, 2.305556)],
    "cost": [(6, 13.333333), (3, 7.041667), (1, 3.625)],
}
CEILING = {"probability": [9.240741, 7.305556, 15.592593, 5.888889, 5.888889, 18.333333, 5.888889], "uniform": [9.138889, 9.138889, 12.208333, 6.708333, 6.708333, 17.833333, 6.708333]}


@pytest.fixture(scope="module")
def seven(spark):
    return graphs.graph(spark.createDataFrame(EDGES, "src bigint, dst bigint, weight double"))


@pytest.fixture(scope="module")
def star(spark):
    return graphs.graph(spark.createDataFrame([(0, k, 1.0) for k in range(1, 11)], "src bigint, dst bigint, weight double"))


def values(df, name="cost"):
    return [round(r[name], 6) for r in df.orderBy("id").collect()]


def picks(df):
    return [(r["id"], round(r["margin"], 6)) for r in df.orderBy("rank").collect()]


@pytest.mark.parametrize("model", models.MODELS)
def test_costs_agree_with_each_other(seven, model):
    t, n = greedy.prepare(seven, 4, model)
    assert values(hitting.cost_vector(t, [6], 4, n)) == COSTS[model]
    assert values(models.enumerated_cost(t, [6], 4)) == COSTS[model]
    if model != "cost":
        assert values(hitting.cost_recursive(t, [6], 4, n)) == COSTS[model]
        assert values(hitting.cost_from_starts(t, [6], 4, n.select("id"))) == COSTS[model]
        assert values(matrix.cost_matrix(t, [6], 4, n)) == COSTS[model]


@pytest.mark.parametrize("model", models.MODELS)
def test_greedy_variants_choose_the_same(seven, model):
    assert picks(greedy.vector_greedy(seven, 3, 4, model)) == SEEDS[model]
    assert picks(greedy.bounded_greedy(seven, 3, 4, model, batch=8)) == SEEDS[model]
    if model == "probability":
        assert picks(greedy.recursive_greedy(seven, 3, 4, model)) == SEEDS[model]
        assert picks(greedy.lazy_greedy(seven, 3, 4, model, batch=8)) == SEEDS[model]
        assert picks(greedy.bounded_greedy(seven, 3, 4, model, batch=8, ceiling="round", local=True)) == SEEDS[model]


def test_later_margins_below_the_budget_still_count(seven):
    assert picks(greedy.vector_greedy(seven, 3, 4))[2][1] < 4


@pytest.mark.parametrize("model", ["probability", "uniform"])
def test_ceilings(seven, model):
    t, n = greedy.prepare(seven, 4, model)
    assert values(bounds.gain_ceiling(t, 4, n), "ceiling") == CEILING[model]
    slack = measures.ceiling_slack(seven, 4, model)
    assert slack.where("ceiling < gain - 1e-9").count() == 0


def test_star_hub(star):
    t, n = greedy.prepare(star, 2, "uniform")
    row = bounds.gain_ceiling(t, 2, n).where("id = 0").first()
    assert (row["ceiling"], row["rho"]) == (12.0, 1)
    assert picks(greedy.vector_greedy(star, 3, 2, "uniform")) == [(0, 12.0), (1, 1.0), (2, 1.0)]


def test_expansion(seven):
    assert expand.check_expansion(seven, [6], 4).first()["largest_difference"] < 1e-12
    assert expand.check_expansion(seven, [6], 4, 2).first()["largest_difference"] is not None
    size = expand.expansion_size(seven).first()
    wide = expand.unit_step_graph(seven)
    assert (size["nodes"], size["arcs"]) == (13, 20) == (wide.nodes.count(), wide.arcs.count())


def test_walk_measures(seven, spark):
    t, _ = greedy.prepare(seven, 4, "probability")
    c, _ = greedy.prepare(seven, 4, "cost")
    p = spark.createDataFrame([(1, [1, 3, 6])], "walk_id bigint, path array<bigint>")
    assert models.path_probability(p, t).first()["probability"] == pytest.approx(1 / 3)
    assert models.path_probability(p, c).first()["probability"] == pytest.approx(1 / 6)
    assert tuple(models.path_cost(p, c, 4).select("length", "cost").first()) == (2, 4)
    row = p.select(models.is_hitting_path("path", 6).alias("a"), models.is_hitting_path_set("path", [3, 6]).alias("b")).first()
    assert row["a"] and not row["b"]


def random_graph(spark, seed, directed=False, n=8):
    rng = random.Random(seed)
    e = [(i, j, float(rng.randint(1, 4))) for i in range(n) for j in range(n) if (i != j if directed else i < j) and rng.random() < 0.4]
    nodes = spark.createDataFrame([(i, "orig", str(i)) for i in range(n)], "id bigint, kind string, key string")
    return graphs.graph(spark.createDataFrame(e, "src bigint, dst bigint, weight double"), directed, nodes)


@pytest.mark.parametrize(("seed", "directed"), [(1, False), (2, True)])
def test_margins_and_updates_on_random_graphs(spark, seed, directed):
    g = random_graph(spark, seed, directed)
    for model in ("probability", "cost"):
        t, n = greedy.prepare(g, 5, model)
        lagged = model == "cost"
        costs = hitting.history(hitting.cost_frames(t, [2], 5, n, lagged))
        cands = n.where("id <> 2").select("id")
        base = hitting.objective(t, [2], 5, n, lagged=lagged).first()["gain"]
        full = {r["cand"]: r["gain"] - base for r in greedy.gains_with(t, n, [2], cands, 5, lagged).collect()}
        near = {r["cand"]: r["margin"] for r in bounds.local_margin(t, [2], cands, 5, costs).collect()}
        top = {r["id"]: r["ceiling"] for r in bounds.round_ceiling(t, [2], 5, n, lagged).collect()}
        assert near == pytest.approx(full) and all(top[i] >= full[i] - 1e-9 for i in full)
        new = bounds.update_history(costs, t, [2], 4, 5).withColumnRenamed("value", "x")
        want = hitting.history(hitting.cost_frames(t, [2, 4], 5, n, lagged))
        assert new.join(want, ["id", "b"]).agg(F.max(F.abs(F.col("x") - F.col("value")))).first()[0] < 1e-12


def test_first_arrivals_give_the_gain(seven):
    t, n = greedy.prepare(seven, 4, "probability")
    z = bounds.first_arrivals(t, 6, 4, n).collect()
    assert 28 - sum(r["t"] * r["arrivals"] for r in z) == pytest.approx(16.069444, abs=1e-6)
    assert sum(r["arrivals"] for r in z) == pytest.approx(6)


def test_edge_cases(spark, seven):
    assert greedy.vector_greedy(seven, 0, 4).count() == 0
    assert greedy.vector_greedy(seven, 9, 2).count() == 7
    sink = graphs.graph(spark.createDataFrame([(1, 2, 1.0)], "src bigint, dst bigint, weight double"), True)
    t, n = greedy.prepare(sink, 3, "probability")
    assert values(hitting.cost_vector(t, [1], 3, n)) == [0.0, 3.0]
    with pytest.raises(ValueError):
        models.transitions(sink, sink="error")
    bad = spark.createDataFrame([(1, 2, 0.0), (1, 3, -1.0), (1, 4, 2.0)], "src bigint, dst bigint, weight double")
    assert graphs.check_arcs(bad).count() == 2
    t, n = greedy.prepare(seven, 1, "probability")
    assert values(hitting.cost_vector(t, [6], 1, n)) == [1, 1, 1, 1, 1, 0, 1]
    assert hitting.objective(t, [], 1, n).first()["gain"] == 0


def test_ratio_and_sampling(seven):
    assert measures.greedy_ratio(seven, 2, 4).first()["ratio"] >= 1 - 2.718281828**-1
    t, n = greedy.prepare(seven, 4, "probability")
    a, b = sampling.simulate_walks(t, n, 20, 4), sampling.simulate_walks(t, n, 20, 4)
    assert a.exceptAll(b).isEmpty()
    assert measures.sampling_error(seven, [6], 4, 400).first()["rmse"] < 0.3


def test_cost_without_budget(star):
    t, n = greedy.prepare(star, 2, "uniform")
    got = values(hitting.cost_unbounded(t, [0], n))
    assert got == [0.0] + [1.0] * 10


def test_rankings(star):
    assert rankers.ids(rankers.degree_rank(star, 3)) == [0, 1, 2]
    total = rankers.pagerank(star).agg(F.sum("score")).first()[0]
    assert total == pytest.approx(1.0)
    assert rankers.ids(rankers.solo_gain_rank(star, 2, 2, "uniform")) == [0, 1]


def test_sweeps_have_no_python_and_no_product(seven):
    t, n = greedy.prepare(seven, 4, "probability")
    plan = hitting.cost_vector(t, [6], 4, n, lagged=False)._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Cartesian" not in plan and "NestedLoop" not in plan
