"""The experiment workloads over the given tables. Each returns rows of one shape; seconds are left to the bench, so that results repeat."""

from __future__ import annotations

from contextlib import nullcontext
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.draws import hash_weights, unit_draw_sql
from ..operators import bounds, expand, graphs, greedy, measures, rankers, sampling
from ..operators.graphs import Graph
from ..operators.hitting import cost_vector, _is_lagged
from ..operators.models import transitions
from ..session import cut
from . import oracle as O
from .queries import B, nation, r6, sampled_ctes, slack_sql, walk_ctes

QUERIES: dict = {}
ORACLES: dict[str, str] = {}

RESULT = "workload string, graph string, model string, method string, k int, b int, delta double, m_arcs bigint, n bigint, gain_avg double, evaluations bigint, rows_joined bigint, rows_shuffled bigint, arcs_by_terms bigint"
#: What the gain curves are compared by; the rest of a row is work and size.
CURVE = ("workload", "graph", "model", "method", "k", "b", "gain_avg")
#: Walks from each node; the published number.
SAMPLED = sampling.WALKS
#: Grids of the given tables' small graphs; the published ones are k = 20..100 and B = 2..10.
KS, BS = (2, 4, 6), (2, 4, 6)
#: Nodes of the growing subgraphs.
GROWING = (100, 200)


def query(name: str, sql: str | None = None):
    def add(fn):
        QUERIES[name] = fn
        if sql is not None:
            ORACLES[name] = sql
        return fn

    return add


def graph_of(spark: SparkSession, d: str, name: str, model: str) -> Graph:
    """A named graph; for the cost model with drawn costs 1..10, but for the vector graph, which has costs of its own."""
    if name == "nation":
        return nation(spark, d, model)
    g = graphs.GRAPHS[name](spark, d)
    return Graph(g.nodes, hash_weights(g.arcs, 1, 10), g.directed) if model == "cost" and "cost" not in g.arcs.columns else g


def seeds_by(method: str, g: Graph, k: int, budget: int, model: str, own: greedy.Ready | None = None) -> DataFrame:
    """A seeds frame by method name; rankings and samples are scored exactly. ``own`` transitions are shared by methods and swept as arrays where they are held, and no joined rows are counted."""
    if method == "degree":
        return greedy.rescore(g, rankers.ids(rankers.degree_rank(g, k)), budget, model, own)
    if method == "pagerank":
        return greedy.rescore(g, rankers.ids(rankers.pagerank_rank(g, k, own=own)), budget, model, own)
    if method == "random":
        return greedy.rescore(g, rankers.ids(rankers.random_rank(g, k)), budget, model, own)
    if method == "sampled":
        return sampling.sampled_greedy(g, k, budget, model, walks=SAMPLED, own=own)
    fn = {"recursive": greedy.recursive_greedy, "vector": greedy.vector_greedy, "lazy": greedy.lazy_greedy, "bounded": greedy.bounded_greedy}[method]
    return fn(g, k, budget, model, **({"batch": 32} if method in ("lazy", "bounded") else {}), **({"own": own} if method != "recursive" else {}))


def work(method: str, n: int, m: int, k: int, budget: int, evaluations: int, lagged: bool) -> tuple[int, int]:
    """(arcs touched, rows of state). The sampler touches an arc for each hop and holds every visit; rankings read the arcs once."""
    if method == "sampled":
        return n * SAMPLED * budget, n * SAMPLED * budget
    if method in ("degree", "random", "pagerank"):
        return m * (20 if method == "pagerank" else 1), n
    return measures.work_counters(method, n, m, k, budget, evaluations)["arcs_touched"], n * (budget + 1 if lagged else 2)


def gain_rows(spark: SparkSession, workload: str, name: str, g: Graph, model: str, methods: tuple[str, ...], ks: tuple[int, ...], bs: tuple[int, ...], each: bool = False, count: bool = True) -> DataFrame:
    """A row for each method, k and B. Greedy choices for the greatest k hold those for every smaller one; with ``each`` every k has a run of its own.

    With ``count``, rows_joined and rows_shuffled are counted while the method runs; arcs_by_terms is what its published cost term says.
    """
    g = Graph(cut(g.nodes), cut(g.arcs), g.directed)
    n, size = g.nodes.count(), g.arcs.agg(F.count("*").alias("m"), F.avg("cost" if "cost" in g.arcs.columns else F.lit(1.0)).alias("delta")).first()
    own = None if count else greedy.ready(g, max(bs), model)
    out = []
    for budget in bs:
        for m in methods:
            for run in ks if each else (max(ks),):
                meter = measures.Meter(spark) if count else None
                with meter or nullcontext():
                    rows = seeds_by(m, g, run, budget, model, own).orderBy("rank").collect()
                for k in (run,) if each else ks:
                    have = rows[: min(k, len(rows))]
                    asked = sum(r["evaluations"] for r in have)
                    terms = work(m, n, size["m"], k, budget, asked, model == "cost")[0]
                    out.append((workload, name, model, m, k, budget, size["delta"], size["m"], n, round(have[-1]["gain"] / n, 6) if have else 0.0, asked, *((meter.rows_joined, meter.rows_shuffled) if meter else (None, None)), int(terms)))
    return spark.createDataFrame(out, RESULT)


def gains_sql(workload: str, graph: str, model: str, method: str, ks: tuple[int, ...], budget: int) -> str:
    """Gains by k of a method's own choice of seeds, scored exactly."""
    k = max(ks)
    order = "picks AS MATERIALIZED (SELECT CAST(row_number() OVER (ORDER BY {} DESC, id) AS INTEGER) rank, id FROM {} QUALIFY rank <= " + str(k) + ")"
    if method == "degree":
        text = O.rescored(graph, model, order.format("deg", "(SELECT src id, count(*) deg FROM arcs GROUP BY src)"), k, budget)
    elif method == "random":
        text = O.rescored(graph, model, order.format(unit_draw_sql("id"), "nodes"), k, budget)
    elif method == "pagerank":
        text = O.rescored(graph, model, O.pagerank(graph, 20)[len(O.base(graph)) + 2 :] + ",\n" + order.format("round(score, 9)", "pr"), k, budget)
    elif method == "sampled":
        text = O.rescored(graph, model, sampled_ctes(k, budget, SAMPLED), k, budget)
    else:
        text = O.greedy(graph, model, k, budget)
    head, rows = text.rsplit("\n", 1)
    return f"{head},\nres AS ({rows}) SELECT '{workload}' AS workload, '{graph}' AS graph, '{model}' AS model, '{method}' AS method, CAST(rank AS INTEGER) AS k, CAST({budget} AS INTEGER) AS b, round(gain / (SELECT count(*) FROM nodes), 6) AS gain_avg FROM res WHERE rank IN ({', '.join(map(str, ks))})"


def curves(name: str, label: str, graph: str, model: str, methods: tuple[str, ...], ks: tuple[int, ...], bs: tuple[int, ...]) -> None:
    """Gain curves with their DuckDB twin, method by method."""
    sql = " UNION ALL ".join(f"SELECT * FROM ({gains_sql(label, graph, model, m, ks, b)})" for b in bs for m in methods)
    query(name, sql)(lambda spark, d: gain_rows(spark, label, graph, graph_of(spark, d, graph, model), model, methods, ks, bs, count=False).select(*CURVE))


def measured(name: str, label: str, graph: str, model: str, methods: tuple[str, ...], ks: tuple[int, ...], bs: tuple[int, ...]) -> None:
    """Evaluations and counted rows, each k in a run of its own."""
    query(name)(lambda spark, d: gain_rows(spark, label, graph, graph_of(spark, d, graph, model), model, methods, ks, bs, each=True))


for _m in ("probability", "cost", "uniform"):
    curves(f"w02_gain_k_{_m}", "gain_k", "nation", _m, ("bounded",), (2, 4), (B,))
_RANKED, _EXACT = ("degree", "pagerank", "random", "sampled"), ("vector", "lazy", "bounded")
curves("w02_methods_probability", "gain_k", "nation", "probability", (*_RANKED, "vector", "bounded"), KS, (6,))
curves("w02_methods_user", "gain_k", "user", "probability", ("degree", "pagerank", "sampled", "vector", "bounded"), (2, 4, 6), (B,))
curves("w03_methods_cost", "gain_k", "nation", "cost", ("degree", "sampled", "vector", "bounded"), KS, (6,))
curves("w04_gain_b_probability", "gain_b", "nation", "probability", ("degree", "pagerank", "sampled", "vector", "bounded"), (2,), BS)
curves("w05_gain_b_cost", "gain_b", "nation", "cost", ("degree", "sampled", "vector", "bounded"), (2,), BS)
curves("w12_uniform_gain", "uniform_gain_k", "user", "uniform", ("degree", "sampled", "vector", "bounded"), (2, 4, 6), (B,))
curves("w13_uniform_gain_b", "uniform_gain_b", "user", "uniform", ("degree", "sampled", "vector", "bounded"), (3,), (2, 4, 6))
curves("w20_adverts", "adverts", "page", "probability", ("degree", "bounded"), (2,), (B,))
measured("w06_evaluations_k", "time_k", "nation", "probability", (*_EXACT, "sampled"), (1, 2), (B,))
measured("w07_evaluations_k_cost", "time_k", "nation", "cost", _EXACT, (1, 2), (B,))
measured("w08_evaluations_b", "time_b", "nation", "probability", ("vector", "bounded", "sampled"), (2,), (2, 4))
measured("w09_evaluations_b_cost", "time_b", "nation", "cost", ("vector", "bounded"), (2,), (2, 4))
measured("w14_uniform_evaluations_k", "uniform_time_k", "nation", "uniform", ("vector", "bounded", "sampled"), (1, 2), (B,))
measured("w15_uniform_evaluations_b", "uniform_time_b", "nation", "uniform", ("vector", "bounded", "sampled"), (2,), (2, 4))
measured("w19_base_stations", "stations", "vec", "cost", ("bounded",), (1,), (B,))


_IMPROVED = " UNION ALL ".join(f"SELECT * FROM ({gains_sql('improvement', 'nation', 'probability', m, (1, 3), B)})" for m in ("degree", "pagerank", "random", "bounded"))


@query("a2_improvement", f"WITH all_gains AS MATERIALIZED ({_IMPROVED}) SELECT x.method AS base, x.k, round(y.gain_avg / x.gain_avg - 1, 4) AS improvement FROM all_gains x JOIN all_gains y ON x.k = y.k AND y.method = 'bounded' WHERE x.method <> 'bounded'")
def _(spark, d):
    """How much more the bounded greedy saves than each ranking, by k."""
    g = graph_of(spark, d, "nation", "probability")
    rows = gain_rows(spark, "improvement", "nation", g, "probability", ("degree", "pagerank", "random", "bounded"), (1, 3), (B,), count=False).collect()
    own = {r["k"]: r["gain_avg"] for r in rows if r["method"] == "bounded"}
    return spark.createDataFrame([(r["method"], r["k"], round(measures.improvement(own[r["k"]], r["gain_avg"]), 4)) for r in rows if r["method"] != "bounded"], "base string, k int, improvement double")


@query("a7_speedup")
def _(spark, d):
    """Work of the slower methods over that of the bounded greedy, in rows that their joins put out, as counted; recursion pays once for each start."""
    g = graph_of(spark, d, "nation", "probability")
    rows = {r["method"]: r["rows_joined"] for r in gain_rows(spark, "speedup", "nation", g, "probability", ("recursive", "vector", "bounded"), (2,), (B,)).collect()}
    return spark.createDataFrame([(m, rows[m], round(measures.speedup(rows[m], rows["bounded"]), 6)) for m in ("recursive", "vector", "bounded")], "method string, rows_joined bigint, ratio double")


@query("a8_linear_fit", O.base("part_r") + ",\npts AS (" + " UNION ALL ".join(f"SELECT {x} AS delta, sum(c) AS arcs FROM (SELECT {O.costs_sql(1, 2 * x - 1)} AS c FROM arcs)" for x in (3, 5, 7, 9)) + ")\nSELECT round(regr_slope(arcs, delta) / (SELECT count(*) FROM arcs), 6) AS slope_per_arc, round(regr_r2(arcs, delta), 6) AS r2 FROM pts")
def _(spark, d):
    """Arcs of the expansion against the mean cost: a straight line whose slope is the number of arcs."""
    g = graphs.g_part_r(spark, d)
    arcs = cut(g.arcs)
    points = reduce(DataFrame.union, [hash_weights(arcs, 1, 2 * x - 1).agg(F.lit(float(x)).alias("delta"), F.sum("cost").cast("double").alias("arcs")) for x in (3, 5, 7, 9)])
    m = arcs.agg(F.count("*").alias("m"))
    return measures.fit_linear(points, "delta", "arcs").crossJoin(m).select(F.round(F.col("slope") / F.col("m"), 6).alias("slope_per_arc"), F.round("r2", 6).alias("r2"))


_VISITS = "(SELECT count(*) FROM (SELECT DISTINCT node, start, walk FROM walks))"


@query("a4_footprint", O.base("nation", "probability") + ",\n" + O.cost_chain([3, 8], B) + ",\n" + walk_ctes(B, SAMPLED) + f"\nSELECT 'transitions' AS frame, count(*) AS rows FROM trans UNION ALL SELECT 'cost_vector', count(*) FROM c{B} UNION ALL SELECT 'visits', {_VISITS}")
def _(spark, d):
    """Rows that each method materialises on the nation graph: transitions, a cost vector, and the sampler's visits."""
    g = graph_of(spark, d, "nation", "probability")
    trans, nodes = cut(transitions(g)), cut(g.nodes)
    frames = {"transitions": trans, "cost_vector": cost_vector(trans, [3, 8], B, nodes, lagged=False), "visits": sampling.visit_index(sampling.simulate_walks(trans, nodes, SAMPLED, B))}
    return spark.createDataFrame([(k, int(measures.footprint(v)["rows"])) for k, v in frames.items()], "frame string, rows bigint")


@query("w08_ceiling_tightness", " UNION ALL ".join(f"SELECT CAST({b} AS INTEGER) AS b, round(avg(ceiling / gain), 6) AS mean_ratio, round(max(ceiling / gain), 6) AS max_ratio FROM ({slack_sql(b)})" for b in BS))
def _(spark, d):
    """How far ceilings lie above gains, by budget; the slack grows with it."""
    g = graph_of(spark, d, "nation", "probability")
    trans = cut(transitions(g))
    parts = []
    for b in BS:
        gain = greedy.gains_with(trans, g.nodes, [], g.nodes, b, False).withColumnRenamed("cand", "id")
        parts.append(gain.join(bounds.gain_ceiling(trans, b, g.nodes, lagged=False), "id").agg(F.lit(b).alias("b"), F.round(F.avg(F.col("ceiling") / F.col("gain")), 6).alias("mean_ratio"), F.round(F.max(F.col("ceiling") / F.col("gain")), 6).alias("max_ratio")))
    return reduce(DataFrame.union, parts)


_DELTAS = (3, 5, 9)


@query("w10_expansion_delta", O.base("part_r") + "\n" + " UNION ALL ".join(f"SELECT CAST({x} AS INTEGER) AS delta, sum(c)::BIGINT AS arcs_expanded, sum(least(c, {B}))::BIGINT AS arcs_capped, count(*) AS arcs_lag FROM (SELECT {O.costs_sql(1, 2 * x - 1)} AS c FROM arcs)" for x in _DELTAS))
def _(spark, d):
    """Arcs that one sweep touches for the engines: expansion grows with the mean cost, the capped one less, the lag form not at all."""
    g = graphs.g_part_r(spark, d)
    parts = []
    for x in _DELTAS:
        own = Graph(g.nodes, hash_weights(g.arcs, 1, 2 * x - 1), g.directed)
        a, b = expand.expansion_size(own).select(F.col("arcs").alias("arcs_expanded")), expand.expansion_size(own, B).select(F.col("arcs").alias("arcs_capped"))
        parts.append(a.crossJoin(b).crossJoin(own.arcs.agg(F.count("*").alias("arcs_lag"))).select(F.lit(x).alias("delta"), "arcs_expanded", "arcs_capped", "arcs_lag"))
    return reduce(DataFrame.union, parts)


def _denser_sql(share: float) -> str:
    """The user graph with the absent arcs of the least draws added, and the mean cost of two seeds on it."""
    own = O.GRAPHS["user"].replace("arcs AS", "own AS").replace("FROM arcs", "FROM own")
    room = f"SELECT CAST(floor({share} * least((SELECT count(*) FROM own), (SELECT count(*) FROM absent))) AS BIGINT)"
    parts = [
        own,
        "absent AS MATERIALIZED (SELECT x.id src, y.id dst FROM nodes x CROSS JOIN nodes y WHERE x.id <> y.id AND NOT EXISTS (SELECT 1 FROM own WHERE src = x.id AND dst = y.id))",
        f"pick AS (SELECT src, dst, {unit_draw_sql('src', 'dst')} AS u FROM absent ORDER BY u, src, dst LIMIT ({room}))",
        "arcs AS MATERIALIZED (SELECT src, dst, weight FROM own UNION ALL SELECT src, dst, 1 + floor(u * 10) FROM pick)",
        O.trans("probability"),
        O.cost_chain([1, 2], B),
    ]
    return "WITH " + ",\n".join(parts) + f"\nSELECT (SELECT count(*) FROM arcs) AS arcs, round(avg(v), 6) AS mean_cost FROM c{B}"


@query("w11_denser_graphs", " UNION ALL ".join(f"SELECT * FROM ({_denser_sql(x)})" for x in (0.25, 1.0)))
def _(spark, d):
    """Cost vectors as a quarter and as many absent arcs as there are arcs are added; arcs counted afterwards, and the mean cost of two fixed seeds."""
    g = graphs.g_user(spark, d)
    g = Graph(cut(g.nodes), cut(g.arcs), g.directed)
    parts = []
    drawn = graphs.drawn_for(g, 1.0)
    for share in (0.25, 1.0):
        own = graphs.denser(g, share, drawn)
        own = Graph(own.nodes, cut(own.arcs), own.directed)
        v = cost_vector(cut(transitions(own)), [1, 2], B, own.nodes, lagged=False)
        parts.append(v.agg(F.lit(own.arcs.count()).alias("arcs"), F.round(F.avg("cost"), 6).alias("mean_cost")))
    return reduce(DataFrame.union, parts)


def _state_sql(budget: int) -> str:
    parts = O.base("nation", "uniform") + ",\n" + O.cost_chain([1, 2], budget) + ",\n" + walk_ctes(budget, SAMPLED)
    return parts + f"\nSELECT CAST({budget} AS INTEGER) AS b, (SELECT count(*) FROM c{budget}) + (SELECT count(*) FROM nodes) AS vector_rows, {_VISITS} AS sampler_rows"


@query("w16_state_rows", " UNION ALL ".join(f"SELECT * FROM ({_state_sql(b)})" for b in BS))
def _(spark, d):
    """Rows of state that methods hold at once: two node vectors against the sampler's visits."""
    g = graph_of(spark, d, "nation", "uniform")
    n = g.nodes.count()
    trans = cut(transitions(g, "uniform"))
    rows = [(b, measures.footprint(cost_vector(trans, [1, 2], b, g.nodes, lagged=False))["rows"] + n, sampling.visit_index(sampling.simulate_walks(trans, g.nodes, SAMPLED, b)).count()) for b in BS]
    return spark.createDataFrame([(b, int(v), int(s)) for b, v, s in rows], "b int, vector_rows bigint, sampler_rows bigint")


@query("w17_growing_subgraphs")
def _(spark, d):
    """Subgraphs of the part graph by breadth-first search: the first seed by bounded greedy and by the sampler, with counted rows."""
    g = graphs.g_part(spark, d)
    g = Graph(cut(g.nodes), cut(g.arcs), g.directed)
    start = g.nodes.agg(F.min("id")).first()[0]
    parts = []
    for n in GROWING:
        own = graphs.bfs_subgraph(g, start, n)
        own = Graph(cut(own.nodes), cut(own.arcs), own.directed)
        for m in ("bounded", "sampled"):
            parts.append(gain_rows(spark, "growing", "part", own, "uniform", (m,), (1,), (B,)))
    return reduce(DataFrame.union, parts)
