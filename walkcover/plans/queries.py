"""The registered graph queries, each with its DuckDB text where SQL can express it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.draws import hash_weights, unit_draw, unit_draw_sql, weight_policy
from ..operators import bounds, expand, graphs, greedy, hitting, matrix, measures, models, rankers, sampling
from ..operators.graphs import Graph
from ..session import cut
from ..sources.tables import table
from . import oracle as O

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}
B, K = 4, 3
S = [3, 8]


def query(name: str, sql: str | None = None):
    def add(fn):
        QUERIES[name] = fn
        if sql is not None:
            ORACLES[name] = sql
        return fn

    return add


def nation(spark: SparkSession, d: str, model: str = "probability") -> Graph:
    """The nation graph; for the cost model with costs 1..10 drawn for each pair, as its line counts are beyond any budget."""
    g = graphs.g_nation(spark, d)
    return Graph(g.nodes, hash_weights(g.arcs, 1, 10), g.directed) if model == "cost" else g


def prepared(spark: SparkSession, d: str, model: str = "probability") -> tuple[DataFrame, DataFrame]:
    """Transitions are read by every sweep, so they are built once and written, as arcs of any size would be."""
    trans, nodes = greedy.prepare(nation(spark, d, model), B, model)
    return cut(trans), nodes


def r6(*names: str) -> list:
    return [F.round(n, 6).alias(n) for n in names]


def seeds_out(df: DataFrame) -> DataFrame:
    return df.select("rank", "id", *r6("margin", "gain"))


# Transitions and the worth of given walks
for _m in models.MODELS:
    query(f"m01_transitions_{_m}", O.base("nation", _m) + "\nSELECT src, dst, round(p, 9) p, CAST(step AS INTEGER) step FROM trans")(
        lambda spark, d, m=_m: prepared(spark, d, m)[0].select("src", "dst", F.round("p", 9).alias("p"), "step")
    )
    query(f"m22_cost_vector_{_m}", O.base("nation", _m) + ",\n" + O.cost_chain(S, B) + f"\nSELECT id, round(v, 6) AS cost FROM c{B}")(
        lambda spark, d, m=_m: hitting.cost_vector(*_args(prepared(spark, d, m))).select("id", *r6("cost"))
    )
    query(f"g2_vector_greedy_{_m}", O.greedy("nation", _m, K, B))(lambda spark, d, m=_m: seeds_out(greedy.vector_greedy(nation(spark, d, m), K, B, m)))
    query(f"g1_recursive_greedy_{_m}", O.greedy("nation", _m, 2, B))(lambda spark, d, m=_m: seeds_out(greedy.recursive_greedy(nation(spark, d, m), 2, B, m)))
    query(f"g4_bounded_greedy_{_m}", O.greedy("nation", _m, K, B))(lambda spark, d, m=_m: seeds_out(greedy.bounded_greedy(nation(spark, d, m), K, B, m, batch=32)))


def _args(pair: tuple[DataFrame, DataFrame]) -> tuple[DataFrame, list[int], int, DataFrame]:
    return pair[0], S, B, pair[1]


query("m14_sinks_word", O.base("word", "probability") + "\nSELECT src, dst, round(p, 9) p FROM trans WHERE src IN (SELECT id FROM nodes WHERE id NOT IN (SELECT src FROM arcs))")(
    lambda spark, d: (lambda g: models.transitions(g).join(g.arcs.select("src").distinct(), "src", "left_anti").select("src", "dst", F.round("p", 9).alias("p")))(graphs.g_word(spark, d))
)

_PATHS = ",\nwalks AS MATERIALIZED (SELECT x.src * 10000 + x.dst * 100 + y.dst walk_id, x.src a, x.dst b, y.dst c, x.p p1, y.p p2, x.step s1, y.step s2 FROM trans x JOIN trans y ON x.dst = y.src)\n"


def paths(trans: DataFrame) -> DataFrame:
    """(walk_id, path): all walks of two steps."""
    x = trans.select(F.col("src").alias("a"), F.col("dst").alias("b"))
    return x.join(trans.select(F.col("src").alias("b"), F.col("dst").alias("c")), "b").select((F.col("a") * 10000 + F.col("b") * 100 + F.col("c")).alias("walk_id"), F.array("a", "b", "c").alias("path"))


@query("m04_path_probability", O.base("nation", "probability") + _PATHS + "SELECT walk_id, round(p1 * p2, 9) probability FROM walks")
def _(spark, d):
    t, _n = prepared(spark, d)
    return models.path_probability(paths(t), t).select("walk_id", F.round("probability", 9).alias("probability"))


@query("m05_path_cost", O.base("nation", "cost") + _PATHS + "SELECT walk_id, CAST(2 AS BIGINT) AS length, CAST(least(s1 + s2, 6) AS BIGINT) AS cost FROM walks")
def _(spark, d):
    t, _n = prepared(spark, d, "cost")
    return models.path_cost(paths(t), t, 6).select("walk_id", "length", F.col("cost").cast("bigint").alias("cost"))


@query("m06_hitting_paths", O.base("nation", "probability") + _PATHS + "SELECT walk_id, (c = 3 AND a <> 3 AND b <> 3) AS hits_node, (c IN (3, 8) AND a NOT IN (3, 8) AND b NOT IN (3, 8)) AS hits_set FROM walks")
def _(spark, d):
    return paths(prepared(spark, d)[0]).select("walk_id", models.is_hitting_path("path", 3).alias("hits_node"), models.is_hitting_path_set("path", S).alias("hits_set"))


def _vector_query(name: str, model: str, fn, budget: int = B, seeds: list[int] = S):
    query(name, O.base("nation", model) + ",\n" + O.cost_chain(seeds, budget) + f"\nSELECT id, round(v, 6) AS cost FROM c{budget}")(lambda spark, d: fn(*prepared(spark, d, model)).select("id", *r6("cost")))


_vector_query("m08_enumerated_cost", "probability", lambda t, n: models.enumerated_cost(t, S, 3), 3)
_vector_query("m09_enumerated_cost_lagged", "cost", lambda t, n: models.enumerated_cost(t, S, 4), 4)
_vector_query("m10_cost_recursive", "probability", lambda t, n: hitting.cost_recursive(t, S, B, n))
_vector_query("m11_cost_from_starts", "probability", lambda t, n: hitting.cost_from_starts(t, S, B, n.select("id")))
_vector_query("m13_cost_to_node", "probability", lambda t, n: hitting.cost_to_node(t, 3, B, n), seeds=[3])
_vector_query("m21_cost_matrix", "probability", lambda t, n: matrix.cost_matrix(t, S, B, n))


def _unbounded_sql(seeds: list[int], sweeps: int) -> str:
    """Two hundred sweeps in one recursion: the walk's mass that has not arrived, summed over time, from each start."""
    inside = ", ".join(map(str, seeds))
    recursion = f"r AS (SELECT id AS start, id AS node, 1.0::DOUBLE AS mass, 0 AS t FROM nodes WHERE id NOT IN ({inside}) UNION ALL SELECT start, dst, sum(mass * p), t + 1 FROM r JOIN trans ON node = src WHERE dst NOT IN ({inside}) AND t < {sweeps} GROUP BY start, dst, t)"
    return "WITH RECURSIVE " + O.base("nation", "probability")[5:] + f",\n{recursion}\nSELECT nodes.id, round(coalesce(sum(mass), 0.0), 4) AS cost FROM nodes LEFT JOIN r ON start = nodes.id GROUP BY nodes.id"


@query("m12_cost_unbounded", _unbounded_sql(list(range(12)), 200))
def _(spark, d):
    t, n = prepared(spark, d)
    return hitting.cost_unbounded(cut(t), list(range(12)), n, 1e-6).select("id", F.round("cost", 4).alias("cost"))


#: Costs on sparse graphs are often fractions of a power of two, halfway between two decimals. Twelve decimals first rid both engines of the last bits.
EXACT = 12
for _g in ("user", "vec", "word", "part_r"):
    _seeds = [1, 2]
    query(f"m22_cost_vector_{_g}", O.base(_g, "probability") + ",\n" + O.cost_chain(_seeds, B) + f"\nSELECT id, round(round(v, {EXACT}), 6) AS cost FROM c{B}" if _g in O.GRAPHS else None)(
        lambda spark, d, g=_g, s=_seeds: (lambda x: hitting.cost_vector(cut(models.transitions(x)), s, B, cut(x.nodes), lagged=False).select("id", F.round(F.round("cost", EXACT), 6).alias("cost")))(graphs.GRAPHS[g](spark, d))
    )


@query("m22_cost_history", O.base("nation", "cost") + ",\n" + O.cost_chain(S, B) + "\n" + " UNION ALL ".join(f"SELECT id, CAST({b} AS INTEGER) AS b, round(v, 6) AS cost FROM c{b}" for b in range(B + 1)))
def _(spark, d):
    t, n = prepared(spark, d, "cost")
    return hitting.cost_vector(t, S, B, n, keep_history=True).select("id", F.posexplode("hist").alias("b", "cost")).select("id", "b", *r6("cost"))


@query("m22c_candidate_gains", O.base("nation", "probability") + ",\n" + O.gain_chain("SELECT unnest([3, 8]) id", B, "x") + "\nSELECT cand, round(gain, 6) gain FROM x_gain")
def _(spark, d):
    t, n = prepared(spark, d)
    return greedy.gains_with(t, n, S, n.where(~F.col("id").isin(S)), B, False).select("cand", *r6("gain"))


@query("m14_objective", O.base("nation", "probability") + ",\n" + O.cost_chain(S, B) + f"\nSELECT count(*) AS n, round(sum({B} - v), 6) AS gain, round(sum(CASE WHEN id NOT IN (3, 8) THEN {B} - v END), 6) AS gain_nonseed, round(sum({B} - v) / count(*), 6) AS gain_avg FROM c{B}")
def _(spark, d):
    t, n = prepared(spark, d)
    return hitting.objective(t, S, B, n, lagged=False).select("n", *r6("gain", "gain_nonseed", "gain_avg"))


@query("m14_objective_decimal", O.base("nation", "probability") + ",\n" + O.cost_chain(S, B) + f"\nSELECT count(*) AS n, round(sum({B} - v), 6) AS gain FROM c{B}")
def _(spark, d):
    t, n = prepared(spark, d)
    return hitting.objective(t, S, B, n, exact_sum=True, lagged=False).select("n", *r6("gain"))


@query("m15_total_cost", O.base("nation", "probability") + ",\n" + O.cost_chain(S, B) + f"\nSELECT count(*) AS n, round(sum(v), 6) AS total FROM c{B}")
def _(spark, d):
    t, n = prepared(spark, d)
    return hitting.total_cost(t, S, B, n).select("n", *r6("total"))


@query("m16_margin", O.base("nation", "probability") + ",\n" + O.cost_chain(S, B, "c") + ",\n" + O.cost_chain([*S, 5], B, "e") + f"\nSELECT CAST(5 AS BIGINT) id, round((SELECT sum(-v) FROM e{B}) - (SELECT sum(-v) FROM c{B}), 6) AS margin")
def _(spark, d):
    t, n = prepared(spark, d)
    return hitting.margin(t, S, 5, B, n).select("id", *r6("margin"))


_CHAINS = ",\n".join(O.cost_chain(s, B, n) for s, n in (([3], "a"), ([3, 5], "b"), (S, "c"), ([*S, 5], "e")))


@query("m23_submodular", O.base("nation", "probability") + ",\n" + _CHAINS + f",\nm AS (SELECT (SELECT sum(-v) FROM b{B}) - (SELECT sum(-v) FROM a{B}) x, (SELECT sum(-v) FROM e{B}) - (SELECT sum(-v) FROM c{B}) y) SELECT round(x, 6) AS margin_small, round(y, 6) AS margin_large, x >= y - 1e-9 AS submodular, y >= -1e-9 AS monotone FROM m")
def _(spark, d):
    t, n = prepared(spark, d)
    return hitting.check_submodular(cut(t), [3], S, 5, B, n).select(*r6("margin_small", "margin_large"), "submodular", "monotone")


for _mode, _sql in (("zero", "SELECT src, dst, round(p, 9) p FROM trans WHERE src NOT IN (3, 8)"), ("absorb", "SELECT src, dst, round(p, 9) p FROM trans WHERE src NOT IN (3, 8) UNION ALL SELECT id, id, 1.0 FROM nodes WHERE id IN (3, 8)")):
    query(f"m17_trap_{_mode}", O.base("nation", "probability") + "\n" + _sql)(lambda spark, d, m=_mode: matrix.trap(prepared(spark, d)[0], S, m).select("src", "dst", F.round("p", 9).alias("p")))
query("m18_blocks", O.base("nation", "probability") + "\nSELECT 'stay' AS block, count(*) AS arcs, round(sum(p), 6) AS mass FROM trans WHERE src NOT IN (3, 8) AND dst NOT IN (3, 8) UNION ALL SELECT 'exit', count(*), round(sum(p), 6) FROM trans WHERE src NOT IN (3, 8) AND dst IN (3, 8)")(
    lambda spark, d: (lambda t: matrix.nontrap_block(t, S).agg(F.lit("stay").alias("block"), F.count("*").alias("arcs"), F.round(F.sum("p"), 6).alias("mass")).union(matrix.exit_block(t, S).agg(F.lit("exit"), F.count("*"), F.round(F.sum("p"), 6))))(prepared(spark, d)[0])
)
query("m19_matrix_power", O.base("nation", "probability") + "\nSELECT x.src i, y.dst j, round(sum(x.p * y.p), 9) q FROM trans x JOIN trans y ON x.dst = y.src GROUP BY 1, 2")(lambda spark, d: (lambda t, n: matrix.matrix_power(t, 2, n).select("i", "j", F.round("q", 9).alias("q")))(*prepared(spark, d)))


def _visits_sql(convention: str) -> str:
    first, last = (0, 2) if convention == "walk" else (1, 3)
    own = ["q0 AS MATERIALIZED (SELECT id i, id j, 1.0::DOUBLE q FROM nodes WHERE id NOT IN (3, 8))"]
    own += [f"q{t} AS MATERIALIZED (SELECT i, dst j, sum(q * p) q FROM q{t - 1} JOIN trans ON j = src WHERE src NOT IN (3, 8) AND dst NOT IN (3, 8) GROUP BY 1, 2)" for t in range(1, last + 1)]
    return O.base("nation", "probability") + ",\n" + ",\n".join(own) + "\nSELECT i src, j dst, round(sum(q), 6) visits FROM (" + " UNION ALL ".join(f"SELECT * FROM q{t}" for t in range(first, last + 1)) + ") GROUP BY 1, 2"


for _c in ("walk", "printed"):
    query(f"m20_fundamental_{_c}", _visits_sql(_c))(lambda spark, d, c=_c: (lambda t, n: matrix.fundamental_matrix(t, S, 3, n, c).select("src", "dst", *r6("visits")))(*prepared(spark, d)))
query("m20b_visit_counts", O.base("nation", "probability") + _PATHS + "SELECT walk_id, node, count(*) visits FROM (SELECT walk_id, unnest([a, b, c]) node FROM walks) WHERE node NOT IN (3, 8) GROUP BY 1, 2")(lambda spark, d: matrix.visit_counts(paths(prepared(spark, d)[0]), S))

# Selection variants
query("g3_lazy_greedy", O.greedy("nation", "probability", K, B))(lambda spark, d: seeds_out(greedy.lazy_greedy(nation(spark, d), K, B, batch=32)))
query("g4_bounded_tail", O.greedy("nation", "probability", K, B))(lambda spark, d: seeds_out(greedy.bounded_greedy(nation(spark, d), K, B, ceiling="tail", batch=32)))
query("g4_bounded_round", O.greedy("nation", "probability", K, B))(lambda spark, d: seeds_out(greedy.bounded_greedy(nation(spark, d), K, B, ceiling="round", batch=8)))
query("g4_bounded_local", O.greedy("nation", "probability", 2, B))(lambda spark, d: seeds_out(greedy.bounded_greedy(nation(spark, d), 2, B, ceiling="round", local=True, batch=8)))
query("g2_vector_expand", O.greedy("nation", "cost", 2, B))(lambda spark, d: seeds_out(greedy.vector_greedy(nation(spark, d, "cost"), 2, B, "cost", engine="expand")))
query("g2b_vector_batched", O.greedy("nation", "probability", 2, B))(lambda spark, d: seeds_out(greedy.vector_greedy(nation(spark, d), 2, B, batch=9)))
query("g7_candidates", O.greedy("nation", "probability", 2, B, "SELECT CAST(n_nationkey AS BIGINT) id FROM nation WHERE n_regionkey = 1"))(
    lambda spark, d: seeds_out(greedy.vector_greedy(nation(spark, d), 2, B, candidates=table(spark, d, "nation").where("n_regionkey = 1").select(F.col("n_nationkey").cast("bigint").alias("id"))))
)
query("g7_forced", O.rescored("nation", "probability", "picks AS (SELECT 1 AS rank, 7 AS id UNION ALL SELECT 2, 2)", 2, B))(lambda spark, d: seeds_out(greedy.full_greedy(nation(spark, d), 2, B, "probability", "vector", forced=[7, 2])))
query("g7_warm_start", O.greedy("nation", "probability", 2, B))(lambda spark, d: seeds_out(greedy.bounded_greedy(nation(spark, d), 2, B, batch=32, warm_start=[1, 5])))
query("g4_bounded_user", O.greedy("user", "probability", 2, B))(lambda spark, d: seeds_out(greedy.bounded_greedy(graphs.g_user(spark, d), 2, B, batch=32)))


_PAIR_GAIN = O.base("nation", "probability") + ",\n" + ",\n".join(
    ["sets AS MATERIALIZED (SELECT x.id a, y.id b FROM nodes x JOIN nodes y ON x.id < y.id)", "b0 AS (SELECT a, b, id, 0.0::DOUBLE v FROM sets CROSS JOIN nodes)"]
    + [f"b{t} AS MATERIALIZED (SELECT a, b, src id, CASE WHEN src IN (a, b) THEN 0.0 ELSE sum(p * (1 + v)) END v FROM trans JOIN b{t - 1} ON id = dst GROUP BY a, b, src)" for t in range(1, B + 1)]
) + f"\nSELECT a AS first, b AS second, round(gain, 6) gain FROM (SELECT a, b, sum({B} - v) gain FROM b{B} GROUP BY a, b) ORDER BY round(gain, 9) DESC, a, b LIMIT 1"
query("g6_best_subset", _PAIR_GAIN)(lambda spark, d: greedy.best_subset(nation(spark, d), 2, B).select(F.element_at("seeds", 1).alias("first"), F.element_at("seeds", 2).alias("second"), *r6("gain")))

# Expansion
query("m30_expansion", O.base("nation", "cost") + "\nSELECT (SELECT count(*) FROM nodes) + sum(step - 1)::BIGINT AS nodes, sum(step)::BIGINT AS arcs FROM trans")(
    lambda spark, d: (lambda w: w.arcs.agg(F.count("*").alias("arcs")).crossJoin(w.nodes.agg(F.count("*").alias("nodes"))).select("nodes", "arcs"))(expand.unit_step_graph(nation(spark, d, "cost")))
)
query("m30b_expansion_capped", O.base("nation", "cost") + f"\nSELECT (SELECT count(*) FROM nodes) + sum(least(step, {B}) - 1)::BIGINT AS nodes, sum(least(step, {B}))::BIGINT AS arcs, round(avg(least(step, {B})), 6) AS mean_cost FROM trans")(
    lambda spark, d: expand.expansion_size(nation(spark, d, "cost"), B).select("nodes", "arcs", *r6("mean_cost"))
)
query("m31_expansion_equal", O.base("nation", "cost") + ",\n" + O.cost_chain(S, B) + f"\nSELECT id, round(v, 6) AS on_expansion, round(v, 6) AS on_lags FROM c{B}")(
    lambda spark, d: expand.both_costs(nation(spark, d, "cost"), S, B, B).select("id", *r6("on_expansion", "on_lags"))
)
query("m32_mean_weight", O.base("nation", "cost") + "\nSELECT round(avg(step), 6) AS mean_cost FROM trans")(lambda spark, d: expand.mean_weight(nation(spark, d, "cost")).select(*r6("mean_cost")))

# Bounds
for _m in ("probability", "cost"):
    query(f"m40_arrivals_{_m}", O.base("nation", _m) + ",\n" + O.arrival_chain(B) + ",\n" + O.arrival_rows(B) + "\nSELECT id, CAST(t AS INTEGER) AS t, round(v, 6) AS arrivals FROM f_rows")(
        lambda spark, d, m=_m: (lambda t, n: bounds.arrivals(t, B, n).select("id", F.posexplode("hist").alias("t", "arrivals")).select("id", "t", *r6("arrivals")))(*prepared(spark, d, m))
    )


def rho_ctes(budget: int) -> str:
    """CTEs that end in a table rho(id, rho), behind those of the arrivals."""
    reach = ",\nn AS (SELECT count(*) n FROM nodes), reach AS (SELECT id, t, sum(CASE WHEN t > 0 THEN v ELSE 0 END) OVER (PARTITION BY id ORDER BY t) AS s FROM f_rows),\n"
    return reach + f"rho AS MATERIALIZED (SELECT id, coalesce(min(CASE WHEN t > 0 AND s >= n - 1 - 1e-9 THEN t END), {budget}) AS rho FROM reach CROSS JOIN n GROUP BY id)\n"


def slack_sql(budget: int) -> str:
    """id, gain and ceiling of every node of the nation graph as a first seed."""
    ceiling = f",\nceil AS (SELECT id, ({budget} - rho) * n + rho + sum(CASE WHEN t > 0 AND t < rho THEN (rho - t) * v ELSE 0 END) AS ceiling FROM f_rows JOIN rho USING (id) CROSS JOIN n GROUP BY id, rho, n),\n"
    parts = O.base("nation", "probability") + ",\n" + O.arrival_chain(budget) + ",\n" + O.arrival_rows(budget) + rho_ctes(budget)[:-1] + ceiling
    return parts + O.gain_chain("SELECT NULL::BIGINT id WHERE false", budget, "x") + "\nSELECT id, gain, ceiling FROM ceil JOIN x_gain ON cand = id"


for _m in ("probability", "cost", "uniform"):
    query(f"m41_gain_ceiling_{_m}", O.base("nation", _m) + ",\n" + O.arrival_chain(B) + ",\n" + O.arrival_rows(B) + rho_ctes(B) + f"SELECT id, round(({B} - rho) * n + rho + sum(CASE WHEN t > 0 AND t < rho THEN (rho - t) * v ELSE 0 END), 6) AS ceiling, CAST(rho AS INTEGER) AS rho FROM f_rows JOIN rho USING (id) CROSS JOIN n GROUP BY id, rho, n")(
        lambda spark, d, m=_m: (lambda t, n: bounds.gain_ceiling(t, B, n).select("id", *r6("ceiling"), "rho"))(*prepared(spark, d, m))
    )
query("m42_cost_floor", O.base("nation", "probability") + ",\n" + O.arrival_chain(B) + ",\n" + O.arrival_rows(B) + f",\nh AS (SELECT unnest(range(1, {B + 1})) horizon) SELECT id, CAST(horizon AS INTEGER) AS horizon, round(horizon * ((SELECT count(*) FROM nodes) - 1) - sum(CASE WHEN t > 0 AND t < horizon THEN (horizon - t) * v ELSE 0 END), 6) AS floor FROM f_rows CROSS JOIN h GROUP BY id, horizon")(
    lambda spark, d: (lambda t, n: bounds.arrival_cost_floor(t, B, n).select("id", "horizon", *r6("floor")))(*prepared(spark, d))
)
query("m43_first_arrivals", O.base("nation", "probability") + ",\n" + O.cost_chain([3], B) + "\n" + f"SELECT round((SELECT sum({B} - v) FROM c{B}), 6) AS gain")(
    lambda spark, d: (lambda t, n: bounds.first_arrivals(t, 3, B, n).agg(F.round(F.lit(25.0 * B) - F.sum(F.col("t") * F.col("arrivals")), 6).alias("gain")))(*prepared(spark, d))
)
for _m in ("probability", "cost"):
    query(f"m44_round_ceiling_{_m}", O.base("nation", _m) + ",\n" + O.arrival_chain(B - 1, S) + ",\n" + O.arrival_rows(B - 1) + ",\n" + O.cost_chain(S, B) + f"\nSELECT id, round(sum(f.v * c.v), 6) AS ceiling FROM f_rows f JOIN (" + " UNION ALL ".join(f"SELECT id, {B - b} t, v FROM c{b}" for b in range(B + 1)) + ") c USING (id, t) WHERE id NOT IN (3, 8) GROUP BY id")(
        lambda spark, d, m=_m: (lambda t, n: bounds.round_ceiling(t, S, B, n).select("id", *r6("ceiling")))(*prepared(spark, d, m))
    )
    query(f"m45_local_margin_{_m}", O.base("nation", _m) + ",\n" + O.gain_chain("SELECT unnest([3, 8]) id", B, "x", "SELECT unnest([1, 5, 7]) id") + ",\n" + O.cost_chain(S, B) + f"\nSELECT CAST(cand AS BIGINT) cand, round(gain - (SELECT sum({B} - v) FROM c{B}), 6) AS margin FROM x_gain")(
        lambda spark, d, m=_m: (lambda t, n: bounds.local_margin(t, S, n.where("id in (1, 5, 7)").select("id"), B, hitting.history(hitting.cost_frames(t, S, B, n))).select("cand", *r6("margin")))(*prepared(spark, d, m))
    )
query("m46_update_history", O.base("nation", "probability") + ",\n" + O.cost_chain([3, 8], B) + "\n" + " UNION ALL ".join(f"SELECT id, CAST({b} AS INTEGER) AS b, round(v, 6) AS value FROM c{b}" for b in range(B + 1)))(
    lambda spark, d: (lambda t, n: bounds.update_history(hitting.history(hitting.cost_frames(t, [3], B, n, False)), t, [3], 8, B).select("id", "b", *r6("value")))(*prepared(spark, d))
)
query("m47_update_arrivals", O.base("nation", "probability") + ",\n" + O.arrival_chain(B, [3, 8]) + ",\n" + O.arrival_rows(B) + "\nSELECT id, CAST(t AS INTEGER) AS b, round(v, 6) + 0.0 AS value FROM f_rows")(
    lambda spark, d: (lambda t, n: bounds.update_arrivals(hitting.history(bounds.arrival_frames(t, B, n, [3], False)), t, [3], 8, B).select("id", "b", (F.round("value", 6) + 0.0).alias("value")))(*prepared(spark, d))
)

# Baselines
_DEG = "picks AS MATERIALIZED (SELECT CAST(row_number() OVER (ORDER BY deg DESC, id) AS INTEGER) rank, id, CAST(deg AS DOUBLE) AS score FROM (SELECT src id, {} deg FROM arcs GROUP BY src) QUALIFY rank <= {})"
for _g in ("nation", "user", "part_r", "cs"):
    query(f"b1_degree_{_g}", O.base(_g) + ",\n" + _DEG.format("count(*)", 10) + "\nSELECT rank, id, score FROM picks")(lambda spark, d, g=_g: rankers.degree_rank(graphs.GRAPHS[g](spark, d), 10))
query("b1_degree_weighted", O.base("nation") + ",\n" + _DEG.format("sum(weight)", 10) + "\nSELECT rank, id, score FROM picks")(lambda spark, d: rankers.degree_rank(nation(spark, d), 10, "out_weight"))
query("b1_degree_rescored", O.rescored("nation", "probability", _DEG.format("count(*)", 3), 3, B))(lambda spark, d: (lambda g: seeds_out(greedy.rescore(g, rankers.ids(rankers.degree_rank(g, 3)), B)))(nation(spark, d)))
for _g in ("nation", "user", "word"):
    query(f"b3_pagerank_{_g}", O.pagerank(_g, 12) + "\nSELECT id, round(score, 9) AS score FROM pr")(lambda spark, d, g=_g: rankers.pagerank(graphs.GRAPHS[g](spark, d), iterations=12).select("id", F.round("score", 9).alias("score")))
R = 8


def walk_ctes(budget: int, walks: int) -> str:
    """CTEs that end in a table walks(start, walk, step, node), behind those of the transitions."""
    iv = "iv AS MATERIALIZED (SELECT src, dst, step, sum(p) OVER w AS hi, row_number() OVER w AS n, lead(dst) OVER (PARTITION BY src ORDER BY dst) IS NULL AS last FROM trans WINDOW w AS (PARTITION BY src ORDER BY dst ROWS UNBOUNDED PRECEDING))"
    out = [iv, f"w0 AS MATERIALIZED (SELECT id AS start, walk, 0 AS step, id AS node FROM nodes CROSS JOIN (SELECT unnest(range({walks})) walk))"]
    for h in range(1, budget + 1):
        out.append(f"w{h} AS MATERIALIZED (SELECT start, walk, w.step + arg_min(iv.step, n) AS step, arg_min(dst, n) AS node FROM (SELECT *, {unit_draw_sql('start', 'walk', str(h))} AS u FROM w{h - 1}) w JOIN iv ON node = src AND (u < hi OR last) GROUP BY start, walk, w.step, u HAVING w.step + arg_min(iv.step, n) < {budget})")
    every = " UNION ALL ".join(f"SELECT start, walk, step, node FROM w{h}" for h in range(budget + 1))
    return ",\n".join(out) + f",\nwalks AS MATERIALIZED ({every})"


def _walks_sql(budget: int, model: str = "probability", walks: int = R) -> str:
    return O.base("nation", model) + ",\n" + walk_ctes(budget, walks)


def sampled_ctes(k: int, budget: int, walks: int) -> str:
    """CTEs that end in a table picks(rank, id): greedy choices on the visits of simulated walks."""
    out = [walk_ctes(budget, walks), "idx AS MATERIALIZED (SELECT node, start, walk, min(step) AS step FROM walks GROUP BY 1, 2, 3)", "b0 AS (SELECT 0::BIGINT AS start, 0::BIGINT AS walk, 0 AS best WHERE false)"]
    for r in range(1, k + 1):
        before = " UNION ALL ".join(f"SELECT id FROM p{q}" for q in range(1, r)) or "SELECT NULL::BIGINT WHERE false"
        out.append(f"p{r} AS MATERIALIZED (SELECT node AS id, sum(greatest(coalesce(best, {budget}) - step, 0)) / {walks}.0 AS margin FROM idx LEFT JOIN b{r - 1} USING (start, walk) WHERE node NOT IN ({before}) GROUP BY node ORDER BY round(margin, 9) DESC, node LIMIT 1)")
        out.append(f"b{r} AS MATERIALIZED (SELECT start, walk, min(best) AS best FROM (SELECT * FROM b{r - 1} UNION ALL SELECT start, walk, step FROM idx WHERE node = (SELECT id FROM p{r})) GROUP BY 1, 2)")
    return ",\n".join(out) + ",\npicks AS MATERIALIZED (" + " UNION ALL ".join(f"SELECT {r} AS rank, id FROM p{r}" for r in range(1, k + 1)) + ")"


def sampled(spark, d, model: str = "probability") -> DataFrame:
    t, n = prepared(spark, d, model)
    return sampling.simulate_walks(t, n, R, B)


for _m in ("probability", "cost"):
    query(f"b4a_walks_{_m}", _walks_sql(B, _m) + "\nSELECT start, CAST(walk AS INTEGER) AS walk, CAST(step AS INTEGER) AS step, node FROM walks")(lambda spark, d, m=_m: sampled(spark, d, m))
query("b4b_visit_index", _walks_sql(B) + "\nSELECT node, start, CAST(walk AS INTEGER) AS walk, CAST(min(step) AS INTEGER) AS step FROM walks GROUP BY 1, 2, 3")(lambda spark, d: sampling.visit_index(sampled(spark, d)))
_SAMPLED = f",\nhit AS (SELECT start, walk, min(step) AS step FROM walks WHERE node IN (3, 8) GROUP BY 1, 2), est AS (SELECT id, {B} - coalesce((SELECT sum({B} - step) FROM hit WHERE start = id), 0) / {R}.0 AS cost FROM nodes)\n"
query("b4c_sampled_cost", _walks_sql(B) + _SAMPLED + "SELECT id, round(cost, 6) AS cost FROM est")(lambda spark, d: sampling.sampled_cost(sampled(spark, d), S, B, R).select("id", *r6("cost")))
query("b4c_sampled_objective", _walks_sql(B) + _SAMPLED + f"SELECT count(*) AS n, round(sum({B} - cost), 6) AS gain FROM est")(lambda spark, d: sampling.sampled_objective(sampled(spark, d), S, B, R).select("n", *r6("gain")))
_PICKS = f""",
idx AS MATERIALIZED (SELECT node, start, walk, min(step) AS step FROM walks GROUP BY 1, 2, 3),
p1 AS MATERIALIZED (SELECT node AS id, sum({B} - step) / {R}.0 AS margin FROM idx GROUP BY node ORDER BY round(margin, 9) DESC, node LIMIT 1),
b1 AS MATERIALIZED (SELECT start, walk, step AS best FROM idx WHERE node = (SELECT id FROM p1)),
p2 AS MATERIALIZED (SELECT node AS id, sum(greatest(coalesce(best, {B}) - step, 0)) / {R}.0 AS margin FROM idx LEFT JOIN b1 USING (start, walk) WHERE node <> (SELECT id FROM p1) GROUP BY node ORDER BY round(margin, 9) DESC, node LIMIT 1)
SELECT CAST(1 AS INTEGER) AS rank, id, round(margin, 6) AS margin FROM p1 UNION ALL SELECT 2, id, round(margin, 6) FROM p2"""


@query("b4d_sampled_select", _walks_sql(B) + _PICKS)
def _(spark, d):
    found = sampling.sampled_select(cut(sampling.visit_index(sampled(spark, d))), 2, B, R)
    return spark.createDataFrame([(r, i, round(float(m), 6)) for r, (i, m) in enumerate(found, 1)], "rank int, id bigint, margin double")


@query("b4_sampled_greedy", O.rescored("nation", "probability", sampled_ctes(2, B, sampling.WALKS), 2, B))
def _(spark, d):
    return seeds_out(sampling.sampled_greedy(nation(spark, d), 2, B))


query("b6_random_rank", f"WITH o AS (SELECT CAST(n_nationkey AS BIGINT) id, {unit_draw_sql('n_nationkey')} AS score FROM nation) SELECT CAST(row_number() OVER (ORDER BY score DESC, id) AS INTEGER) AS rank, id, score FROM o QUALIFY rank <= 5")(lambda spark, d: rankers.random_rank(nation(spark, d), 5))
query("b6_solo_gain", O.base("nation", "probability") + ",\n" + O.gain_chain("SELECT NULL::BIGINT id WHERE false", B, "x") + "\nSELECT CAST(row_number() OVER (ORDER BY round(gain, 9) DESC, cand) AS INTEGER) AS rank, cand AS id, round(gain, 6) AS score FROM x_gain QUALIFY rank <= 5")(lambda spark, d: rankers.solo_gain_rank(nation(spark, d), 5, B).select("rank", "id", *r6("score")))

# Measures
query("a1_average_gain", O.base("nation", "probability") + ",\n" + O.cost_chain(S, B) + f"\nSELECT count(*) AS n, round(sum({B} - v) / count(*), 6) AS gain_avg FROM c{B}")(lambda spark, d: (lambda t, n: measures.average_gain(t, S, B, n).select("n", *r6("gain_avg")))(*prepared(spark, d)))


def _evaluated(cands: str, margins: str) -> str:
    """id and margin of the candidates that a scan by ceilings asks: those whose ceiling reaches the best margin before them."""
    before = "max(m.margin) OVER (ORDER BY round(ceiling, 9) DESC, id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)"
    return f"SELECT id, margin FROM (SELECT id, ceiling, m.margin, {before} AS best FROM {cands} JOIN ({margins}) m USING (id)) WHERE best IS NULL OR ceiling + {1e-9 * 25 * B} >= best"


def evaluations_sql() -> str:
    """rank, id and evaluations of two rounds of lazy selection that start from the ceilings; margins of the first round are ceilings of the second."""
    first, second = "SELECT id FROM pick1", "SELECT cand AS id, x2_gain.gain - pick1.gain AS margin FROM x2_gain CROSS JOIN pick1"
    parts = [
        f"WITH top AS MATERIALIZED ({slack_sql(B)})",
        O.base("nation", "probability")[5:],
        "pick1 AS MATERIALIZED (SELECT id, gain FROM top ORDER BY round(gain, 9) DESC, id LIMIT 1)",
        "asked1 AS MATERIALIZED (" + _evaluated("top", "SELECT id, gain AS margin FROM top") + ")",
        "lower AS MATERIALIZED (SELECT id, least(ceiling, coalesce(margin, ceiling)) AS ceiling FROM top LEFT JOIN asked1 USING (id) WHERE id NOT IN (SELECT id FROM pick1))",
        O.gain_chain(first, B, "x2"),
        "asked2 AS MATERIALIZED (" + _evaluated("lower", second) + ")",
        "pick2 AS (SELECT cand AS id FROM x2_gain ORDER BY round(gain, 9) DESC, cand LIMIT 1)",
    ]
    return ",\n".join(parts) + "\n" + " UNION ALL ".join(f"SELECT CAST({r} AS INTEGER) AS rank, CAST(id AS BIGINT) AS id, (SELECT count(*) FROM asked{r}) AS evaluations FROM pick{r}" for r in (1, 2))


@query("g5_prune_evaluations", evaluations_sql())
def _(spark, d):
    return greedy.bounded_greedy(nation(spark, d), 2, B, batch=1).select("rank", "id", "evaluations")


query("a9_ceiling_slack", f"SELECT id, round(gain, 6) gain, round(ceiling, 6) ceiling, round(ceiling / gain, 6) ratio FROM ({slack_sql(B)})")(
    lambda spark, d: measures.ceiling_slack(nation(spark, d), B).select("id", *r6("gain", "ceiling", "ratio"))
)
_GREEDY_TWO, _BEST_TWO = O.greedy("nation", "probability", 2, B), _PAIR_GAIN
query("a10_greedy_ratio", f"SELECT round(g.gain, 6) AS greedy, round(b.gain, 6) AS best, round(g.gain / b.gain, 4) AS ratio FROM (SELECT max(gain) gain FROM ({_GREEDY_TWO})) g CROSS JOIN ({_BEST_TWO}) b")(
    lambda spark, d: measures.greedy_ratio(nation(spark, d), 2, B).select(*r6("greedy", "best"), F.round("ratio", 4).alias("ratio"))
)


_ERROR = f",\nhit AS (SELECT start, walk, min(step) AS step FROM walks WHERE node IN (3, 8) GROUP BY 1, 2), est AS (SELECT id, {B} - coalesce((SELECT sum({B} - step) FROM hit WHERE start = id), 0) / {sampling.WALKS}.0 AS cost FROM nodes),\n"


@query("a11_sampling_error", _walks_sql(B, walks=sampling.WALKS) + _ERROR + O.cost_chain(S, B) + f"\nSELECT round(avg(abs(cost - v)), 6) AS mae, round(sqrt(avg((cost - v) * (cost - v))), 6) AS rmse, round(max(abs(cost - v)), 6) AS largest FROM est JOIN c{B} USING (id)")
def _(spark, d):
    return measures.sampling_error(nation(spark, d), S, B, sampling.WALKS).select(*r6("mae", "rmse", "largest"))


@query("a12_same_seeds", f"SELECT rank, id AS vector_id, id AS bounded_id, true AS same, 1.0::DOUBLE AS jaccard FROM ({O.greedy('nation', 'probability', 2, B)})")
def _(spark, d):
    """Both methods' seeds with their agreement; the twin computes the seeds by plain greedy selection."""
    g = nation(spark, d)
    a, b = cut(greedy.vector_greedy(g, 2, B)), cut(greedy.bounded_greedy(g, 2, B, batch=32))
    both = a.select("rank", F.col("id").alias("vector_id")).join(b.select("rank", F.col("id").alias("bounded_id")), "rank")
    return both.crossJoin(measures.same_seeds(a, b))


query("a14_coverage_overlap", _walks_sql(B) + f",\nmet AS (SELECT start, walk, count(DISTINCT node) AS c FROM walks WHERE node IN (3, 8) GROUP BY 1, 2) SELECT (SELECT count(*) FROM walks WHERE step = 0) AS walks, count(*) AS served, sum(CASE WHEN c > 1 THEN 1 ELSE 0 END)::BIGINT AS shared FROM met")(lambda spark, d: measures.coverage_overlap(sampled(spark, d), S))
for _g in ("nation", "supp", "part_r", "cs", "user", "page", "word", "geo", "doc"):
    _half = "count(*)" if _g in ("user", "word") else "count(*) // 2"
    query(f"w01_summary_{_g}", O.base(_g) + f",\nd AS (SELECT src, count(*) c FROM arcs GROUP BY src) SELECT (SELECT count(*) FROM nodes) AS n, count(*) AS m_arcs, CAST({_half} AS BIGINT) AS m_edges, (SELECT max(c) FROM d) AS max_degree, round(CAST({_half} AS DOUBLE) / (SELECT count(*) FROM nodes), 6) AS avg_arcs, round(count(*) / (SELECT count(*) FROM nodes)::DOUBLE, 6) AS avg_degree, min(weight) <> max(weight) AS weighted, round(avg(weight), 6) AS mean_weight FROM arcs")(
        lambda spark, d, g=_g: measures.graph_summary(graphs.GRAPHS[g](spark, d)).select("n", "m_arcs", "m_edges", "max_degree", *r6("avg_arcs", "avg_degree"), "weighted", *r6("mean_weight"))
    )
for _g in ("nation", "user", "page", "word", "doc"):
    query(f"m68_graph_{_g}", O.base(_g) + "\nSELECT src, dst, weight FROM arcs")(lambda spark, d, g=_g: graphs.GRAPHS[g](spark, d).arcs.select("src", "dst", "weight"))

# Utilities
query("m60_unit_draw", f"SELECT event_id, {unit_draw_sql('event_id', 'user_id')} AS draw FROM events")(lambda spark, d: table(spark, d, "events").select("event_id", unit_draw("event_id", "user_id").alias("draw")))
query("m61_hash_weights", O.base("nation") + f"\nSELECT src, dst, {O.costs_sql(1, 10)} AS cost FROM arcs")(lambda spark, d: hash_weights(graphs.g_nation(spark, d).arcs, 1, 10).select("src", "dst", "cost"))
query("w18_weight_policy", O.base("nation") + "\nSELECT src, dst, CAST(greatest(ceil(weight / 7.0 * 5), 1) AS INTEGER) AS cost FROM arcs")(lambda spark, d: weight_policy(graphs.g_nation(spark, d).arcs.withColumn("weight", F.col("weight") / 7), 5.0).select("src", "dst", "cost"))
query("m62_check_arcs", "SELECT CAST(0 AS BIGINT) AS broken")(lambda spark, d: graphs.check_arcs(nation(spark, d, "cost").arcs).agg(F.count("*").alias("broken")))
query("m63_degrees", O.base("user") + "\nSELECT id, coalesce(o.c, 0) AS out_degree, coalesce(i.c, 0) AS in_degree, coalesce(o.w, 0) AS out_weight, coalesce(i.w, 0) AS in_weight FROM nodes LEFT JOIN (SELECT src, count(*) c, sum(weight) w FROM arcs GROUP BY 1) o ON id = o.src LEFT JOIN (SELECT dst, count(*) c, sum(weight) w FROM arcs GROUP BY 1) i ON id = i.dst")(lambda spark, d: graphs.degrees(graphs.g_user(spark, d)))
_BFS = "WITH RECURSIVE " + O.base("page")[5:] + ",\nr AS (SELECT id, 0 AS layer FROM nodes WHERE id = 0 UNION SELECT dst, layer + 1 FROM r JOIN arcs ON src = id WHERE layer < 12)\n"
query("m64_bfs_layers", _BFS + "SELECT id, CAST(min(layer) AS INTEGER) AS layer FROM r GROUP BY id")(lambda spark, d: graphs.bfs_layers(graphs.g_page(spark, d), 0))
query("m64_bfs_subgraph", _BFS.rstrip() + ",\nf AS MATERIALIZED (SELECT id FROM r GROUP BY id ORDER BY min(layer), id LIMIT 40) SELECT src, dst, weight FROM arcs WHERE src IN (SELECT id FROM f) AND dst IN (SELECT id FROM f)")(
    lambda spark, d: graphs.bfs_subgraph(graphs.g_page(spark, d), 0, 40).arcs.select("src", "dst", "weight")
)
_CC = "WITH RECURSIVE " + O.base("geo")[5:] + ",\nr AS (SELECT id, id AS root FROM nodes UNION SELECT dst, root FROM r JOIN arcs ON src = id)\n"
query("m65_components", _CC + "SELECT id, min(root) AS root FROM r GROUP BY id")(lambda spark, d: graphs.components(graphs.g_geo(spark, d)))
query("m66_densify", O.base("user") + f",\nab AS (SELECT x.id src, y.id dst FROM nodes x CROSS JOIN nodes y WHERE x.id <> y.id AND NOT EXISTS (SELECT 1 FROM arcs WHERE src = x.id AND dst = y.id)), pick AS (SELECT src, dst, {unit_draw_sql('src', 'dst')} AS u FROM ab ORDER BY u, src, dst LIMIT greatest(0, 10000 - (SELECT count(*) FROM arcs))) SELECT src, dst, weight FROM arcs UNION ALL SELECT src, dst, 1 + floor(u * 10) FROM pick")(
    lambda spark, d: graphs.densify(graphs.g_user(spark, d), 10000).arcs
)
query("m66_densify_share", O.base("user") + f",\nab AS (SELECT x.id src, y.id dst FROM nodes x CROSS JOIN nodes y WHERE x.id <> y.id AND NOT EXISTS (SELECT 1 FROM arcs WHERE src = x.id AND dst = y.id)), pick AS (SELECT src, dst, {unit_draw_sql('src', 'dst')} AS u FROM ab ORDER BY u, src, dst LIMIT (SELECT least((SELECT count(*) FROM arcs), (SELECT count(*) FROM ab)) // 4)) SELECT src, dst, weight FROM arcs UNION ALL SELECT src, dst, 1 + floor(u * 10) FROM pick")(
    lambda spark, d: (lambda g: graphs.denser(Graph(g.nodes, cut(g.arcs), g.directed), 0.25).arcs)(graphs.g_user(spark, d))
)
query("m67_knn_graph", "WITH u AS (SELECT vec_id, list_transform(embedding, lambda x: x::DOUBLE) v FROM embeddings), n AS (SELECT vec_id, list_transform(v, lambda x: x / sqrt(list_dot_product(v, v))) v FROM u), s AS (SELECT a.vec_id src, b.vec_id dst, round(list_dot_product(a.v, b.v), 9) w FROM n a JOIN n b ON a.vec_id <> b.vec_id) SELECT src, dst FROM s QUALIFY row_number() OVER (PARTITION BY src ORDER BY w DESC, dst) <= 5")(
    lambda spark, d: graphs.knn(table(spark, d, "embeddings"), 5).select("src", "dst")
)
query("m69_index_nodes", "SELECT CAST(row_number() OVER (ORDER BY p_brand) - 1 AS BIGINT) AS id, p_brand AS key FROM (SELECT DISTINCT p_brand FROM part)")(lambda spark, d: graphs.index_nodes(table(spark, d, "part").select(F.col("p_brand").alias("key"))))
query("m70_adjacency_round_trip", O.base("nation", "probability") + "\nSELECT src, dst, round(p, 9) p FROM trans")(lambda spark, d: graphs.from_adjacency(graphs.to_adjacency(prepared(spark, d)[0])).select("src", "dst", F.round("p", 9).alias("p")))
