"""Greedy seed selection: per-start recursion, cost vectors, lazy and bounded re-evaluation, and exhaustive search.

All variants share one tie rule: gains are compared after rounding to nine digits, and among equals the least id wins. So the exact
variants choose the same seeds. The driver holds the seeds (at most k) and the candidates evaluated in a round, never the node table.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..schema import SEEDS
from ..session import cut
from . import block, bounds
from .expand import unit_step_graph, with_cost
from .graphs import Graph
from .hitting import _is_lagged, cost_frames, cost_vectors, history, objective
from .matrix import trap
from .models import transitions

DIGITS = 9
#: Rows of state, candidates times nodes, that one job holds at most; candidates beyond that wait for the next job.
STATE_ROWS = 50_000_000
#: Candidates that the driver takes from the order of ceilings at once, at most.
HEAD_ROWS = 4096


def prepare(g: Graph, budget: int, model: str, engine: str = "lag", capped: bool = True) -> tuple[DataFrame, DataFrame]:
    """(trans, nodes) for a model. The cost model runs on lags over the graph itself (``lag``) or on its unit-step expansion (``expand``)."""
    if model == "cost":
        g = with_cost(g)
        if engine == "expand":
            wide = unit_step_graph(g, budget if capped else None)
            return transitions(wide, "uniform"), wide.nodes
    return transitions(g, model), g.nodes


@dataclass
class Ready:
    """A model's transitions, written once for several methods and budgets up to ``budget``, and their arrays if the graph's size allows."""

    trans: DataFrame
    nodes: DataFrame
    held: block.Held | None
    budget: int
    model: str


def ready(g: Graph, budget: int, model: str) -> Ready:
    trans, nodes = prepare(g, budget, model)
    trans = cut(trans)
    return Ready(trans, nodes, block.hold(trans, nodes), budget, model)


def _better(margin: float, node: int, best: tuple[float, int] | None) -> bool:
    return best is None or (-round(margin, DIGITS), node) < (-round(best[0], DIGITS), best[1])


def set_gains(trans: DataFrame, nodes: DataFrame, sets: DataFrame, budget: int, lagged: bool, held: block.Held | None = None) -> DataFrame:
    """(cand, gain) for seed sets (cand, seed); costs count on original nodes only. ``held`` transitions are swept as arrays, others by joins."""
    if held is not None:
        return block.gains(held, sets, budget)
    costs = cost_vectors(trans, sets, budget, nodes, lagged)
    orig = nodes.where("kind = 'orig'").select("id")
    return costs.join(orig, "id", "left_semi").groupBy("cand").agg(F.sum(F.lit(float(budget)) - F.col("cost")).alias("gain"))


def gains_with(trans: DataFrame, nodes: DataFrame, seeds: list[int], cands: DataFrame, budget: int, lagged: bool, held: block.Held | None = None) -> DataFrame:
    """(cand, gain) of the seeds with each candidate added."""
    if held is not None and held.step is None:
        return block.with_each(held, seeds, cands, budget)
    own = cands.select(F.col("id").alias("cand"))
    seed = F.explode(F.concat(F.array(F.col("cand")), F.array(*[F.lit(int(s)).cast("bigint") for s in seeds]))) if seeds else F.col("cand")
    return set_gains(trans, nodes, own.select("cand", seed.alias("seed")), budget, lagged, held)


def recursive_gains(trans: DataFrame, nodes: DataFrame, seeds: list[int], cands: DataFrame, budget: int) -> DataFrame:
    """The same gains by following every start's walk for every candidate; the baseline's way. Unit steps."""
    orig = nodes.where("kind = 'orig'")
    own = trap(trans, seeds).where(~F.col("dst").isin(seeds))
    start = orig.where(~F.col("id").isin(seeds)).select(F.col("id").alias("start"))
    live = cands.select(F.col("id").alias("cand")).crossJoin(start).where("cand <> start").select("cand", "start", F.col("start").alias("node"), F.lit(1.0).alias("mass"))
    alive = [live]
    for _ in range(budget - 1):
        live = live.join(own, live["node"] == own["src"]).where("dst <> cand").groupBy("cand", "start", F.col("dst").alias("node")).agg(F.sum(F.col("mass") * F.col("p")).alias("mass"))
        alive.append(live)
    cost = reduce(DataFrame.union, alive).groupBy("cand").agg(F.sum("mass").alias("cost"))
    n = orig.count()
    return cands.select(F.col("id").alias("cand")).join(cost, "cand", "left").select("cand", (F.lit(float(n * budget)) - F.coalesce("cost", F.lit(0.0))).alias("gain"))


def _top(gains: DataFrame) -> tuple[int, float] | None:
    best = gains.withColumn("order", F.round("gain", DIGITS)).orderBy(F.desc("order"), "cand").select("cand", "gain").first()
    return None if best is None else (best["cand"], best["gain"])


def _result(nodes: DataFrame, found: list[tuple]) -> DataFrame:
    return nodes.sparkSession.createDataFrame([(r, int(i), float(m), float(x), int(e)) for r, (i, m, x, e) in enumerate(found, 1)], SEEDS)


def in_budget(n_nodes: int, batch: int | None = None) -> int:
    """Candidates of one job: ``batch``, or fewer if their state would pass STATE_ROWS."""
    room = max(1, STATE_ROWS // max(1, n_nodes))
    return min(batch or room, room)


def _parts(pool: DataFrame, n: int, batch: int) -> list[DataFrame]:
    """The candidates in parts of about ``batch``, by a hash."""
    count = -(-n // batch)
    return [pool] if count < 2 else [pool.where(F.pmod(F.xxhash64("id"), F.lit(count)) == i) for i in range(count)]


def _eligible(nodes: DataFrame, candidates: DataFrame | None) -> DataFrame:
    own = nodes.where("kind = 'orig'").select("id")
    return own if candidates is None else own.join(candidates.select("id").distinct(), "id", "left_semi")


def full_greedy(g: Graph, k: int, budget: int, model: str, evaluate: str, engine: str = "lag", batch: int | None = None, candidates: DataFrame | None = None, forced: list[int] | None = None, own: Ready | None = None) -> DataFrame:
    trans, nodes = (own.trans, own.nodes) if own else prepare(g, budget, model, "expand" if evaluate == "recursive" and model == "cost" else engine)
    trans = trans if own else cut(trans)
    lagged = _is_lagged(trans, None)
    pool = cut(_eligible(nodes, candidates))
    held = own.held if own else None
    batch = in_budget(nodes.count(), batch) if held is None else batch or max(1, pool.count())
    found: list[tuple] = []
    gain = 0.0
    for s in forced or []:
        new = objective_orig(trans, [*(f[0] for f in found), s], budget, nodes, lagged)
        found.append((s, new - gain, new, 1))
        gain = new
    while len(found) < k:
        seeds = [f[0] for f in found]
        left = pool.where(~F.col("id").isin(seeds))
        n = left.count()
        best = None
        for part in _parts(left, n, batch):
            top = _top(recursive_gains(trans, nodes, seeds, part, budget) if evaluate == "recursive" else gains_with(trans, nodes, seeds, part, budget, lagged, held))
            if top and _better(top[1], top[0], best):
                best = (top[1], top[0])
        if best is None:
            break
        found.append((best[1], best[0] - gain, best[0], n))
        gain = best[0]
    return _result(nodes, found)


def objective_orig(trans: DataFrame, seeds: list[int], budget: int, nodes: DataFrame, lagged: bool) -> float:
    if not seeds:
        return 0.0
    sets = nodes.sparkSession.createDataFrame([(0, int(s)) for s in seeds], "cand bigint, seed bigint")
    return float(set_gains(trans, nodes, sets, budget, lagged).first()["gain"])


def recursive_greedy(g: Graph, k: int, budget: int, model: str = "probability", **how) -> DataFrame:
    """The baseline: every candidate's gain by every start's own recursion. The cost model runs on the expansion."""
    return full_greedy(g, k, budget, model, "recursive", **how)


def vector_greedy(g: Graph, k: int, budget: int, model: str = "probability", **how) -> DataFrame:
    """Every candidate's gain by one cost vector; all candidates (or ``batch`` of them) in one job. ``own`` transitions are swept as arrays where they are held."""
    return full_greedy(g, k, budget, model, "vector", **how)


def prune_scan(cand: DataFrame, evaluate, batch: int, slack: float, most: int = HEAD_ROWS) -> tuple[tuple[float, int] | None, dict[int, float]]:
    """The best (margin, id) among candidates (id, ceiling), and the margins that were computed.

    Candidates are taken in order of their ceilings, ``batch`` at a time (doubling up to ``most`` if it is over 1), until no ceiling reaches the best
    margin. Each step reads on behind the last candidate of the step before.
    """
    seen: dict[int, float] = {}
    best: tuple[float, int] | None = None
    order, size, rest = F.round("ceiling", DIGITS), min(batch, most), cand
    while True:
        head = rest.select("id", "ceiling", order.alias("place")).orderBy(F.desc("place"), "id").limit(size).collect()
        if head:
            rest = cand.where((order < F.lit(head[-1]["place"])) | ((order == F.lit(head[-1]["place"])) & (F.col("id") > head[-1]["id"])))
        ids = [r["id"] for r in head if best is None or r["ceiling"] + slack >= best[0]]
        if not ids:
            return best, seen
        for i, m in evaluate(ids).items():
            seen[i] = m
            if _better(m, i, best):
                best = (m, i)
        size = min(size * 2, most) if batch > 1 else size


def bounded_greedy(g: Graph, k: int, budget: int, model: str = "probability", batch: int = 1, ceiling: str | None = "lemma4", engine: str = "lag", candidates: DataFrame | None = None, local: bool = False, warm_start: list[int] | None = None, own: Ready | None = None) -> DataFrame:
    """Lazy greedy with ceilings for the first round.

    ``ceiling``: lemma4; tail (its horizon is always the budget); round (a fresh ceiling in every round as well); None (no ceilings: the first round
    evaluates all). ``local`` evaluates candidates by the arcs near them instead of whole sweeps. ``warm_start`` seeds are evaluated first; margins
    of an earlier graph are no ceilings, so none is carried over. batch=1 counts evaluations as a sequential scan would.
    """
    trans, nodes = (own.trans, own.nodes) if own else prepare(g, budget, model, engine)
    trans = trans if own else cut(trans)
    lagged = _is_lagged(trans, None)
    spark = nodes.sparkSession
    pool = cut(_eligible(nodes, candidates))
    n = pool.count()
    slack = 1e-9 * max(n, 1) * budget
    room = in_budget(nodes.count())
    held = own.held if own else None
    costs = cut(nodes.select("id", F.explode(F.sequence(F.lit(0), F.lit(budget))).alias("b")).withColumn("value", F.col("b").cast("double"))) if local else None
    if ceiling is None:
        cand = pool.withColumn("ceiling", F.lit(float("inf")))
    else:
        rule = "tail" if ceiling == "tail" else "lemma4"
        cand = bounds.gain_ceiling(trans, budget, nodes, rule, lagged, held).join(pool, "id", "left_semi").select("id", "ceiling")
    cand = cut(cand)
    found: list[tuple] = []
    gain = 0.0
    while len(found) < min(k, n):
        seeds = [f[0] for f in found]
        cand = cand.where(~F.col("id").isin(seeds))
        if ceiling == "round" and seeds:
            fresh = bounds.round_ceiling(trans, seeds, budget, nodes, lagged).withColumnRenamed("ceiling", "fresh")
            cand = cut(cand.join(fresh, "id").select("id", F.least("ceiling", "fresh").alias("ceiling")))

        def evaluate(ids: list[int], seeds=seeds, gain=gain) -> dict[int, float]:
            some = spark.createDataFrame([(int(i),) for i in ids], "id bigint")
            if local:
                return {r["cand"]: r["margin"] for r in bounds.local_margin(trans, seeds, some, budget, costs).collect()}
            return {r["cand"]: r["gain"] - gain for r in gains_with(trans, nodes, seeds, some, budget, lagged, held).collect()}

        if ceiling is None and not seeds:
            every = [cut(gains_with(trans, nodes, [], part, budget, lagged, held).select(F.col("cand").alias("id"), F.col("gain").alias("ceiling"))) for part in _parts(cand, n, room)]
            every = reduce(DataFrame.union, every)
            top = _top(every.select(F.col("id").alias("cand"), F.col("ceiling").alias("gain")))
            best, seen, count, cand = (top[1], top[0]), {}, n, every
        else:
            first = evaluate([s for s in warm_start if s not in seeds]) if warm_start and len(seeds) < len(warm_start) else {}
            best, seen = prune_scan(cand if not first else _with_known(cand, first), evaluate, batch, slack, min(room, HEAD_ROWS))
            seen = {**first, **seen}
            count = len(seen)
        found.append((best[1], best[0], gain + best[0], count))
        gain += best[0]
        if seen:
            cand = cut(_with_known(cand, seen))
        if local:
            costs = cut(bounds.update_history(costs, trans, seeds, best[1], budget))
    return _result(nodes, found)


def _with_known(cand: DataFrame, known: dict[int, float]) -> DataFrame:
    """Ceilings lowered to the margins that were computed."""
    own = cand.sparkSession.createDataFrame([(int(i), float(m)) for i, m in known.items()], "id bigint, margin double")
    return cand.join(own, "id", "left").select("id", F.least("ceiling", F.coalesce("margin", "ceiling")).alias("ceiling"))


def lazy_greedy(g: Graph, k: int, budget: int, model: str = "probability", **how) -> DataFrame:
    """Lazy re-evaluation alone: the first round evaluates every candidate, later rounds use its margins as ceilings."""
    return bounded_greedy(g, k, budget, model, ceiling=None, **how)


def best_subset(g: Graph, k: int, budget: int, model: str = "probability") -> DataFrame:
    """One row (seeds, gain): the best set of k nodes, by trying them all. For tiny graphs."""
    trans, nodes = prepare(g, budget, model)
    trans = cut(trans)
    ids = nodes.where("kind = 'orig'").select("id")
    sets = ids.select(F.array("id").alias("seeds"))
    for _ in range(k - 1):
        sets = sets.join(ids, F.element_at("seeds", -1) < F.col("id")).select(F.concat("seeds", F.array("id")).alias("seeds"))
    sets = sets.withColumn("cand", F.xxhash64("seeds"))
    gains = set_gains(trans, nodes, sets.select("cand", F.explode("seeds").alias("seed")), budget, _is_lagged(trans, None))
    return gains.join(sets, "cand").orderBy(F.desc(F.round("gain", DIGITS)), "seeds").limit(1).select("seeds", "gain")


def rescore(g: Graph, seeds: list[int], budget: int, model: str = "probability", own: Ready | None = None) -> DataFrame:
    """A seeds frame with exact margins and gains for a given order of seeds, without evaluations of its own."""
    trans, nodes = (own.trans, own.nodes) if own else prepare(g, budget, model)
    trans = trans if own else cut(trans)
    if not seeds:
        return _result(nodes, [])
    if own and own.held is not None:
        scored = dict(enumerate(block.saved(own.held, [seeds[:r] for r in range(1, len(seeds) + 1)], budget), 1))
        return _result(nodes, [(s, scored[r] - scored.get(r - 1, 0.0), scored[r], 0) for r, s in enumerate(seeds, 1)])
    sets = nodes.sparkSession.createDataFrame([(r, int(s)) for r in range(1, len(seeds) + 1) for s in seeds[:r]], "cand bigint, seed bigint")
    gains = {r["cand"]: r["gain"] for r in set_gains(trans, nodes, sets, budget, _is_lagged(trans, None)).collect()}
    return _result(nodes, [(s, gains[r] - gains.get(r - 1, 0.0), gains[r], 0) for r, s in enumerate(seeds, 1)])
