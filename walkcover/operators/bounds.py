"""Expected arrivals, and the ceilings of gains that they give for all nodes in one pass."""

from __future__ import annotations

from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..session import cut
from . import block
from .hitting import CUT_EVERY, _is_lagged, cost_frames, history
from .matrix import trap


def arrival_frames(trans: DataFrame, budget: int, nodes: DataFrame, seeds: list[int] | None = None, lagged: bool | None = None) -> list[DataFrame]:
    """Frames (id, value) of expected arrivals at each node after t = 0..B units, repeats counted; one walk starts at each original node outside the seeds.

    Walks end at seeds. A push sweep joins on the arc's start and adds up at its end; partial sums come before the shuffle.
    """
    seeds = seeds or []
    lagged = _is_lagged(trans, lagged)
    start = (F.col("kind") == "orig") & ~F.col("id").isin(seeds)
    own = trap(trans, seeds)
    frames = [nodes.select("id", F.when(start, 1.0).otherwise(0.0).alias("value"))]
    for t in range(1, budget + 1):
        if lagged:
            past = reduce(DataFrame.union, [f.select("id", "value", F.lit(k).alias("at")) for k, f in enumerate(frames)])
            joined = own.join(past, (own["src"] == past["id"]) & (past["at"] == F.lit(t) - own["step"]))
        else:
            joined = own.join(frames[-1], own["src"] == frames[-1]["id"])
        new = joined.groupBy(F.col("dst").alias("id")).agg(F.sum(F.col("p") * F.col("value")).alias("value"))
        frames.append(cut(new) if lagged or t % CUT_EVERY == 0 else new)
    return frames


def arrivals(trans: DataFrame, budget: int, nodes: DataFrame, seeds: list[int] | None = None, lagged: bool | None = None) -> DataFrame:
    """(id, hist): expected arrivals after 0..B units, zeros included."""
    frames = arrival_frames(trans, budget, nodes, seeds, lagged)
    rows = history(frames).groupBy("id").agg(F.map_from_entries(F.collect_list(F.struct("b", "value"))).alias("m"))
    return nodes.select("id").join(rows, "id", "left").select("id", F.transform(F.sequence(F.lit(0), F.lit(budget)), lambda t: F.coalesce(F.try_element_at("m", t), F.lit(0.0))).alias("hist"))


def _below(t: Column) -> Column:
    """sum of (t - s) * F_s over 0 < s < t."""
    return F.aggregate(F.sequence(F.lit(0), t), F.lit(0.0), lambda a, s: a + F.when((s > 0) & (s < t), (t - s) * F.element_at("hist", s + 1)).otherwise(0.0))


def gain_ceiling(trans: DataFrame, budget: int, nodes: DataFrame, rule: str = "lemma4", lagged: bool | None = None, held: block.Held | None = None) -> DataFrame:
    """(id, ceiling, rho): no first seed can gain more than its ceiling.

    rho is the first time by which the arrivals reach n - 1, or the budget where they never do; ``rule="tail"`` always takes the budget.
    ``held`` transitions of unit steps are pushed as arrays.
    """
    orig = nodes.where("kind = 'orig'")
    n = orig.count()
    if held is not None and held.step is None:
        pushed = np.stack(block.arrivals(held, budget, np.zeros(0, dtype=np.int64)), axis=1)
        hist = nodes.sparkSession.createDataFrame(pa.table({"id": pa.array(held.ids, pa.int64()), "hist": pa.ListArray.from_arrays(np.arange(len(pushed) + 1, dtype=np.int32) * (budget + 1), pushed.ravel())}))
    else:
        hist = arrivals(trans, budget, nodes, lagged=lagged)
    hist = hist.join(orig.select("id"), "id", "left_semi")
    covered = lambda t: F.aggregate(F.slice("hist", F.lit(2), t), F.lit(0.0), lambda a, x: a + x) >= n - 1 - 1e-9
    first = F.coalesce(F.array_min(F.filter(F.sequence(F.lit(1), F.lit(budget)), covered)), F.lit(budget))
    out = hist.withColumn("rho", first if rule == "lemma4" else F.lit(budget))
    return out.select("id", (F.lit(float(budget)) - F.col("rho")).alias("spare"), "rho", _below(F.col("rho")).alias("sum")).select("id", (F.col("spare") * n + F.col("rho") + F.col("sum")).alias("ceiling"), "rho")


def arrival_cost_floor(trans: DataFrame, budget: int, nodes: DataFrame, lagged: bool | None = None) -> DataFrame:
    """(id, horizon, floor): a lower bound of the total cost with that one seed, for each horizon 1..B; the greatest is at rho."""
    n = nodes.where("kind = 'orig'").count()
    hist = arrivals(trans, budget, nodes, lagged=lagged).join(nodes.where("kind = 'orig'").select("id"), "id", "left_semi")
    wide = hist.withColumn("horizon", F.explode(F.sequence(F.lit(1), F.lit(budget))))
    return wide.select("id", "horizon", (F.col("horizon") * float(n - 1) - _below(F.col("horizon"))).alias("floor"))


def first_arrivals(trans: DataFrame, node: int, budget: int, nodes: DataFrame) -> DataFrame:
    """(t, arrivals): walks that first meet ``node`` after t units, for t < B; at t = B all that have not met it before. Unit steps."""
    n = nodes.count()
    own = trap(trans, [node])
    mass = nodes.where(F.col("id") != node).select("id", F.lit(1.0).alias("value"))
    parts = []
    for t in range(1, budget):
        mass = own.join(mass, own["src"] == mass["id"]).groupBy(F.col("dst").alias("id")).agg(F.sum(F.col("p") * F.col("value")).alias("value"))
        parts.append(mass.where(F.col("id") == node).agg(F.coalesce(F.sum("value"), F.lit(0.0)).alias("arrivals")).select(F.lit(t).alias("t"), "arrivals"))
        mass = mass.where(F.col("id") != node)
    if not parts:
        return nodes.sparkSession.createDataFrame([(budget, float(n - 1))], "t int, arrivals double")
    early = reduce(DataFrame.union, parts)
    late = early.agg((F.lit(float(n - 1)) - F.sum("arrivals")).alias("arrivals")).select(F.lit(budget).alias("t"), "arrivals")
    return early.union(late)


def round_ceiling(trans: DataFrame, seeds: list[int], budget: int, nodes: DataFrame, lagged: bool | None = None) -> DataFrame:
    """(id, ceiling): no next seed can gain more than its arrivals times its own remaining cost; one push and one pull pass for all nodes."""
    lagged = _is_lagged(trans, lagged)
    push = history(arrival_frames(trans, budget - 1, nodes, seeds, lagged)).select("id", F.col("b").alias("t"), F.col("value").alias("f"))
    pull = history(cost_frames(trans, seeds, budget, nodes, lagged)).select("id", (F.lit(budget) - F.col("b")).alias("t"), F.col("value").alias("c"))
    own = push.join(pull, ["id", "t"]).groupBy("id").agg(F.sum(F.col("f") * F.col("c")).alias("ceiling"))
    return nodes.where((F.col("kind") == "orig") & ~F.col("id").isin(seeds)).select("id").join(own, "id", "left").select("id", F.coalesce("ceiling", F.lit(0.0)).alias("ceiling"))


def backward_frontier(trans: DataFrame, seeds: list[int], cands: DataFrame, budget: int) -> DataFrame:
    """(cand, node, t, h): the chance that a walk from node first meets cand after t < B units, and no seed before. Sparse: only what leads to cand."""
    lagged = _is_lagged(trans, None)
    frames = [cands.select(F.col("id").alias("cand"), F.col("id").alias("node"), F.lit(0).alias("t"), F.lit(1.0).alias("h"))]
    own = trap(trans, seeds)
    for t in range(1, budget):
        past = reduce(DataFrame.union, frames) if lagged else frames[-1]
        joined = own.join(past, (own["dst"] == past["node"]) & (past["t"] == F.lit(t) - own["step"])).where("src <> cand")
        new = joined.groupBy("cand", F.col("src").alias("node")).agg(F.sum(F.col("p") * F.col("h")).alias("h")).select("cand", "node", F.lit(t).alias("t"), "h")
        frames.append(cut(new) if lagged else new)
    return reduce(DataFrame.union, frames)


def local_margin(trans: DataFrame, seeds: list[int], cands: DataFrame, budget: int, costs: DataFrame) -> DataFrame:
    """(cand, margin), exact, from the arcs within B - 1 units of each candidate only. ``costs`` has (id, b, value) under the seeds."""
    front = backward_frontier(trans, seeds, cands, budget).groupBy("cand", "t").agg(F.sum("h").alias("a"))
    own = costs.select(F.col("id").alias("cand"), (F.lit(budget) - F.col("b")).alias("t"), "value")
    return front.join(own, ["cand", "t"]).groupBy("cand").agg(F.sum(F.col("a") * F.col("value")).alias("margin"))


def update_history(costs: DataFrame, trans: DataFrame, seeds: list[int], node: int, budget: int) -> DataFrame:
    """(id, b, value) after ``node`` joins the seeds: only nodes whose walks can meet it change."""
    spark = costs.sparkSession
    front = backward_frontier(trans, seeds, spark.createDataFrame([(node,)], "id bigint"), budget + 1).select(F.col("node").alias("id"), "t", "h")
    own = costs.where(F.col("id") == node).select(F.col("b").alias("rest"), F.col("value").alias("c"))
    # The node's own history has B + 1 rows.
    delta = front.join(F.broadcast(own), F.lit(True)).select("id", (F.col("t") + F.col("rest")).alias("b"), (F.col("h") * F.col("c")).alias("d")).where(F.col("b") <= budget)
    delta = delta.groupBy("id", "b").agg(F.sum("d").alias("d"))
    return costs.join(delta, ["id", "b"], "left").select("id", "b", (F.col("value") - F.coalesce("d", F.lit(0.0))).alias("value"))


def update_arrivals(hist: DataFrame, trans: DataFrame, seeds: list[int], node: int, budget: int) -> DataFrame:
    """(id, b, value) of arrivals after ``node`` joins the seeds: what its walkers would have carried on is taken off. Unit steps."""
    own = trap(trans, [*seeds, node])
    first = trap(trans, seeds).where(F.col("src") == node)
    rows = hist.where(F.col("id") == node)
    lost = [rows.where("b = 0").select("id", F.lit(0).alias("b"), F.col("value").alias("d"))]
    # What leaves the node at each time no longer does, and is pushed on like any mass.
    for t in range(1, budget + 1):
        left = rows.where(F.col("b") == t - 1).join(first, F.col("id") == F.col("src")).select("dst", (F.col("p") * F.col("value")).alias("d"))
        on = lost[-1].where(F.col("id") != node).join(own, F.col("id") == F.col("src")).select("dst", (F.col("p") * F.col("d")).alias("d"))
        lost.append(left.union(on).groupBy(F.col("dst").alias("id")).agg(F.sum("d").alias("d")).select("id", F.lit(t).alias("b"), "d"))
    delta = reduce(DataFrame.union, lost)
    changed = hist.join(delta, ["id", "b"], "left")
    return changed.select("id", "b", (F.col("value") - F.coalesce("d", F.lit(0.0))).alias("value"))
