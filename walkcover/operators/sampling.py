"""Simulated walks: a baseline whose cost does not depend on the arcs, but on walks, nodes and the budget."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window

from ..functions.draws import unit_draw
from ..session import cut
from . import block
from .graphs import Graph
from .greedy import DIGITS, Ready, _with_known, prepare, prune_scan, rescore

WALKS = 500


def intervals(trans: DataFrame) -> DataFrame:
    """Each arc's share of its start's draws, [lo, hi), in the order of the arcs' ends; the last one of each start is closed at 1."""
    w = Window.partitionBy("src").orderBy("dst")
    hi = F.sum("p").over(w.rowsBetween(Window.unboundedPreceding, 0))
    last = F.lead("dst").over(w).isNull()
    return trans.select("src", "dst", "step", "p", (hi - F.col("p")).alias("lo"), F.when(last, 2.0).otherwise(hi).alias("hi"))


def simulate_walks(trans: DataFrame, starts: DataFrame, walks: int, budget: int, seed: int = 42) -> DataFrame:
    """(start, walk, step, node) with step = what the walk has used up on arriving; the walk stops when the next arc would end at the budget or later.

    Draws come from a hash of start, walk and hop, so a walk is the same on every run and engine. Each hop is one join with adjacency rows.
    """
    adj = cut(intervals(trans).groupBy("src").agg(F.array_sort(F.collect_list(F.struct("dst", "step", "hi"))).alias("nbrs")))
    live = starts.select(F.col("id").alias("start")).withColumn("walk", F.explode(F.sequence(F.lit(0), F.lit(walks - 1)))).select("start", "walk", F.lit(0).alias("step"), F.col("start").alias("node"))
    out = live
    for hop in range(1, budget + 1):
        draw = unit_draw("start", "walk", F.lit(hop), seed=seed)
        pick = F.element_at(F.filter("nbrs", lambda a: F.col("draw") < a["hi"]), 1)
        moved = live.withColumn("draw", draw).join(adj, live["node"] == adj["src"]).withColumn("arc", pick)
        # Each hop is written once, or every later one would walk it again.
        live = cut(moved.select("start", "walk", (F.col("step") + F.col("arc.step")).cast("int").alias("step"), F.col("arc.dst").alias("node")).where(F.col("step") < budget))
        out = out.union(live)
    return out


def visit_index(walks: DataFrame) -> DataFrame:
    """(node, start, walk, step): when each walk first met each node."""
    return walks.groupBy("node", "start", "walk").agg(F.min("step").alias("step"))


def sampled_cost(walks: DataFrame, seeds: list[int], budget: int, n_walks: int) -> DataFrame:
    """(id, cost): each start's mean of what its walks used up before a seed, the budget where they met none."""
    hit = walks.where(F.col("node").isin(seeds)).groupBy("start", "walk").agg(F.min("step").alias("step"))
    saved = hit.groupBy("start").agg(F.sum(F.lit(budget) - F.col("step")).alias("saved"))
    own = walks.select("start").distinct().join(saved, "start", "left")
    return own.select(F.col("start").alias("id"), (F.lit(float(budget)) - F.coalesce("saved", F.lit(0)) / n_walks).alias("cost"))


def sampled_objective(walks: DataFrame, seeds: list[int], budget: int, n_walks: int) -> DataFrame:
    return sampled_cost(walks, seeds, budget, n_walks).agg(F.count("*").alias("n"), F.sum(F.lit(float(budget)) - F.col("cost")).alias("gain"))


def sampled_select(index: DataFrame, k: int, budget: int, n_walks: int, batch: int = 64) -> list[tuple[int, float]]:
    """(id, sampled margin) of k seeds, lazily: the whole index is summed once, and these margins are ceilings of all later ones.

    Margins only shrink as seeds are added, so each later round reads the visits of the few nodes whose ceilings reach the best margin.
    """
    gain = F.lit(budget) - F.col("step")
    cand = cut(index.groupBy("node").agg((F.sum(gain) / n_walks).alias("ceiling")).select(F.col("node").alias("id"), "ceiling"))
    best, found = None, []
    for r in range(k):
        cand = cand.where(~F.col("id").isin([f[0] for f in found]))
        if r == 0:
            top = cand.orderBy(F.desc(F.round("ceiling", DIGITS)), "id").first()
            pick, seen = (None if top is None else (top["ceiling"], top["id"])), {}
        else:

            def evaluate(ids: list[int], best=best) -> dict[int, float]:
                own = index.where(F.col("node").isin(ids)).join(best, ["start", "walk"], "left")
                more = F.greatest(F.coalesce("best", F.lit(budget)) - F.col("step"), F.lit(0))
                return {x["node"]: x["margin"] for x in own.groupBy("node").agg((F.sum(more) / n_walks).alias("margin")).collect()}

            pick, seen = prune_scan(cand, evaluate, batch, 1e-9 * budget)
        if pick is None:
            break
        found.append((pick[1], pick[0]))
        if seen:
            cand = cut(_with_known(cand, seen))
        new = index.where(F.col("node") == pick[1]).select("start", "walk", F.col("step").alias("new"))
        best = new.withColumnRenamed("new", "best") if best is None else best.join(new, ["start", "walk"], "full_outer").select("start", "walk", F.least(F.coalesce("best", F.lit(budget)), F.coalesce("new", F.lit(budget))).alias("best"))
        best = cut(best)
    return found


def sampled_greedy(g: Graph, k: int, budget: int, model: str = "probability", walks: int = WALKS, seed: int = 42, own: Ready | None = None) -> DataFrame:
    """Seeds chosen on simulated walks, with margins and gains scored exactly. ``own`` transitions of unit steps are walked as arrays where they are held."""
    if own and own.held is not None and own.held.step is None:
        paths = block.walk(own.held, g.nodes.sparkSession, walks, max(budget, own.budget), seed)
        return rescore(g, [i for i, _ in block.sampled_select(own.held, paths, k, walks, budget)], budget, model, own)
    trans, nodes = prepare(g, budget, model)
    index = cut(visit_index(simulate_walks(cut(trans), nodes, walks, budget, seed)))
    return rescore(g, [i for i, _ in sampled_select(index, k, budget, walks)], budget, model)
