"""Bounded expected costs of arrival for all nodes at once, by sweeps over the arcs."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..session import cut
from .matrix import trap

#: Sweeps after which a long chain is materialised.
CUT_EVERY = 10


def _is_lagged(trans: DataFrame, lagged: bool | None) -> bool:
    """Whether some arc takes more than one unit. Asked of the data only where the caller does not say."""
    return trans.where("step > 1").limit(1).count() > 0 if lagged is None else lagged


def _sweep(trans: DataFrame, frames: list[DataFrame], b: int, lagged: bool, key: list[str]) -> DataFrame:
    """(key.., src, value): sum of p * (min(step, b) + the end's value with what is left). frames[k] has (key.., id, value) for budget k."""
    spent = F.least(F.col("step"), F.lit(b))
    if not lagged:
        arrived = trans.join(frames[b - 1], trans["dst"] == frames[b - 1]["id"])
        return arrived.groupBy(*key, "src").agg(F.sum(F.col("p") * (spent + F.col("value"))).alias("value"))
    past = reduce(DataFrame.unionByName, [f.withColumn("left_over", F.lit(k)) for k, f in enumerate(frames[:b])])
    # An arc that uses up the whole budget meets the frame of budget 0, which is all zeros.
    own = trans.withColumn("left_over", F.greatest(F.lit(b) - F.col("step"), F.lit(0)))
    joined = own.join(past, (own["dst"] == past["id"]) & (own["left_over"] == past["left_over"]))
    return joined.groupBy(*key, "src").agg(F.sum(F.col("p") * (spent + F.col("value"))).alias("value"))


def cost_frames(trans: DataFrame, seeds: list[int], budget: int, nodes: DataFrame, lagged: bool | None = None) -> list[DataFrame]:
    """Frames (id, value) of the expected cost for each budget 0..B; seeds cost 0. A sweep is one join and one aggregation."""
    lagged = _is_lagged(trans, lagged)
    own = trap(trans, seeds)
    frozen = nodes.where(F.col("id").isin(seeds)).select("id", F.lit(0.0).alias("value"))
    frames = [nodes.select("id", F.lit(0.0).alias("value"))]
    for b in range(1, budget + 1):
        new = _sweep(own, frames, b, lagged, []).select(F.col("src").alias("id"), "value").union(frozen)
        # With lags every later sweep reads every earlier frame, so each is written once.
        frames.append(cut(new) if lagged or b % CUT_EVERY == 0 else new)
    return frames


def cost_vector(trans: DataFrame, seeds: list[int], budget: int, nodes: DataFrame, keep_history: bool = False, lagged: bool | None = None) -> DataFrame:
    """(id, cost) for the budget, or (id, hist) with the costs for all budgets 0..B."""
    frames = cost_frames(trans, seeds, budget, nodes, lagged)
    if not keep_history:
        return frames[-1].select("id", F.col("value").alias("cost"))
    return history(frames).groupBy("id").agg(F.transform(F.array_sort(F.collect_list(F.struct("b", "value"))), lambda x: x["value"]).alias("hist"))


def history(frames: list[DataFrame]) -> DataFrame:
    """(id, b, value) from frames by budget."""
    return reduce(DataFrame.union, [f.select("id", F.lit(b).alias("b"), "value") for b, f in enumerate(frames)])


def cost_vectors(trans: DataFrame, sets: DataFrame, budget: int, nodes: DataFrame, lagged: bool | None = None) -> DataFrame:
    """(cand, id, cost) for many seed sets at once; ``sets`` has (cand, seed). The state has a row for each set and node."""
    lagged = _is_lagged(trans, lagged)
    # Neither side is broadcast by hand: the planner knows the sizes, and the join follows the partitions of the aggregation before it.
    sets = sets.select("cand", F.col("seed").alias("id"))
    frames = [sets.select("cand").distinct().crossJoin(nodes.select("id")).withColumn("value", F.lit(0.0))]
    for b in range(1, budget + 1):
        new = _sweep(trans, frames, b, lagged, ["cand"]).select("cand", F.col("src").alias("id"), "value")
        hit = new.join(sets.withColumn("hit", F.lit(1)), ["cand", "id"], "left")
        new = hit.select("cand", "id", F.when(F.col("hit").isNull(), F.col("value")).otherwise(0.0).alias("value"))
        frames.append(cut(new) if lagged else new)
    return frames[-1].select("cand", "id", F.col("value").alias("cost"))


def cost_recursive(trans: DataFrame, seeds: list[int], budget: int, nodes: DataFrame) -> DataFrame:
    """(id, cost) by the recursion over the remaining budget, written as one nested plan for unit steps."""
    out = nodes.select("id", F.when(F.col("id").isin(seeds), 0.0).otherwise(float(min(budget, 1))).alias("cost"))
    for _ in range(budget - 1):
        deeper = trans.join(out.select(F.col("id").alias("dst"), "cost"), "dst").groupBy(F.col("src").alias("id")).agg(F.sum(F.col("p") * F.col("cost")).alias("next"))
        out = deeper.select("id", F.when(F.col("id").isin(seeds), 0.0).otherwise(1 + F.col("next")).alias("cost"))
    return out


def cost_from_starts(trans: DataFrame, seeds: list[int], budget: int, starts: DataFrame) -> DataFrame:
    """(id, cost) by following each start's own walk forward and summing what has not arrived; what makes the baseline n times dearer. Unit steps."""
    live = starts.where(~F.col("id").isin(seeds)).select(F.col("id").alias("start"), F.col("id").alias("node"), F.lit(1.0).alias("mass"))
    own = trans.where(~F.col("dst").isin(seeds))
    alive = [live]
    for _ in range(budget - 1):
        live = live.join(own, live["node"] == own["src"]).groupBy("start", F.col("dst").alias("node")).agg(F.sum(F.col("mass") * F.col("p")).alias("mass"))
        alive.append(live)
    total = reduce(DataFrame.union, alive).groupBy(F.col("start").alias("id")).agg(F.sum("mass").alias("cost"))
    return starts.select("id").join(total, "id", "left").select("id", F.coalesce("cost", F.lit(0.0)).alias("cost"))


def cost_to_node(trans: DataFrame, node: int, budget: int, nodes: DataFrame) -> DataFrame:
    return cost_vector(trans, [node], budget, nodes)


def cost_unbounded(trans: DataFrame, seeds: list[int], nodes: DataFrame, tolerance: float = 1e-9, most: int = 10_000) -> DataFrame:
    """(id, cost) without a budget, by sweeps until no value moves by more than ``tolerance``. Unit or whole steps; a ValueError if it does not settle."""
    own = trap(trans, seeds)
    frozen = nodes.where(F.col("id").isin(seeds)).select("id", F.lit(0.0).alias("cost"))
    now = cut(nodes.select("id", F.lit(0.0).alias("cost")))
    for k in range(most):
        step = own.join(now.select(F.col("id").alias("dst"), "cost"), "dst").groupBy(F.col("src").alias("id")).agg(F.sum(F.col("p") * (F.col("step") + F.col("cost"))).alias("cost")).union(frozen)
        if k % CUT_EVERY == CUT_EVERY - 1:
            step = cut(step)
            far = step.join(now.withColumnRenamed("cost", "old"), "id").agg(F.max(F.abs(F.col("cost") - F.col("old")))).first()[0]
            if far is None or far <= tolerance:
                return step
        now = step
    raise ValueError("the expected cost does not settle; a node may never arrive")


def saved(cost: Column | str, budget: int) -> Column:
    return F.lit(float(budget)) - (F.col(cost) if isinstance(cost, str) else cost)


def objective(trans: DataFrame, seeds: list[int], budget: int, nodes: DataFrame, exact_sum: bool = False, lagged: bool | None = None) -> DataFrame:
    """One row (n, gain, gain_nonseed, gain_avg): the budget that all nodes save; 0 for no seeds. ``exact_sum`` adds decimals, in any order alike."""
    if not seeds:
        return nodes.agg(F.count("*").alias("n"), F.lit(0.0).alias("gain"), F.lit(0.0).alias("gain_nonseed"), F.lit(0.0).alias("gain_avg"))
    value = saved("cost", budget)
    value = value.cast("decimal(38,12)") if exact_sum else value
    own = cost_vector(trans, seeds, budget, nodes, lagged=lagged)
    out = own.agg(F.count("*").alias("n"), F.sum(value).cast("double").alias("gain"), F.coalesce(F.sum(F.when(~F.col("id").isin(seeds), value)), F.lit(0)).cast("double").alias("gain_nonseed"))
    return out.withColumn("gain_avg", F.col("gain") / F.col("n"))


def total_cost(trans: DataFrame, seeds: list[int], budget: int, nodes: DataFrame) -> DataFrame:
    """One row (n, total): the expected cost of all non-seeds; n * B minus it is the gain."""
    own = cost_vector(trans, seeds, budget, nodes)
    return own.agg(F.count("*").alias("n"), F.sum("cost").alias("total"))


def margin(trans: DataFrame, seeds: list[int], node: int, budget: int, nodes: DataFrame) -> DataFrame:
    """One row (id, margin): the gain that ``node`` adds to the seeds."""
    with_, without = objective(trans, [*seeds, node], budget, nodes), objective(trans, seeds, budget, nodes)
    return with_.select(F.col("gain").alias("a")).crossJoin(without.select(F.col("gain").alias("b"))).select(F.lit(node).cast("bigint").alias("id"), (F.col("a") - F.col("b")).alias("margin"))


def check_submodular(trans: DataFrame, small: list[int], large: list[int], node: int, budget: int, nodes: DataFrame) -> DataFrame:
    """One row (margin_small, margin_large, submodular, monotone) for a set, a larger one that holds it, and a node outside both."""
    a, b = margin(trans, small, node, budget, nodes).first()["margin"], margin(trans, large, node, budget, nodes).first()["margin"]
    return nodes.sparkSession.createDataFrame([(a, b, a >= b - 1e-9, b >= -1e-9)], "margin_small double, margin_large double, submodular boolean, monotone boolean")
