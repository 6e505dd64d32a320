"""Walk models: what an edge weight means for a random walk, and what a given walk is worth."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window

from .graphs import Graph

MODELS = ("uniform", "probability", "cost")


def transitions(g: Graph, model: str = "probability", sink: str = "stay") -> DataFrame:
    """(src, dst, p, step). uniform: 1 / out-degree; probability: share of the weight; cost: 1 / out-degree, each step using up ``cost``.

    A node without out-arcs keeps its walk (a loop with probability 1), or is an error with ``sink="error"``.
    """
    if model not in MODELS:
        raise ValueError(f"unknown walk model {model!r}")
    out = Window.partitionBy("src")
    p = F.col("weight") / F.sum("weight").over(out) if model == "probability" else 1 / F.count("*").over(out)
    cost = F.col("cost") if "cost" in g.arcs.columns else F.ceil("weight")
    step = cost.cast("int") if model == "cost" else F.lit(1)
    own = g.arcs.select("src", "dst", p.alias("p"), step.alias("step"))
    sinks = g.nodes.select(F.col("id").alias("src")).join(g.arcs.select("src").distinct(), "src", "left_anti")
    if sink == "error":
        if not sinks.isEmpty():
            raise ValueError("a node has no out-arc")
        return own
    return own.union(sinks.select("src", F.col("src").alias("dst"), F.lit(1.0), F.lit(1)))


def _hops(paths: DataFrame) -> DataFrame:
    pair = F.transform(F.slice("path", F.lit(2), F.size("path")), lambda x, i: F.struct(F.element_at("path", i + 1).alias("src"), x.alias("dst")))
    return paths.select("walk_id", F.explode_outer(pair).alias("h")).select("walk_id", "h.src", "h.dst")


def path_probability(paths: DataFrame, trans: DataFrame) -> DataFrame:
    """(walk_id, probability): the product of the transitions; 0 where one is missing, 1 for a walk of one node."""
    hop = _hops(paths).join(trans, ["src", "dst"], "left")
    missing = F.max((F.col("src").isNotNull() & F.col("p").isNull()).cast("int"))
    return hop.groupBy("walk_id").agg(F.when(missing == 1, 0.0).otherwise(F.exp(F.coalesce(F.sum(F.log("p")), F.lit(0.0)))).alias("probability"))


def path_cost(paths: DataFrame, trans: DataFrame, budget: int | None = None) -> DataFrame:
    """(walk_id, length, cost): steps, and what they use up, at most ``budget`` where one is given."""
    hop = _hops(paths).join(trans, ["src", "dst"], "left").groupBy("walk_id").agg(F.count("src").alias("length"), F.coalesce(F.sum("step"), F.lit(0)).alias("cost"))
    return hop.withColumn("cost", F.least("cost", F.lit(budget))) if budget is not None else hop


def is_hitting_path(path: Column | str, node: int) -> Column:
    """Whether the walk meets ``node`` at its end and nowhere else."""
    return F.array_position(path, F.lit(node).cast("bigint")) == F.size(path)


def is_hitting_path_set(path: Column | str, seeds: list[int]) -> Column:
    """Whether the walk's last node is in the set and no earlier one is."""
    ids = F.array(*[F.lit(s).cast("bigint") for s in seeds])
    path = F.col(path) if isinstance(path, str) else path
    return F.array_contains(ids, F.element_at(path, -1)) & ~F.exists(F.slice(path, F.lit(1), F.size(path) - 1), lambda x: F.array_contains(ids, x))


def enumerate_walks(trans: DataFrame, seeds: list[int], budget: int, starts: list[int] | None = None) -> DataFrame:
    """(start, path, probability, cost): every walk until it meets a seed or has used up the budget. Exponential; the definition itself, for tests."""
    first = trans.select("src").distinct()
    if starts is not None:
        first = first.where(F.col("src").isin(starts))
    live = first.select(F.col("src").alias("start"), F.array("src").alias("path"), F.lit(1.0).alias("probability"), F.lit(0).alias("cost"), F.col("src").alias("at"))
    done = live.where(F.col("at").isin(seeds))
    live = live.where(~F.col("at").isin(seeds))
    for _ in range(budget):
        step = live.join(trans, live["at"] == trans["src"]).select("start", F.concat("path", F.array("dst")).alias("path"), (F.col("probability") * F.col("p")).alias("probability"), F.least(F.col("cost") + F.col("step"), F.lit(budget)).alias("cost"), F.col("dst").alias("at"))
        # A walk that uses up the budget has not arrived in time, even if its last step meets a seed.
        ended = F.col("at").isin(seeds) | (F.col("cost") >= budget)
        done, live = done.union(step.where(ended)), step.where(~ended)
    return done.select("start", "path", "probability", "cost")


def enumerated_cost(trans: DataFrame, seeds: list[int], budget: int) -> DataFrame:
    """(id, cost) by summing over all walks."""
    return enumerate_walks(trans, seeds, budget).groupBy(F.col("start").alias("id")).agg(F.sum(F.col("probability") * F.col("cost")).alias("cost"))
