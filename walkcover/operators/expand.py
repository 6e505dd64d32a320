"""Unit-step graphs: each arc of whole cost becomes a path of unit arcs."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .graphs import Graph
from .hitting import cost_vector
from .models import transitions


def with_cost(g: Graph) -> Graph:
    """The graph with a whole cost column; where it has none, its weights rounded up."""
    arcs = g.arcs if "cost" in g.arcs.columns else g.arcs.withColumn("cost", F.ceil("weight").cast("int"))
    return Graph(g.nodes, arcs, g.directed)


def unit_step_graph(g: Graph, cap: int | None = None) -> Graph:
    """An arc of cost w becomes w arcs over w - 1 further nodes, each direction with nodes of its own. ``cap`` cuts costs at the budget first.

    A further node's id is a negative hash of (src, dst, place), so no ranking of all nodes is needed.
    """
    arcs = with_cost(g).arcs
    cost = F.least("cost", F.lit(cap)) if cap else F.col("cost")
    node = lambda k: F.when(k == 0, F.col("src")).when(k == F.col("w"), F.col("dst")).otherwise(-F.shiftrightunsigned(F.xxhash64("src", "dst", k), 2) - 1)
    steps = arcs.select("src", "dst", cost.cast("int").alias("w")).withColumn("k", F.explode(F.sequence(F.lit(0), F.col("w") - 1)))
    unit = steps.select(node(F.col("k")).alias("src"), node(F.col("k") + 1).alias("dst"), F.lit(1.0).alias("weight"))
    inner = unit.where("dst < 0").select(F.col("dst").alias("id"), F.lit("step").alias("kind"), F.lit(None).cast("string").alias("key"))
    return Graph(g.nodes.select("id", "kind", "key").union(inner), unit, True)


def expansion_size(g: Graph, cap: int | None = None) -> DataFrame:
    """One row (nodes, arcs, mean_cost) of the expansion, counted without building it."""
    cost = F.least("cost", F.lit(cap)) if cap else F.col("cost")
    arcs = with_cost(g).arcs.agg(F.sum(cost - 1).cast("bigint").alias("extra"), F.sum(cost).cast("bigint").alias("arcs"), F.avg(cost).alias("mean_cost"))
    return arcs.crossJoin(g.nodes.agg(F.count("*").alias("n"))).select((F.col("n") + F.coalesce("extra", F.lit(0))).alias("nodes"), F.coalesce("arcs", F.lit(0)).alias("arcs"), "mean_cost")


def mean_weight(g: Graph) -> DataFrame:
    return with_cost(g).arcs.agg(F.avg("cost").alias("mean_cost"))


def both_costs(g: Graph, seeds: list[int], budget: int, cap: int | None = None) -> DataFrame:
    """(id, on_expansion, on_lags): the uniform cost on the expansion and the cost model's on the graph itself."""
    wide = unit_step_graph(g, cap)
    a = cost_vector(transitions(wide, "uniform"), seeds, budget, wide.nodes, lagged=False).select("id", F.col("cost").alias("on_expansion"))
    b = cost_vector(transitions(with_cost(g), "cost"), seeds, budget, g.nodes).select("id", F.col("cost").alias("on_lags"))
    return a.join(b, "id")


def check_expansion(g: Graph, seeds: list[int], budget: int, cap: int | None = None) -> DataFrame:
    """One row (n, largest_difference) between the uniform cost on the expansion and the cost model on the graph itself."""
    return both_costs(g, seeds, budget, cap).agg(F.count("*").alias("n"), F.max(F.abs(F.col("on_expansion") - F.col("on_lags"))).alias("largest_difference"))
