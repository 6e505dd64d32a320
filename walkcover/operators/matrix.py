"""The walk as sparse matrices in coordinate form: trapping, blocks, powers and expected visits. Powers are for small graphs."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def trap(trans: DataFrame, seeds: list[int], mode: str = "zero") -> DataFrame:
    """Seeds keep walks: their out-arcs go ("zero"), or become a loop with probability 1 ("absorb"). At most some hundred seeds."""
    out = trans.where(~F.col("src").isin(seeds))
    if mode == "zero" or not seeds:
        return out
    own = trans.sparkSession.createDataFrame([(int(s), int(s), 1.0, 1) for s in seeds], "src bigint, dst bigint, p double, step int")
    return out.select("src", "dst", "p", "step").union(own)


def nontrap_block(trans: DataFrame, seeds: list[int]) -> DataFrame:
    return trans.where(~F.col("src").isin(seeds) & ~F.col("dst").isin(seeds))


def exit_block(trans: DataFrame, seeds: list[int]) -> DataFrame:
    return trans.where(~F.col("src").isin(seeds) & F.col("dst").isin(seeds))


def identity(nodes: DataFrame) -> DataFrame:
    return nodes.select(F.col("id").alias("i"), F.col("id").alias("j"), F.lit(1.0).alias("q"))


def matrix_power(trans: DataFrame, t: int, nodes: DataFrame) -> DataFrame:
    """(i, j, q): the chance that a walk of t steps from i ends at j."""
    one = trans.select(F.col("src"), F.col("dst"), F.col("p"))
    out = identity(nodes)
    for _ in range(t):
        out = out.join(one, F.col("j") == F.col("src")).groupBy("i", F.col("dst").alias("k")).agg(F.sum(F.col("q") * F.col("p")).alias("q")).select("i", F.col("k").alias("j"), "q")
    return out


def fundamental_matrix(trans: DataFrame, seeds: list[int], budget: int, nodes: DataFrame, convention: str = "walk") -> DataFrame:
    """(src, dst, visits): expected visits to non-seeds, summed over powers 0..B-1 ("walk", the start counts) or 1..B ("printed")."""
    own, free = nontrap_block(trans, seeds), nodes.where(~F.col("id").isin(seeds))
    powers = range(budget) if convention == "walk" else range(1, budget + 1)
    every = reduce(DataFrame.union, [matrix_power(own, t, free) for t in powers])
    return every.groupBy(F.col("i").alias("src"), F.col("j").alias("dst")).agg(F.sum("q").alias("visits"))


def cost_matrix(trans: DataFrame, seeds: list[int], budget: int, nodes: DataFrame) -> DataFrame:
    """(id, cost): the fundamental matrix's row sums, the dear way to a cost vector."""
    sums = fundamental_matrix(trans, seeds, budget, nodes).groupBy(F.col("src").alias("id")).agg(F.sum("visits").alias("cost"))
    return nodes.select("id").join(sums, "id", "left").select("id", F.coalesce("cost", F.lit(0.0)).alias("cost"))


def visit_counts(paths: DataFrame, seeds: list[int]) -> DataFrame:
    """(walk_id, node, visits): how often each walk meets each non-seed, the start included; a hitting walk's length is their sum."""
    return paths.select("walk_id", F.explode("path").alias("node")).where(~F.col("node").isin(seeds)).groupBy("walk_id", "node").agg(F.count("*").alias("visits"))
