"""One-shot rankings: baselines and controls. Their seeds are scored exactly."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.draws import unit_draw
from ..session import cut
from . import block
from .graphs import Graph, degrees
from .greedy import DIGITS, Ready, gains_with, prepare
from .hitting import _is_lagged


def degree_rank(g: Graph, k: int, by: str = "out_degree") -> DataFrame:
    """(rank, id, score) of the k nodes with the greatest degree; ties by id. ``by`` is a column of degrees()."""
    return _ranked(degrees(g).select("id", F.col(by).cast("double").alias("score")), k)


def pagerank(g: Graph, damping: float = 0.85, iterations: int = 20, tolerance: float | None = None, own: Ready | None = None) -> DataFrame:
    """(id, score) by weight-proportional steps; the mass of nodes without out-arcs is shared by all.

    With ``tolerance``, as many steps (by threes) as it takes until the scores move by no more than that in sum, ``iterations`` or not.
    ``own`` shares of weights are pushed as arrays where they are held.
    """
    if tolerance is None and own and own.held is not None and own.model == "probability":
        ends = g.nodes.select("id").join(g.arcs.select(F.col("src").alias("id")).distinct(), "id", "left_anti").toArrow()["id"].to_numpy()
        return _pushed(own.held, g.nodes.sparkSession, ends, damping, iterations)
    n = g.nodes.count()
    total = g.arcs.groupBy("src").agg(F.sum("weight").alias("total"))
    arcs = cut(g.arcs.join(total, "src").select("src", "dst", (F.col("weight") / F.col("total")).alias("p")))
    has_out = arcs.select(F.col("src").alias("id")).distinct().withColumn("out", F.lit(1))
    nodes = cut(g.nodes.select("id").join(has_out, "id", "left"))
    score = nodes.select("id", "out", F.lit(1.0 / max(n, 1)).alias("score"))
    k, written = 0, score
    while k < iterations or tolerance is not None:
        push = arcs.join(score, arcs["src"] == score["id"]).groupBy(F.col("dst").alias("id")).agg(F.sum(F.col("p") * F.col("score")).alias("got"))
        loose = score.agg(F.coalesce(F.sum(F.when(F.col("out").isNull(), F.col("score"))), F.lit(0.0)).alias("loose"))
        score = nodes.join(push, "id", "left").crossJoin(F.broadcast(loose)).select("id", "out", (F.lit((1 - damping) / max(n, 1)) + damping * (F.coalesce("got", F.lit(0.0)) + F.col("loose") / n)).alias("score"))
        k += 1
        if k % 3 == 0:
            score = cut(score)
            if tolerance is not None and score.join(written.select("id", F.col("score").alias("old")), "id").agg(F.sum(F.abs(F.col("score") - F.col("old")))).first()[0] <= tolerance:
                break
            written = score
    return score.select("id", "score")


def _pushed(held: block.Held, spark: SparkSession, ends: np.ndarray, damping: float, iterations: int) -> DataFrame:
    """The scores by array sweeps; ``ends`` are the nodes without out-arcs."""
    n, ends = max(len(held.ids), 1), held.places(ends)
    score = np.full(len(held.ids), 1.0 / n)
    for _ in range(iterations):
        loose = score[ends].sum()
        score[ends] = 0.0
        score = (1 - damping) / n + damping * (held.push(score) + loose / n)
    return spark.createDataFrame(pa.table({"id": pa.array(held.ids, pa.int64()), "score": score}))


def pagerank_rank(g: Graph, k: int, damping: float = 0.85, iterations: int = 20, own: Ready | None = None) -> DataFrame:
    return _ranked(pagerank(g, damping, iterations, own=own), k)


def random_rank(g: Graph, k: int, seed: int = 42) -> DataFrame:
    return _ranked(g.nodes.where("kind = 'orig'").select("id", unit_draw("id", seed=seed).alias("score")), k)


def solo_gain_rank(g: Graph, k: int, budget: int, model: str = "probability") -> DataFrame:
    """The k nodes with the greatest gain each by itself, without regard to what they share."""
    trans, nodes = prepare(g, budget, model)
    trans = cut(trans)
    solo = gains_with(trans, nodes, [], nodes.where("kind = 'orig'"), budget, _is_lagged(trans, None))
    return _ranked(solo.select(F.col("cand").alias("id"), F.col("gain").alias("score")), k)


def _ranked(scores: DataFrame, k: int) -> DataFrame:
    """The top k rows leave the executors' partial tops; only these few are numbered."""
    top = scores.orderBy(F.desc(F.round("score", DIGITS)), "id").limit(k)
    rows = [(r, x["id"], float(x["score"])) for r, x in enumerate(top.collect(), 1)]
    return scores.sparkSession.createDataFrame(rows, "rank int, id bigint, score double")


def ids(ranked: DataFrame) -> list[int]:
    return [r["id"] for r in ranked.orderBy("rank").collect()]
