"""Connected components of an edge table by alternating star contractions; nothing is collected to the driver."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .runtime import cut, ship
from .worker import tidy

EDGE = "a long, b long"


def roots_of(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(nodes, least node of each one's component) of a small edge list, by union with path halving."""
    nodes, flat = np.unique(np.concatenate([a, b]), return_inverse=True)
    up = list(range(len(nodes)))
    for x, y in zip(flat[: len(a)].tolist(), flat[len(a) :].tolist(), strict=True):
        while up[x] != x:
            up[x] = x = up[up[x]]
        while up[y] != y:
            up[y] = y = up[up[y]]
        if x != y:
            up[max(x, y)] = min(x, y)
    root = np.array(up, dtype=np.int64)
    while len(root) and (root[root] != root).any():
        root = root[root]
    return nodes, nodes[root] if len(nodes) else nodes


def _contract(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Turns the edges of a partition, a few hundred thousand at a time, into stars around the least node."""
    held: list[np.ndarray] = []
    rows = 0

    def flush() -> pa.RecordBatch:
        pairs = np.unique(np.concatenate(held), axis=0)
        nodes, root = roots_of(pairs[:, 0], pairs[:, 1])
        far = nodes != root
        return pa.RecordBatch.from_arrays([pa.array(root[far]), pa.array(nodes[far])], ["a", "b"])

    for batch in batches:
        held.append(np.stack([np.asarray(batch.column(0)), np.asarray(batch.column(1))], axis=1))
        rows += batch.num_rows
        if rows >= 400_000:
            yield flush()
            held, rows = [], 0
    if rows:
        yield flush()


def components(spark: SparkSession, edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """(id, root) for every node of an edge, root being the least id of its component.

    Each round links all larger neighbours of a node to its least neighbour, then the same for smaller ones. A hub's edges are only
    joined with one row of minima, which adaptive execution can split, and minima are aggregated before they are shuffled.
    """
    ship(spark)
    e = cut(spark, edges.select("a", "b").where("a <> b").mapInArrow(tidy(_contract), EDGE).distinct())
    if e.isEmpty():
        return e.select(F.col("a").alias("id"), F.col("b").alias("root"))
    seen = None
    for _ in range(max_rounds):
        both = e.union(e.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("m"))
        e = cut(spark, both.join(least, "a").where("b > a").select(F.col("m").alias("a"), "b").where("a <> b").distinct())
        low = e.groupBy("b").agg(F.min("a").alias("m"))
        hop = e.join(low, "b")
        e = cut(spark, hop.select(F.col("m").alias("a"), F.col("a").alias("b")).union(hop.select(F.col("m").alias("a"), "b")).where("a <> b").distinct())
        state = tuple(e.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first())
        if state == seen:
            break
        seen = state
    else:
        raise RuntimeError("components did not settle")
    return e.select(F.col("b").alias("id"), F.col("a").alias("root")).union(e.select(F.col("a").alias("id"), F.col("a").alias("root")).distinct())
