"""User-defined functions: SQL, pandas, Arrow, aggregate and table functions. The built-in operators do not need them; users of small groups do."""

from __future__ import annotations

import bisect
import hashlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..session import ship


def register_sql(spark: SparkSession) -> None:
    """walkcover_draw(key, seed): the portable draw; walkcover_spent(step, left_over, budget): what an arc and the walk beyond it use up."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION walkcover_draw(k STRING, seed INT) RETURNS DOUBLE RETURN CAST(conv(substr(md5(concat(k, '|', seed)), 1, 8), 16, 10) AS DOUBLE) / 4294967296.0")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION walkcover_spent(step INT, beyond DOUBLE, budget INT) RETURNS DOUBLE RETURN least(step + beyond, budget)")


def ceiling_udf(n: int, budget: int):
    """A pandas function from a node's arrivals (0..B) to its ceiling, to cross-check the built-in expression."""

    @F.pandas_udf("double")
    def ceiling(hist: pd.Series) -> pd.Series:
        f = np.stack(hist.to_numpy())
        reach = np.cumsum(f[:, 1:], axis=1) >= n - 1 - 1e-9
        rho = np.where(reach.any(axis=1), reach.argmax(axis=1) + 1, budget)
        t = np.arange(budget + 1)
        weight = np.where((t > 0) & (t < rho[:, None]), rho[:, None] - t, 0)
        return pd.Series((budget - rho) * n + rho + (weight * f).sum(axis=1))

    return ceiling


@F.pandas_udf(T.DoubleType())
def saved_budget(cost: pd.Series, budget: pd.Series) -> float:
    """A grouped aggregate: the budget that the group's nodes save."""
    return float((budget - cost).sum())


@F.udtf(returnType=T.StructType([T.StructField("src", T.LongType()), T.StructField("dst", T.LongType())]))
class UnitSteps:
    """The unit arcs of one arc of whole cost; inner nodes are negative numbers made of the arc's number and the place."""

    def eval(self, arc: int, src: int, dst: int, cost: int):
        inner = [-(arc * 1_000_000 + k) for k in range(1, cost)]
        yield from zip([src, *inner], [*inner, dst], strict=True)


def greedy_on_arcs(arcs: pd.DataFrame, k: int, budget: int) -> pd.DataFrame:
    """Exact greedy selection on one small graph in memory (probability model), with the same tie rule as everywhere."""
    ids = np.unique(arcs[["src", "dst"]].to_numpy())
    at = {i: n for n, i in enumerate(ids.tolist())}
    p = np.zeros((len(ids), len(ids)))
    np.add.at(p, ([at[x] for x in arcs["src"]], [at[x] for x in arcs["dst"]]), arcs["weight"].to_numpy(dtype=float))
    total = p.sum(axis=1)
    p[total == 0, total == 0] = 0
    for i in np.flatnonzero(total == 0):
        p[i, i] = 1
    p /= p.sum(axis=1, keepdims=True)

    def gain(seeds: list[int]) -> float:
        free = np.ones(len(ids))
        free[seeds] = 0
        v = c = free.copy()
        for _ in range(budget - 1):
            v = free * (p @ v)
            c = c + v
        return float(budget * len(ids) - c.sum())

    seeds, rows, have = [], [], 0.0
    for rank in range(1, min(k, len(ids)) + 1):
        best = min((-round(g := gain([*seeds, i]), 9), i, g) for i in range(len(ids)) if i not in seeds)
        seeds.append(best[1])
        rows.append((rank, int(ids[best[1]]), best[2] - have, best[2]))
        have = best[2]
    return pd.DataFrame(rows, columns=["rank", "id", "margin", "gain"])


def greedy_per_group(arcs: DataFrame, group: str, k: int, budget: int, arrow: bool = False) -> DataFrame:
    """Seeds of many small graphs, one for each value of ``group``; each graph must fit into a task's memory as a dense matrix."""
    kind = arcs.schema[group].dataType.simpleString()
    schema = f"{group} {kind}, rank int, id bigint, margin double, gain double"

    def run(key: tuple, own: pd.DataFrame) -> pd.DataFrame:
        out = greedy_on_arcs(own, k, budget)
        out.insert(0, group, key[0])
        return out

    def run_arrow(key: tuple[pa.Scalar, ...], own: pa.Table) -> pa.Table:
        out = greedy_on_arcs(own.to_pandas(), k, budget)
        own_key = pa.array([key[0].as_py()] * len(out), type=key[0].type)
        return pa.table({group: own_key, "rank": pa.array(out["rank"], pa.int32()), "id": pa.array(out["id"], pa.int64()), "margin": pa.array(out["margin"], pa.float64()), "gain": pa.array(out["gain"], pa.float64())})

    ship(arcs.sparkSession)
    grouped = arcs.groupBy(group)
    return grouped.applyInArrow(run_arrow, schema) if arrow else grouped.applyInPandas(run, schema)


@F.arrow_udf(T.DoubleType())
def spent_arrow(step: pa.Array, beyond: pa.Array, budget: pa.Array) -> pa.Array:
    """What an arc and the walk beyond it use up, at most the budget; null if any of them is null."""
    return pc.min_element_wise(pc.add(pc.cast(step, pa.float64()), beyond), pc.cast(budget, pa.float64()), skip_nulls=False)


@F.udtf(returnType=T.StructType([T.StructField("walk", T.IntegerType()), T.StructField("dst", T.LongType())]))
class WalkHop:
    """Where each of a node's walks goes next, from the node's adjacency row: its ends in order, and where each one's share of the draws stops."""

    def eval(self, node: int, walks: int, hop: int, ends: list, his: list, seed: int):
        for w in range(walks):
            key = f"{node}|{w}|{hop}|{seed}"
            draw = int(hashlib.md5(key.encode()).hexdigest()[:8], 16) / 2**32
            yield w, ends[min(bisect.bisect_right(his, draw), len(ends) - 1)]


@F.udtf(returnType=T.StructType([T.StructField("rank", T.IntegerType()), T.StructField("id", T.LongType()), T.StructField("margin", T.DoubleType()), T.StructField("gain", T.DoubleType())]))
class SeedsOf:
    """Seeds of the arcs of a TABLE argument's partition, which must be a small graph: all of it is held as a dense matrix."""

    def __init__(self):
        self.arcs: list[tuple] = []
        self.how = (1, 1)

    def eval(self, row, k: int, budget: int):
        self.how = (k, budget)
        self.arcs.append((row["src"], row["dst"], row["weight"]))

    def terminate(self):
        if self.arcs:
            for r in greedy_on_arcs(pd.DataFrame(self.arcs, columns=["src", "dst", "weight"]), *self.how).itertuples(index=False):
                yield int(r.rank), int(r.id), float(r.margin), float(r.gain)


def register_tables(spark: SparkSession) -> None:
    """The table functions for SQL: walkcover_unit_steps, walkcover_hop and walkcover_seeds."""
    ship(spark)
    for name, fn in (("unit_steps", UnitSteps), ("hop", WalkHop), ("seeds", SeedsOf)):
        spark.udtf.register(f"walkcover_{name}", fn)


def map_draws(df: DataFrame, key: str, seed: int = 42) -> DataFrame:
    """The portable draw for each key by Arrow batches."""
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            ids = b.column(0).to_pylist()
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([int(hashlib.md5(f"{i}|{seed}".encode()).hexdigest()[:8], 16) / 2**32 for i in ids], type=pa.float64())], [key, "draw"])

    return df.select(key).mapInArrow(run, f"{key} bigint, draw double")
