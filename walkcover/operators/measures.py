"""Accuracy, work and memory measures."""

from __future__ import annotations

import time
from collections.abc import Callable
from statistics import mean

from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

from .bounds import gain_ceiling
from .graphs import Graph, degrees
from .greedy import best_subset, gains_with, prepare, vector_greedy
from .hitting import _is_lagged, cost_vector, objective
from .sampling import sampled_cost, simulate_walks


def average_gain(trans: DataFrame, seeds: list[int], budget: int, nodes: DataFrame) -> DataFrame:
    return objective(trans, seeds, budget, nodes).select("n", "gain_avg")


def improvement(gain: float, base: float) -> float:
    """(gain - base) / base; infinite over a base of 0."""
    return (gain - base) / base if base else float("inf")


def timed(fn: Callable[[], object], repeats: int = 10, limit_s: float = 1e5) -> dict:
    """Mean seconds of up to ``repeats`` runs; once a run passes the limit, the rest is left out and the result marked."""
    took: list[float] = []
    for _ in range(repeats):
        began = time.perf_counter()
        fn()
        took.append(time.perf_counter() - began)
        if took[-1] > limit_s:
            return {"seconds": None, "repeats": len(took), "omitted": True}
    return {"seconds": mean(took), "repeats": len(took), "omitted": False}


def footprint(df: DataFrame) -> dict:
    """The plan's size estimate in bytes, and the rows of a frame counted while it is written nowhere."""
    watch = Observation()
    df.observe(watch, F.count("*").alias("rows")).write.format("noop").mode("overwrite").save()
    return {"rows": watch.get["rows"], "plan_bytes": int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))}


class Meter:
    """Rows that joins put out and records that shuffles wrote while the block ran, read from the executed plans."""

    def __init__(self, spark: SparkSession):
        self.spark, self.rows_joined, self.rows_shuffled = spark, 0, 0

    def _executions(self):
        self.spark._jsc.sc().listenerBus().waitUntilEmpty()
        seq = self.spark._jsparkSession.sharedState().statusStore().executionsList()
        return [seq.apply(i) for i in range(seq.size())]

    def __enter__(self) -> Meter:
        self.before = max((e.executionId() for e in self._executions()), default=-1)
        return self

    def __exit__(self, *error) -> None:
        store = self.spark._jsparkSession.sharedState().statusStore()
        for number in [e.executionId() for e in self._executions()]:
            if number <= self.before:
                continue
            values, nodes = store.executionMetrics(number), store.planGraph(number).allNodes()
            for node in (nodes.apply(i) for i in range(nodes.size())):
                kind = {"Join": "number of output rows", "Exchange": "shuffle records written"}
                wanted = next((m for k, m in kind.items() if k in node.name() and "Broadcast" not in node.name().replace("BroadcastHashJoin", "").replace("BroadcastNestedLoopJoin", "")), None)
                metrics = node.metrics()
                for metric in (metrics.apply(i) for i in range(metrics.size())) if wanted else ():
                    if metric.name() == wanted:
                        found = values.get(metric.accumulatorId())
                        n = int(found.get().replace(",", "")) if found.isDefined() else 0
                        if wanted == "number of output rows":
                            self.rows_joined += n
                        else:
                            self.rows_shuffled += n


def observe_counts(df: DataFrame, name: str = "rows") -> tuple[DataFrame, Observation]:
    watch = Observation(name)
    return df.observe(watch, F.count("*").alias("rows")), watch


def work_counters(method: str, n: int, m: int, k: int, budget: int, evaluations: int, delta: float = 1.0) -> dict:
    """Sweeps and arcs touched by the methods' own cost terms; recursion pays once for each start."""
    sweeps = budget * evaluations * (n if method == "recursive" else 1)
    bound = budget if method in ("bounded",) else 0
    return {"method": method, "sweeps": sweeps + bound, "arcs_touched": int((sweeps + bound) * m * delta)}


def speedup(slow: float, fast: float) -> float:
    return slow / fast if fast else float("inf")


def fit_linear(points: DataFrame, x: str, y: str) -> DataFrame:
    """One row (slope, intercept, r2)."""
    return points.agg(F.regr_slope(y, x).alias("slope"), F.regr_intercept(y, x).alias("intercept"), F.regr_r2(y, x).alias("r2"))


def ceiling_slack(g: Graph, budget: int, model: str = "probability") -> DataFrame:
    """(id, gain, ceiling, ratio) of every node as a first seed."""
    trans, nodes = prepare(g, budget, model)
    lagged = _is_lagged(trans, None)
    gain = gains_with(trans, nodes, [], nodes.where("kind = 'orig'"), budget, lagged).select(F.col("cand").alias("id"), "gain")
    return gain.join(gain_ceiling(trans, budget, nodes, lagged=lagged), "id").select("id", "gain", "ceiling", (F.col("ceiling") / F.col("gain")).alias("ratio"))


def greedy_ratio(g: Graph, k: int, budget: int, model: str = "probability") -> DataFrame:
    """One row (greedy, best, ratio); the ratio is 1 - 1/e at least."""
    greedy = vector_greedy(g, k, budget, model).agg(F.max("gain").alias("greedy"))
    return greedy.crossJoin(best_subset(g, k, budget, model).select(F.col("gain").alias("best"))).withColumn("ratio", F.col("greedy") / F.col("best"))


def sampling_error(g: Graph, seeds: list[int], budget: int, walks: int, model: str = "probability") -> DataFrame:
    """One row (mae, rmse, largest) between sampled and exact costs."""
    trans, nodes = prepare(g, budget, model)
    a = sampled_cost(simulate_walks(trans, nodes, walks, budget), seeds, budget, walks).withColumnRenamed("cost", "guess")
    both = a.join(cost_vector(trans, seeds, budget, nodes), "id").withColumn("d", F.col("guess") - F.col("cost"))
    return both.agg(F.avg(F.abs("d")).alias("mae"), F.sqrt(F.avg(F.col("d") * F.col("d"))).alias("rmse"), F.max(F.abs("d")).alias("largest"))


def same_seeds(a: DataFrame, b: DataFrame) -> DataFrame:
    """One row (same, jaccard): whether two results agree rank by rank, and their sets' overlap."""
    both = a.select("rank", F.col("id").alias("x")).join(b.select("rank", F.col("id").alias("y")), "rank", "full_outer")
    same = both.agg(F.coalesce(F.bool_and(F.col("x").eqNullSafe(F.col("y"))), F.lit(True)).alias("same"), F.collect_set("x").alias("xs"), F.collect_set("y").alias("ys"))
    union = F.size(F.array_union("xs", "ys"))
    return same.select("same", F.when(union == 0, 1.0).otherwise(F.size(F.array_intersect("xs", "ys")) / union).alias("jaccard"))


def graph_summary(g: Graph) -> DataFrame:
    """One row (n, m_arcs, m_edges, max_degree, avg_arcs, avg_degree, weighted, mean_weight)."""
    deg = degrees(g).agg(F.count("*").alias("n"), F.max("out_degree").alias("max_degree"))
    arcs = g.arcs.agg(F.count("*").alias("m_arcs"), (F.min("weight") != F.max("weight")).alias("weighted"), F.avg("weight").alias("mean_weight"))
    edges = F.col("m_arcs") if g.directed else (F.col("m_arcs") / 2).cast("bigint")
    return deg.crossJoin(arcs).select("n", "m_arcs", edges.alias("m_edges"), "max_degree", (edges / F.col("n")).alias("avg_arcs"), (F.col("m_arcs") / F.col("n")).alias("avg_degree"), "weighted", "mean_weight")


def coverage_overlap(walks: DataFrame, seeds: list[int]) -> DataFrame:
    """One row (walks, served, shared): sampled walks, those that meet a seed, and those that meet two or more."""
    met = walks.where(F.col("node").isin(seeds)).groupBy("start", "walk").agg(F.countDistinct("node").alias("seeds"))
    total = walks.where("step = 0").agg(F.count("*").alias("walks"))
    return total.crossJoin(met.agg(F.count("*").alias("served"), F.sum((F.col("seeds") > 1).cast("bigint")).alias("shared"))).select("walks", "served", F.coalesce("shared", F.lit(0)).alias("shared"))
