"""Runtime experiments: each line printed is a JSON row with the seconds of one method at one setting.

    python experiments.py [--data DIR] [--repeats N] [--limit SECONDS] [k b delta arcs nodes]

Gains, evaluations and state are registered queries (``w*``), as they repeat exactly; seconds do not, and are measured here.
"""

from __future__ import annotations

import argparse
import json
from collections.abc import Callable, Iterator

from pyspark.sql import SparkSession

from walkcover.functions.draws import hash_weights
from walkcover.operators import graphs, greedy, sampling
from walkcover.operators.graphs import Graph
from walkcover.operators.hitting import cost_vector
from walkcover.operators.measures import timed
from walkcover.plans.workloads import graph_of, seeds_by
from walkcover.session import cut, session

Case = tuple[dict, Callable[[], object]]


def stored(g: Graph) -> Graph:
    """The graph written once, so that no run pays for building it."""
    return Graph(cut(g.nodes), cut(g.arcs), g.directed)


def over_k(spark: SparkSession, d: str) -> Iterator[Case]:
    g = stored(graph_of(spark, d, "nation", "probability"))
    for k in (1, 2, 4):
        for m in ("recursive", "vector", "bounded", "sampled"):
            yield {"method": m, "k": k}, lambda m=m, k=k: seeds_by(m, g, k, 4, "probability").collect()


def over_b(spark: SparkSession, d: str) -> Iterator[Case]:
    g = stored(graph_of(spark, d, "nation", "probability"))
    for b in (2, 4, 6, 8):
        for m in ("vector", "bounded", "sampled"):
            yield {"method": m, "b": b}, lambda m=m, b=b: seeds_by(m, g, 2, b, "probability").collect()


def over_delta(spark: SparkSession, d: str) -> Iterator[Case]:
    """One cost vector by mean cost; the expansion grows with it, its capped form up to the budget, the lag form not at all."""
    base = stored(graphs.g_part_r(spark, d))
    for delta in (5, 10, 20):
        g = Graph(base.nodes, hash_weights(base.arcs, 1, 2 * delta - 1), base.directed)
        for engine, capped in (("expand", False), ("expand", True), ("lag", True)):
            trans, nodes = greedy.prepare(g, 6, "cost", engine, capped)
            trans, nodes = cut(trans), cut(nodes)
            row = {"method": engine + ("_capped" if capped and engine == "expand" else ""), "delta": delta, "arcs": trans.count()}
            yield row, lambda t=trans, n=nodes, e=engine: cost_vector(t, [1, 2], 6, n, lagged=e == "lag").write.format("noop").mode("overwrite").save()


def over_arcs(spark: SparkSession, d: str) -> Iterator[Case]:
    base = stored(graphs.g_user(spark, d))
    for m in (10_000, 16_000, 22_000):
        g = stored(graphs.densify(base, m))
        yield {"method": "bounded", "arcs": m}, lambda g=g: greedy.bounded_greedy(g, 2, 4, batch=32).collect()
        yield {"method": "sampled", "arcs": m}, lambda g=g: sampling.sampled_greedy(g, 2, 4, walks=100).collect()


def over_nodes(spark: SparkSession, d: str) -> Iterator[Case]:
    """Growing subgraphs by breadth-first search; the sampler holds a row for each walk and node met."""
    base = stored(graphs.g_part(spark, d))
    for n in (500, 1_000, 2_000):
        g = stored(graphs.bfs_subgraph(base, 1, n))
        size = {"nodes": n, "arcs": g.arcs.count()}
        yield {"method": "bounded", **size}, lambda g=g: greedy.bounded_greedy(g, 2, 4, batch=8).collect()
        yield {"method": "vector", **size}, lambda g=g: greedy.vector_greedy(g, 2, 4).collect()
        yield {"method": "sampled", **size}, lambda g=g: sampling.sampled_greedy(g, 2, 4, walks=100).collect()


EXPERIMENTS = {"k": over_k, "b": over_b, "delta": over_delta, "arcs": over_arcs, "nodes": over_nodes}


def main() -> None:
    ask = argparse.ArgumentParser(description=__doc__)
    ask.add_argument("names", nargs="*", default=list(EXPERIMENTS))
    ask.add_argument("--data", default="/root/testdata/sf0.01")
    ask.add_argument("--repeats", type=int, default=10)
    ask.add_argument("--limit", type=float, default=1e5)
    how = ask.parse_args()
    spark = session("experiments", spark_ui_showConsoleProgress="false")
    spark.sparkContext.setLogLevel("ERROR")
    for name in how.names:
        for row, run in EXPERIMENTS[name](spark, how.data):
            print(json.dumps({"experiment": name, **row, **timed(run, how.repeats, how.limit)}), flush=True)


if __name__ == "__main__":
    main()
