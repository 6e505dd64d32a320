"""Cost vectors, gains and walks by array sweeps: driver and tasks hold the arcs of a graph of bounded size.

Gains of seeds with one candidate more need no cost vector of each candidate where steps are of one unit. With F(t) the walks expected at the candidate
after t steps that met no seed, and R(s) the chance to be back after s steps, the walks that first meet it after t steps are
a(t) = F(t) - sum of a(s) R(t-s) over s < t; each saves what it would still cost from there under the seeds. F and the costs are one sweep a step for all
candidates. R is worked out without seeds, for each candidate from both ends of its returning walks; with each seed, the returns by way of it are taken off.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window

from ..functions.digests import Tails
from ..session import cut, ship

#: Arcs that the driver and each task hold at most, of 16 bytes each; larger graphs are swept by joins.
ARCS_HELD = 8_000_000
#: Values, arcs times sets, of a sweep's block.
BLOCK_VALUES = 1 << 20
#: Walks that a task moves at once, and bytes of one row of walks.
WALKS_MOVED, WALKS_ROW = 16_384, 1 << 22


@dataclass
class Held:
    """``row`` has where each node's arcs begin; arcs are in the order of their ends. ``top`` is the greatest draw, times 2**32, that takes the arc."""

    ids: np.ndarray
    orig: np.ndarray
    row: np.ndarray
    dst: np.ndarray
    p: np.ndarray
    top: np.ndarray
    step: np.ndarray | None
    shared: object = None
    known: dict = field(default_factory=dict)

    def __getstate__(self):
        return {**self.__dict__, "shared": None, "known": {}}

    @property
    def src(self) -> np.ndarray:
        """Nodes that have arcs."""
        return np.flatnonzero(np.diff(self.row))

    def spread(self, x: np.ndarray) -> np.ndarray:
        """A value of each node for each of its arcs."""
        return np.repeat(x, np.diff(self.row))

    def pull(self, x: np.ndarray) -> np.ndarray:
        """The mean of ``x`` one step on."""
        out = np.zeros(len(self.ids))
        src = self.src
        out[src] = np.add.reduceat(x[self.dst] * self.p, self.row[src])
        return out

    def push(self, x: np.ndarray) -> np.ndarray:
        """Where the mass ``x`` is one step on."""
        return np.bincount(self.dst, weights=self.spread(x) * self.p, minlength=len(self.ids))

    def places(self, ids: list[int]) -> np.ndarray:
        return np.searchsorted(self.ids, np.asarray(ids, dtype=np.int64))

    def share(self, spark: SparkSession):
        """The arrays as a broadcast, sent once."""
        if self.shared is None:
            ship(spark)
            self.shared = spark.sparkContext.broadcast(self)
        return self.shared


def hold(trans: DataFrame, nodes: DataFrame) -> Held | None:
    """The transitions as arrays in the order of their starts; None if there are more than ARCS_HELD."""
    count, longest = trans.agg(F.count("*"), F.max("step")).first()
    if count > ARCS_HELD:
        return None
    n = nodes.select("id", (F.col("kind") == "orig").alias("orig")).orderBy("id").toArrow()
    ids, orig = n["id"].to_numpy(), n["orig"].to_numpy()
    unit = longest is None or longest <= 1
    # An arc's draws end at the sum of the shares up to it; the last arc of a start takes the rest.
    upto = Window.partitionBy("src").orderBy("dst")
    high = F.when(F.lead("dst").over(upto).isNull(), 1.0).otherwise(F.least(F.sum("p").over(upto.rowsBetween(Window.unboundedPreceding, 0)), F.lit(1.0)))
    top = (F.ceil(high * float(2**32)) - 1).cast("bigint").alias("top")
    t = trans.select("src", "dst", "p", top, *([] if unit else [F.col("step").cast("int").alias("step")])).orderBy("src", "dst").toArrow()
    deg = np.zeros(len(ids), dtype=np.int64)
    parts: dict[str, list[np.ndarray]] = {"dst": [np.zeros(0, np.int32)], "p": [np.zeros(0)], "top": [np.zeros(0, np.uint32)], "step": [np.zeros(0, np.int32)]}
    for batch in t.to_batches():
        deg += np.bincount(np.searchsorted(ids, batch["src"].to_numpy()), minlength=len(ids))
        parts["dst"].append(np.searchsorted(ids, batch["dst"].to_numpy()).astype(np.int32))
        parts["p"].append(batch["p"].to_numpy())
        parts["top"].append(batch["top"].to_numpy().astype(np.uint32))
        if not unit:
            parts["step"].append(batch["step"].to_numpy())
    dst, p, top, step = (np.concatenate(parts.pop(c)) for c in ("dst", "p", "top", "step"))
    return Held(ids, orig, np.concatenate([[0], np.cumsum(deg)]), dst, p, top, None if unit else step)


def costs(held: Held, sets: list[list[int]], budget: int) -> np.ndarray:
    """The costs (set, node) within the budget; a sweep is one gather and one sum over each node's arcs."""
    frames = np.zeros((budget + 1, len(sets), len(held.ids)))
    row = np.repeat(np.arange(len(sets)), [len(s) for s in sets])
    seed = held.places([s for own in sets for s in own])
    src = held.src
    first = held.row[src]
    for b in range(1, budget + 1):
        if held.step is None:
            value = np.take(frames[b - 1], held.dst, axis=1)
            value += 1.0
        else:
            left = np.maximum(b - held.step, 0)
            value = frames[left[None, :], np.arange(len(sets))[:, None], held.dst[None, :]] + np.minimum(held.step, b)
        value *= held.p
        frames[b][:, src] = np.add.reduceat(value, first, axis=1)
        frames[b][row, seed] = 0.0
    return frames[budget]


def saved(held: Held, sets: list[list[int]], budget: int) -> list[float]:
    """The gains of a few seed sets, a block of them at a time."""
    size = max(1, BLOCK_VALUES // max(1, len(held.dst)))
    return [float(x) for a in range(0, len(sets), size) for x in (budget - costs(held, sets[a : a + size], budget)[:, held.orig]).sum(axis=1)]


def _gains(shared, budget: int) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(saved(shared.value, batch.column(1).to_pylist(), budget), pa.float64())], ["cand", "gain"])

    return run


def gains(held: Held, sets: DataFrame, budget: int) -> DataFrame:
    """(cand, gain) for seed sets (cand, seed)."""
    spark = sets.sparkSession
    own = sets.groupBy(F.col("cand").cast("bigint").alias("cand")).agg(F.collect_set(F.col("seed").cast("bigint")).alias("seeds"))
    return own.repartition(2 * spark.sparkContext.defaultParallelism).mapInArrow(_gains(held.share(spark), budget), "cand long, gain double")


_TURNED: list[tuple] = []


def _turned(held: Held) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The arcs in the order of their ends, made once in a worker: where each node's begin, their starts, their chances."""
    if not _TURNED or _TURNED[0][0] is not held:
        order = np.argsort(held.dst, kind="stable")
        start = held.spread(np.arange(len(held.ids), dtype=np.int32))
        _TURNED[:] = [(held, np.concatenate([[0], np.cumsum(np.bincount(held.dst, minlength=len(held.ids)))]), start[order], held.p[order])]
    return _TURNED[0][1:]


def _arcs_of(row: np.ndarray, nodes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(places of the nodes' arcs, how many each has)."""
    count = row[nodes + 1] - row[nodes]
    ends = np.cumsum(count)
    return np.arange(ends[-1] if len(ends) else 0) + np.repeat(row[nodes] - ends + count, count), count


def returns(held: Held, node: int, steps: int) -> list[float]:
    """The chances that a walk from ``node`` is there again after 1..steps steps; its way out and its way back meet in the middle."""
    n = len(held.ids)
    into, start, back = _turned(held)
    home = np.zeros(n)
    home[node] = 1.0
    # Arcs that the way out may take next, and the chances to take them. For an odd step it is one arc longer than before, for an even one the way home.
    arc, count = _arcs_of(held.row, np.array([node]))
    mass = held.p[arc]
    out = [float(mass @ home[held.dst[arc]])]
    for s in range(2, steps + 1):
        if s % 2:
            at = held.dst[arc]
            if s > 3:
                mass = np.bincount(at, weights=mass, minlength=n)
                at = np.flatnonzero(mass)
                mass = mass[at]
            arc, count = _arcs_of(held.row, at)
            mass = np.repeat(mass, count) * held.p[arc]
        else:
            near = np.flatnonzero(home)
            into_near, count = _arcs_of(into, near)
            home = np.bincount(start[into_near], weights=np.repeat(home[near], count) * back[into_near], minlength=n)
        out.append(float(mass @ home[held.dst[arc]]))
    return out


def _returns(shared, steps: int) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = [returns(shared.value, k, steps) for k in batch.column(0).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(found, pa.list_(pa.float64()))], ["place", "chances"])

    return run


def _all_returns(held: Held, spark: SparkSession, cands: np.ndarray, steps: int) -> np.ndarray:
    """(node, step): the candidates' chances to be back, those asked for before kept. Tasks work them out."""
    have = held.known.get("returns")
    if have is None or have.shape[1] < steps:
        have = np.full((len(held.ids), steps), np.nan)
    new = cands[np.isnan(have[cands, :steps]).any(axis=1)] if steps else cands[:0]
    if len(new):
        few = max(1, min(16 * spark.sparkContext.defaultParallelism, len(new) // 16))
        # Ids that lie together may be alike in their work; they are dealt out.
        asked = spark.createDataFrame(pa.table({"place": np.random.default_rng(0).permutation(new).astype(np.int64)})).repartition(few)
        found = asked.mapInArrow(_returns(held.share(spark), steps), "place long, chances array<double>").toArrow()
        have[found["place"].to_numpy(), :steps] = found["chances"].combine_chunks().flatten().to_numpy().reshape(-1, steps)
    held.known["returns"] = have
    return have


def arrivals(held: Held, budget: int, seeds: np.ndarray) -> list[np.ndarray]:
    """Walks expected at each node after 0..budget steps that met no seed, one from each original node."""
    out = [held.orig.astype(np.float64)]
    out[0][seeds] = 0.0
    for _ in range(budget):
        out.append(held.push(out[-1]))
        out[-1][seeds] = 0.0
    return out


def _history(held: Held, budget: int, seeds: np.ndarray) -> list[np.ndarray]:
    """The costs of all nodes for the budgets 0..budget."""
    out = [np.zeros(len(held.ids))]
    for _ in range(budget):
        new = held.pull(out[-1] + 1.0)
        new[seeds] = 0.0
        out.append(new)
    return out


def _taken(held: Held, seeds: np.ndarray, new: int, steps: int) -> np.ndarray:
    """(node, step): the chance to be back by way of ``new`` without meeting the seeds."""
    n = len(held.ids)
    out = np.zeros((n, steps))
    first, after = [np.zeros(n)], [np.zeros(n)]
    first[0][new] = after[0][new] = 1.0
    for _ in range(1, steps):
        to = held.pull(first[-1])
        to[seeds] = to[new] = 0.0
        first.append(to)
        on = held.push(after[-1])
        on[seeds] = 0.0
        after.append(on)
    for s in range(2, steps + 1):
        out[:, s - 1] = sum(first[t] * after[s - t] for t in range(1, s))
    return out


def _under(held: Held, seeds: list[int], budget: int) -> tuple[list[np.ndarray], list[np.ndarray], np.ndarray, float]:
    """(arrivals, costs, returns taken off, gain) under the seeds; those of the last seeds asked for are kept."""
    key = (tuple(seeds), budget)
    if held.known.get("key") != key:
        last, last_budget = held.known.get("key", ((), None))
        at = held.places(seeds)
        grown = last_budget == budget and tuple(seeds[: len(last)]) == last
        taken = held.known["under"][2] if grown else np.zeros((len(held.ids), max(budget - 1, 0)))
        for r in range(len(last) if grown else 0, len(seeds)):
            taken = taken + _taken(held, at[:r], at[r], budget - 1) if budget > 1 else taken
        cost = _history(held, budget, at)
        gain = float((budget - cost[-1])[held.orig].sum()) if len(at) else 0.0
        held.known["under"], held.known["key"] = (arrivals(held, max(budget - 1, 0), at), cost, taken, gain), key
    return held.known["under"]


def with_each(held: Held, seeds: list[int], cands: DataFrame, budget: int) -> DataFrame:
    """(cand, gain) of the seeds with each candidate (id) added; for steps of one unit."""
    spark = cands.sparkSession
    ids = np.sort(cands.select("id").toArrow()["id"].to_numpy())
    at = held.places(ids)
    arrived, cost, taken, gain = _under(held, seeds, budget)
    back = (_all_returns(held, spark, at, budget - 1)[:, : budget - 1] - taken)[at] if budget > 1 else None
    first: list[np.ndarray] = []
    for t in range(budget):
        first.append(arrived[t][at] - sum((first[s] * back[:, t - s - 1] for s in range(t)), np.zeros(len(at))))
    margin = sum((x * cost[budget - t][at] for t, x in enumerate(first)), np.zeros(len(at)))
    return spark.createDataFrame(pa.table({"cand": pa.array(ids, pa.int64()), "gain": gain + margin}))


def _walked(shared, walks: int, hops: int, seed: int) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = shared.value
        tails = [Tails([f"{w}|{h}" for w in range(walks)], seed) for h in range(1, hops + 1)]
        size = max(1, min(WALKS_MOVED // walks, WALKS_ROW // (4 * walks * max(hops, 1))))
        for batch in batches:
            start = batch.column(0).to_numpy()
            for a in range(0, len(start), size):
                own = start[a : a + size]
                heads = [str(x) for x in held.ids[own].tolist()]
                at = np.repeat(own, walks)
                path = np.empty((hops, len(at)), dtype=np.int32)
                for h in range(hops):
                    path[h] = at = _moved(held, at, tails[h].draws(heads).ravel())
                yield pa.RecordBatch.from_arrays([pa.array([own.astype(np.int32).tobytes()]), pa.array([path.tobytes()])], ["starts", "path"])

    return run


def _moved(held: Held, at: np.ndarray, draw: np.ndarray) -> np.ndarray:
    """The ends of the arcs that the draws take: from where the draw lies if all arcs are alike, found by halves elsewhere."""
    low, high = held.row[at], held.row[at + 1] - 1
    guess = low + ((draw.astype(np.int64) * (high + 1 - low)) >> 32)
    right = (held.top[guess] >= draw) & ((guess == low) | (held.top[np.maximum(guess - 1, 0)] < draw))
    rest = np.flatnonzero(~right)
    if len(rest):
        a, b, x = low[rest], high[rest], draw[rest]
        while (a < b).any():
            mid = (a + b) // 2
            up = held.top[mid] < x
            a, b = np.where(up, mid + 1, a), np.where(up, b, mid)
        guess[rest] = a
    return held.dst[guess]


def walk(held: Held, spark: SparkSession, walks: int, budget: int, seed: int = 42) -> DataFrame:
    """(starts, path): the walks of ``sampling.simulate_walks`` for steps of one unit, with the nodes of each hop as numbers of four bytes.

    Walks of a smaller budget are the first hops of these; the longest are kept.
    """
    key = ("walks", walks, seed)
    if key not in held.known or held.known[key][0] < budget:
        own = spark.range(0, len(held.ids), 1, 8 * spark.sparkContext.defaultParallelism)
        held.known[key] = (budget, cut(own.mapInArrow(_walked(held.share(spark), walks, budget - 1, seed), "starts binary, path binary")))
    return held.known[key][1]


def _saved_by_walks(shared, seeds: list[int], walks: int, budget: int) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        n = len(shared.value.ids)
        total, flag = np.zeros(n, dtype=np.int64), np.zeros(n, dtype=bool)
        flag[seeds] = True
        for batch in batches:
            for own, path in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                start = np.repeat(np.frombuffer(own, dtype=np.int32), walks)
                path = np.vstack([start[None, :], np.frombuffer(path, dtype=np.int32).reshape(-1, len(start))[: budget - 1]])
                met = np.zeros(path.shape[1], dtype=np.int64)
                for s in range(budget - 1, -1, -1):
                    met[flag[path[s]]] = budget - s
                more = np.maximum(np.arange(budget, 0, -1)[:, None] - met, 0)
                for s in range(1, budget):
                    for earlier in range(s):
                        more[s][path[s] == path[earlier]] = 0
                total += np.bincount(path.ravel(), weights=more.ravel(), minlength=n).astype(np.int64)
        yield pa.RecordBatch.from_arrays([pa.array([total.tobytes()])], ["total"])

    return run


def sampled_select(held: Held, paths: DataFrame, k: int, walks: int, budget: int) -> list[tuple[int, float]]:
    """(id, sampled margin) of k seeds; each round sums what all walks would save at every node. Ties by id."""
    found: list[tuple[int, float]] = []
    while len(found) < min(k, len(held.ids)):
        seeds = [int(x) for x in held.places([i for i, _ in found])]
        # Each task returns a number for each node, so there are no more tasks than run at once.
        spark = paths.sparkSession
        rows = paths.coalesce(spark.sparkContext.defaultParallelism).mapInArrow(_saved_by_walks(held.share(spark), seeds, walks, budget), "total binary").collect()
        total = sum((np.frombuffer(r["total"], dtype=np.int64) for r in rows), np.zeros(len(held.ids), dtype=np.int64))
        total[seeds] = -1
        best = int(np.argmax(total))
        found.append((int(held.ids[best]), float(total[best]) / walks))
    return found
