"""Graphs as node and arc frames: builders over the given tables, and graph utilities."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window

from ..functions.digests import Tails
from ..session import cut, ship
from ..sources.tables import table
from .nearest import nearest


@dataclass
class Graph:
    """``nodes`` (id, kind, key) and ``arcs`` (src, dst, weight and perhaps a whole cost); an undirected edge is two arcs."""

    nodes: DataFrame
    arcs: DataFrame
    directed: bool = False


def check_arcs(arcs: DataFrame) -> DataFrame:
    """Arcs that break the rules, with the rule: weights must be above 0 and costs whole and at least 1."""
    rule = F.when(F.col("src").isNull() | F.col("dst").isNull(), "end missing").when(F.col("weight").isNull() | ~(F.col("weight") > 0), "weight not above 0")
    if "cost" in arcs.columns:
        rule = rule.when(F.col("cost").isNull() | (F.col("cost") < 1) | (F.col("cost") != F.floor("cost")), "cost not a whole number from 1")
    return arcs.withColumn("broken", rule).where("broken is not null")


def normalise_arcs(arcs: DataFrame, directed: bool = False, keep_loops: bool = False) -> DataFrame:
    """One row for each ordered pair: parallel arcs add their weights (the least cost stays), undirected arcs are mirrored."""
    both = arcs if directed else arcs.unionByName(arcs.select(F.col("dst").alias("src"), F.col("src").alias("dst"), *[c for c in arcs.columns if c not in ("src", "dst")]).where("src <> dst"))
    if not keep_loops:
        both = both.where("src <> dst")
    return both.groupBy("src", "dst").agg(F.sum("weight").alias("weight"), *([F.min("cost").alias("cost")] if "cost" in arcs.columns else []))


def graph(arcs: DataFrame, directed: bool = False, nodes: DataFrame | None = None, keep_loops: bool = False) -> Graph:
    own = normalise_arcs(arcs, directed, keep_loops)
    if nodes is None:
        ends = own.select(F.col("src").alias("id")).union(own.select("dst")).distinct()
        nodes = ends.select("id", F.lit("orig").alias("kind"), F.col("id").cast("string").alias("key"))
    return Graph(nodes, own, directed)


def _pairs(a: Column | str, b: Column | str) -> list[Column]:
    return [F.least(a, b).cast("bigint").alias("src"), F.greatest(a, b).cast("bigint").alias("dst")]


def g_nation(spark: SparkSession, d: str) -> Graph:
    """Nations linked by lineitems whose customer and supplier differ in nation; weight = lines."""
    line = table(spark, d, "lineitem").select("l_orderkey", "l_suppkey")
    order = table(spark, d, "orders").select("o_orderkey", "o_custkey")
    customer = table(spark, d, "customer").select("c_custkey", "c_nationkey")
    supplier = table(spark, d, "supplier").select("s_suppkey", "s_nationkey")
    both = line.join(order, F.col("l_orderkey") == F.col("o_orderkey")).join(customer, F.col("o_custkey") == F.col("c_custkey")).join(supplier, F.col("l_suppkey") == F.col("s_suppkey"))
    edges = both.where("c_nationkey <> s_nationkey").groupBy(*_pairs("c_nationkey", "s_nationkey")).agg(F.count("*").cast("double").alias("weight"))
    nodes = table(spark, d, "nation").select(F.col("n_nationkey").cast("bigint").alias("id"), F.lit("orig").alias("kind"), F.col("n_name").alias("key"))
    return graph(edges, nodes=nodes)


def co_occurrence(df: DataFrame, group: str, item: str) -> DataFrame:
    """Unordered pairs of distinct items that share a group; weight = groups shared."""
    once = df.select(group, item).distinct()
    a, b = once.select(group, F.col(item).alias("a")), once.select(group, F.col(item).alias("b"))
    return a.join(b, group).where("a < b").groupBy(F.col("a").cast("bigint").alias("src"), F.col("b").cast("bigint").alias("dst")).agg(F.count("*").cast("double").alias("weight"))


def g_supp(spark: SparkSession, d: str) -> Graph:
    return graph(co_occurrence(table(spark, d, "lineitem"), "l_orderkey", "l_suppkey"))


def g_part(spark: SparkSession, d: str) -> Graph:
    return graph(co_occurrence(table(spark, d, "lineitem"), "l_orderkey", "l_partkey"))


def g_part_r(spark: SparkSession, d: str) -> Graph:
    return graph(co_occurrence(table(spark, d, "lineitem").where("l_returnflag = 'R'"), "l_orderkey", "l_partkey"))


def g_cs(spark: SparkSession, d: str) -> Graph:
    """Customers (even ids) and suppliers (odd ids); weight = lines."""
    line = table(spark, d, "lineitem").select("l_orderkey", "l_suppkey").join(table(spark, d, "orders").select("o_orderkey", "o_custkey"), F.col("l_orderkey") == F.col("o_orderkey"))
    return graph(line.groupBy((F.col("o_custkey") * 2).alias("src"), (F.col("l_suppkey") * 2 + 1).alias("dst")).agg(F.count("*").cast("double").alias("weight")))


def sequence_graph(df: DataFrame, order: list[str], item: str, by: list[str] | None = None) -> DataFrame:
    """Arcs from each row's item to the next row's, if they differ; weight = times. ``by`` parts the sequence."""
    w = Window.partitionBy(*(by or [F.lit(1)])).orderBy(*order)
    return df.select(*(by or []), *order, F.col(item).alias("src"), F.lead(item).over(w).alias("dst")).where("dst is not null and src <> dst").groupBy("src", "dst").agg(F.count("*").cast("double").alias("weight"))


def hand_offs(events: DataFrame) -> DataFrame:
    """Consecutive events of different users over the whole stream: within an hour a window, across hours each hour's ends.

    A window over all events would put them into one task; here an hour is the largest group, and only one row an hour meets in the second.
    """
    day = events.select("ts", "event_id", "user_id", F.date_trunc("hour", "ts").alias("hour"))
    w = Window.partitionBy("hour").orderBy("ts", "event_id")
    inside = day.select(F.col("user_id").alias("src"), F.lead("user_id").over(w).alias("dst"))
    ends = day.groupBy("hour").agg(F.min_by("user_id", F.struct("ts", "event_id")).alias("first"), F.max_by("user_id", F.struct("ts", "event_id")).alias("last"))
    across = ends.select(F.col("last").alias("src"), F.lead("first").over(Window.orderBy("hour")).alias("dst"))
    return inside.union(across).where("dst is not null and src <> dst").groupBy("src", "dst").agg(F.count("*").cast("double").alias("weight"))


def g_user(spark: SparkSession, d: str) -> Graph:
    return graph(hand_offs(table(spark, d, "events")), directed=True)


def knn(vectors: DataFrame, k: int, id_: str = "vec_id", vector: str = "embedding") -> DataFrame:
    """(src, dst, weight) of each vector's k most similar others by cosine, ties by id. Every vector meets every other one."""
    found = nearest(vectors.select(F.col(id_).cast("bigint").alias("id"), F.col(vector).cast("array<double>").alias("v")), k).withColumn("weight", F.round("weight", 9))
    return found.withColumn("n", F.row_number().over(Window.partitionBy("src").orderBy(F.desc("weight"), "dst"))).where(F.col("n") <= k).drop("n")


def knn_graph(vectors: DataFrame, k: int = 5, steps: int = 10) -> Graph:
    """The symmetrised k-nearest graph; cost = 1 - similarity, rescaled to 1..steps and rounded up."""
    e = cut(knn(vectors, k).select(*_pairs("src", "dst"), "weight").groupBy("src", "dst").agg(F.max("weight").alias("weight")))
    top = e.agg(F.max(1 - F.col("weight")).alias("far"), F.min(1 - F.col("weight")).alias("near"))
    share = (1 - F.col("weight") - F.col("near")) / F.greatest(F.col("far") - F.col("near"), F.lit(1e-12))
    e = e.crossJoin(F.broadcast(top)).select("src", "dst", "weight", F.greatest(F.ceil(F.round(share * steps, 6)), F.lit(1)).cast("int").alias("cost"))
    return graph(e)


def g_vec(spark: SparkSession, d: str) -> Graph:
    return knn_graph(table(spark, d, "embeddings"))


def hrefs(pages: DataFrame) -> DataFrame:
    """(page_id, anchor, n): the links of each page's HTML."""
    return pages.select("page_id", F.explode(F.regexp_extract_all("html", F.lit(r'href="([^"]*)"'), 1)).alias("anchor")).groupBy("page_id", "anchor").agg(F.count("*").alias("n"))


def index_nodes(keys: DataFrame, key: str = "key", small: int = 0) -> DataFrame:
    """(id, key): whole numbers from 0 in key order, by ranks inside ranges plus each range's offset; ``small`` keys or fewer are numbered in one task."""
    once = keys.select(F.col(key).alias("key")).distinct()
    if small and once.count() <= small:
        return once.select((F.row_number().over(Window.orderBy("key")) - 1).cast("bigint").alias("id"), "key")
    return places(once, F.col("key")).select((F.col("place") - 1).cast("bigint").alias("id"), "key")


def places(df: DataFrame, *order: Column) -> DataFrame:
    """The rows with their ``place`` from 1 in an order: ranks inside ranges plus each range's offset, so no task has all rows."""
    ranged = cut(df.repartitionByRange(*order).withColumn("part", F.spark_partition_id()))
    offset = ranged.groupBy("part").count().select("part", F.coalesce(F.sum("count").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("before"))
    rank = F.row_number().over(Window.partitionBy("part").orderBy(*order))
    return ranged.withColumn("rank", rank).join(F.broadcast(offset), "part").select(*df.columns, (F.col("rank") + F.col("before")).alias("place"))


def g_page(spark: SparkSession, d: str) -> Graph:
    """Pages (even ids) and link targets (odd ids, in order of their text); weight = occurrences."""
    links = hrefs(table(spark, d, "pages"))
    anchor = index_nodes(links.select(F.col("anchor").alias("key")))
    return graph(links.join(anchor, F.col("anchor") == F.col("key")).select((F.col("page_id") * 2).alias("src"), (F.col("id") * 2 + 1).alias("dst"), F.col("n").cast("double").alias("weight")))


def token_pairs(texts: DataFrame, id_: str, text: str = "text") -> DataFrame:
    """(a, b, n): consecutive runs of Latin letters, in lower case, inside each text."""
    words = F.regexp_extract_all(F.lower(text), F.lit("([a-z]+)"), 1)
    pair = F.transform(F.slice(F.col("w"), 2, F.size("w")), lambda x, i: F.struct(F.element_at("w", i + 1).alias("a"), x.alias("b")))
    return texts.select(words.alias("w")).where("size(w) > 1").select(F.explode(pair).alias("p")).groupBy("p.a", "p.b").agg(F.count("*").alias("n"))


def g_word(spark: SparkSession, d: str) -> Graph:
    """Words of the benchmark items, in order of their text; directed, with sinks and loops."""
    pairs = token_pairs(table(spark, d, "benchmark"), "item_id")
    ids = index_nodes(pairs.select(F.col("a").alias("key")).union(pairs.select("b")))
    x, y = ids.select(F.col("id").alias("src"), F.col("key").alias("a")), ids.select(F.col("id").alias("dst"), F.col("key").alias("b"))
    nodes = ids.select("id", F.lit("orig").alias("kind"), "key")
    return graph(pairs.join(x, "a").join(y, "b").select("src", "dst", F.col("n").cast("double").alias("weight")), directed=True, nodes=nodes, keep_loops=True)


def g_geo(spark: SparkSession, d: str) -> Graph:
    """The forest of regions, nations, customers and suppliers; ids end in 0, 1, 2 and 3."""
    n = table(spark, d, "nation")
    e = n.select((F.col("n_regionkey").cast("bigint") * 4).alias("src"), (F.col("n_nationkey").cast("bigint") * 4 + 1).alias("dst"))
    e = e.union(table(spark, d, "customer").select(F.col("c_nationkey").cast("bigint") * 4 + 1, F.col("c_custkey") * 4 + 2))
    e = e.union(table(spark, d, "supplier").select(F.col("s_nationkey").cast("bigint") * 4 + 1, F.col("s_suppkey") * 4 + 3))
    return graph(e.withColumn("weight", F.lit(1.0)))


def shared_lines(docs: DataFrame, least: int = 20) -> DataFrame:
    """(doc_id, line): the lines of ``least`` characters or more that 2 documents or more hold.

    A line is given as its SHA-256 digest, so that 32 bytes of each line are shuffled and not its text.
    """
    line = docs.where("doc_id is not null").select("doc_id", F.explode(F.array_distinct(F.split("text", "\n"))).alias("line")).where(F.length("line") >= least).select("doc_id", F.unhex(F.sha2("line", 256)).alias("line")).distinct()
    held = line.groupBy("line").agg(F.count("*").alias("n")).where(F.col("n") >= 2)
    return line.join(held.select("line"), "line").select("doc_id", "line")


def doc_line_graph(docs: DataFrame, least: int = 20) -> Graph:
    """Documents (even ids) and the lines that they share (odd ids, in order of their digests), as many edges as lines held.

    It has all that the graph of documents has: the weight of two documents there is the number of their common neighbours here.
    """
    held = cut(shared_lines(docs, least))
    ids = index_nodes(held.select(F.col("line").alias("key")))
    return graph(held.join(ids, F.col("line") == F.col("key")).select((F.col("doc_id") * 2).alias("src"), (F.col("id") * 2 + 1).alias("dst"), F.lit(1.0).alias("weight")))


def g_doc(spark: SparkSession, d: str) -> Graph:
    """Documents linked through the lines that they share; a line that a million documents hold is a node of a million edges, not all their pairs."""
    return doc_line_graph(table(spark, d, "documents"))


GRAPHS = {"nation": g_nation, "supp": g_supp, "part_r": g_part_r, "part": g_part, "cs": g_cs, "user": g_user, "vec": g_vec, "page": g_page, "word": g_word, "geo": g_geo, "doc": g_doc}


def degrees(g: Graph) -> DataFrame:
    """(id, out_degree, in_degree, out_weight, in_weight) of every node, isolated ones included."""
    out = g.arcs.groupBy(F.col("src").alias("id")).agg(F.count("*").alias("out_degree"), F.sum("weight").alias("out_weight"))
    into = g.arcs.groupBy(F.col("dst").alias("id")).agg(F.count("*").alias("in_degree"), F.sum("weight").alias("in_weight"))
    return g.nodes.select("id").join(out, "id", "left").join(into, "id", "left").fillna(0).select("id", "out_degree", "in_degree", "out_weight", "in_weight")


def bfs_layers(g: Graph, start: int, enough: int | None = None) -> DataFrame:
    """(id, layer) of every node that can be reached from ``start``; with ``enough``, whole layers until there are so many nodes."""
    spark = g.nodes.sparkSession
    seen = cut(spark.createDataFrame([(start, 0)], "id bigint, layer int"))
    layer, found = 0, 1
    while enough is None or found < enough:
        front = seen.where(F.col("layer") == layer).select(F.col("id").alias("src"))
        layer += 1
        new = g.arcs.join(front, "src", "left_semi").select(F.col("dst").alias("id")).distinct().join(seen, "id", "left_anti")
        new = cut(new.select("id", F.lit(layer).alias("layer")))
        n = new.count()
        if not n:
            break
        found += n
        seen = cut(seen.union(new)) if layer % 20 == 0 else seen.union(new)
    return seen


def bfs_subgraph(g: Graph, start: int, n: int) -> Graph:
    """The graph induced by the first ``n`` nodes in (layer, id) order."""
    first = bfs_layers(g, start, n).orderBy("layer", "id").limit(n).select("id")
    first = cut(first)
    arcs = g.arcs.join(first.select(F.col("id").alias("src")), "src", "left_semi").join(first.select(F.col("id").alias("dst")), "dst", "left_semi")
    return Graph(g.nodes.join(first, "id", "left_semi"), arcs.select(*g.arcs.columns), g.directed)


def components(g: Graph) -> DataFrame:
    """(id, root): the least id of each node's component, arcs read in both directions. Labels also jump to their label's label, until none changes."""
    both = g.arcs.select("src", "dst").union(g.arcs.select("dst", "src")).distinct()
    label = cut(g.nodes.select("id", F.col("id").alias("root")))
    while True:
        near = both.join(label.select(F.col("id").alias("src"), "root"), "src").groupBy(F.col("dst").alias("id")).agg(F.min("root").alias("near"))
        step = label.join(near, "id", "left").select("id", F.least("root", F.coalesce("near", "root")).alias("root"))
        jump = step.select(F.col("id").alias("root"), F.col("root").alias("far"))
        new = cut(step.join(jump, "root").select("id", F.least("root", "far").alias("root")))
        same = new.join(label.withColumnRenamed("root", "old"), "id").where("root <> old").isEmpty()
        label = new
        if same:
            return label


def _drawn(ids: np.ndarray, directed: bool, last: int, seed: int) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tails = Tails([str(x) for x in ids.tolist()], seed)
        for batch in batches:
            start = batch.column(0).to_numpy()
            for one, two, draw in tails.tiles([str(x) for x in start.tolist()]):
                row, column = np.nonzero(draw <= last)
                src, dst = start[one[row]], ids[two[column]]
                kept = src != dst if directed else src < dst
                yield pa.RecordBatch.from_arrays([pa.array(x[kept]) for x in (draw[row, column].astype(np.int64), src, dst)], ["draw", "src", "dst"])

    return run


def _absent(g: Graph, share: float, seed: int) -> DataFrame:
    """(draw, src, dst): the absent arcs (absent pairs, where undirected) whose draws, times 2**32, are up to ``share`` of it. All pairs are drawn for on arrays, these alone kept."""
    spark = g.nodes.sparkSession
    ship(spark)
    ids = np.sort(g.nodes.select(F.col("id").cast("bigint")).toArrow()["id"].to_numpy())
    a = spark.createDataFrame(pa.table({"src": pa.array(ids)})).repartition(16 * spark.sparkContext.defaultParallelism)
    pairs = a.mapInArrow(_drawn(ids, g.directed, min(int(share * 2**32), 2**32 - 1), seed), "draw long, src long, dst long")
    return pairs.join(g.arcs.select("src", "dst"), ["src", "dst"], "left_anti").select("draw", "src", "dst")


def _least(drawn: DataFrame, count: int) -> DataFrame:
    """The ``count`` rows of the least draws, ties by ends: counts by the draws' first bits say where the last one lies, and only rows that share its bits are sorted."""
    whole, rest = drawn.limit(0), drawn
    for bits in (16, 24, 32):
        head = F.shiftright("draw", 32 - bits)
        for first, n in sorted((r["head"], r["n"]) for r in rest.groupBy(head.alias("head")).agg(F.count("*").alias("n")).collect()):
            if n >= count:
                break
            count -= n
        whole, rest = whole.union(rest.where(head < first)), rest.where(head == first)
        if n <= 10_000:
            break
    return whole.union(rest.orderBy("draw", "src", "dst").limit(count))


def _missing(g: Graph, m: int) -> tuple[int, int]:
    """(absent arcs, or pairs where undirected, to add for ``m`` arcs; all absent ones)."""
    each = 1 if g.directed else 2
    n, have = g.nodes.count(), g.arcs.where("src <> dst").count()
    room = (n * (n - 1) - have) // each
    return min(max(0, m - g.arcs.count()) // each, room), room


def drawn_absent(g: Graph, m: int, seed: int = 42) -> DataFrame:
    """(draw, src, dst): absent arcs of the least draws, as many as ``m`` arcs need or more; written, so that several targets up to ``m`` share the draws of all pairs."""
    missing, room = _missing(g, m)
    share = min(1.0, (1.05 * missing + 1000) / max(room, 1))
    while (drawn := cut(_absent(g, share, seed))).count() < missing:
        share = min(1.0, 2 * share)
    return drawn


def densify(g: Graph, m: int, seed: int = 42, drawn: DataFrame | None = None) -> Graph:
    """Adds absent arcs (absent pairs, where undirected), in the order of a draw, until there are ``m`` arcs. It looks at all pairs, but holds few more than it adds.

    ``drawn`` is what drawn_absent gave for ``m`` or more and the same seed.
    """
    missing = _missing(g, m)[0]
    new = g.arcs.select("src", "dst", "weight").limit(0)
    if missing:
        drawn = drawn_absent(g, m, seed) if drawn is None else drawn
        new = _least(drawn, missing).select("src", "dst", (1 + F.floor(F.col("draw") / 4294967296.0 * 10)).cast("double").alias("weight"))
    if not g.directed:
        new = new.union(new.select("dst", "src", "weight"))
    return Graph(g.nodes, g.arcs.select("src", "dst", "weight").union(new), g.directed)


def _grown(g: Graph, share: float) -> int:
    n, m = g.nodes.count(), g.arcs.where("src <> dst").count()
    return g.arcs.count() + int(share * min(m, n * (n - 1) - m))


def denser(g: Graph, share: float, drawn: DataFrame | None = None) -> Graph:
    """Adds ``share`` (0 to 1) times as many arcs as the graph has, or as are absent where these are fewer; so any graph that is not complete can grow."""
    return densify(g, _grown(g, share), drawn=drawn)


def drawn_for(g: Graph, share: float) -> DataFrame:
    """The absent arcs that denser needs for any share up to ``share``."""
    return drawn_absent(g, _grown(g, share))


def to_adjacency(trans: DataFrame) -> DataFrame:
    """(id, nbrs): each node's out-arcs in the order of their ends."""
    return trans.groupBy(F.col("src").alias("id")).agg(F.array_sort(F.collect_list(F.struct("dst", "p", "step"))).alias("nbrs"))


def from_adjacency(adj: DataFrame) -> DataFrame:
    return adj.select(F.col("id").alias("src"), F.inline("nbrs"))
