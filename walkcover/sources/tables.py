"""The given tables and edge lists as sources, arcs and seeds as sinks."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..schema import ARCS, TABLES
from ..session import ship
from .connector import AdjacencyText


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A given table under its fixed schema; nothing is inferred."""
    return spark.read.schema(TABLES[name]).parquet(f"{sf_dir}/{name}.parquet")


def edge_list(spark: SparkSession, path: str, fmt: str = "text") -> DataFrame:
    """Arcs from CSV (with a header), JSON, ORC, Parquet or lines of "src dst [weight]" split by white space; # starts a comment."""
    if fmt == "text":
        part = F.split(F.trim(F.col("value")), r"\s+")
        lines = spark.read.text(path).where("trim(value) <> '' and not startswith(trim(value), '#')")
        return lines.select(part[0].cast("bigint").alias("src"), part[1].cast("bigint").alias("dst"), F.coalesce(F.try_element_at(part, F.lit(3)).cast("double"), F.lit(1.0)).alias("weight"))
    reader = spark.read.schema(ARCS)
    if fmt == "csv":
        return reader.option("header", True).csv(path)
    if fmt in ("json", "orc", "parquet"):
        return getattr(reader, fmt)(path)
    raise ValueError(f"unknown edge list format {fmt!r}")


def write_arcs(arcs: DataFrame, name: str, by: str = "dst", buckets: int = 64) -> None:
    """Arcs as a table bucketed and sorted by one end: by dst for pull sweeps, by src for push sweeps. Sweeps then join without moving arcs."""
    arcs.write.mode("overwrite").format("parquet").bucketBy(buckets, by).sortBy(by).saveAsTable(name)


def write_adjacency(arcs: DataFrame, path: str, ends: int = 65_536) -> None:
    """Arcs as lines "src: dst=weight dst ..." for the adjacency connector; parallel arcs add their weights, and a weight of 1 or none is left out.

    A node has one line for each range of ``ends`` ids that its arcs end in, so no line outgrows a task. Arcs with an end missing are none.
    """
    own = arcs.where("src is not null and dst is not null").select("src", F.floor(F.col("dst") / ends).alias("range"), "dst", F.coalesce("weight", F.lit(1.0)).alias("weight"))
    once = own.repartition("src", "range").groupBy("src", "range", "dst").agg(F.sum("weight").alias("weight"))
    item = F.concat(F.col("dst").cast("string"), F.when(F.col("weight") == 1, "").otherwise(F.concat(F.lit("="), F.col("weight").cast("string"))))
    lines = once.groupBy("src", "range").agg(F.collect_list(item).alias("items")).select(F.concat(F.col("src").cast("string"), F.lit(": "), F.array_join("items", " ")))
    lines.write.mode("overwrite").option("compression", "none").text(path)


def adjacency(spark: SparkSession, path: str, **options: str) -> DataFrame:
    """Arcs from adjacency text that tasks read by the connector."""
    ship(spark)
    spark.dataSource.register(AdjacencyText)
    return spark.read.format("walkcover_adjacency").options(**options).load(path)


def write_seeds(seeds: DataFrame, path: str, fmt: str = "parquet") -> None:
    writer = seeds.coalesce(1).write.mode("overwrite")
    (writer.option("header", True) if fmt == "csv" else writer).format(fmt).save(path)
