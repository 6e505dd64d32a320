"""Session helpers shared by the training-data operators."""

from __future__ import annotations

import tempfile

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..session import ship as ship_package

#: Rows of a batch that goes to a Python worker, at most. A batch of texts is held several times over, by the JVM and by the worker.
BATCH_ROWS = 2048


def ship(spark: SparkSession) -> None:
    """Sends the package to the Python workers, and keeps the session's batches within BATCH_ROWS."""
    ship_package(spark)
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if not 0 < int(spark.conf.get(name)) <= BATCH_ROWS:
        spark.conf.set(name, BATCH_ROWS)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the given tables; only Spark opens the path."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The session's checkpoint folder; one of our own only where none is set."""
    sc = spark.sparkContext
    have = sc._jsc.sc().getCheckpointDir()
    if have.isDefined():
        return have.get()
    path = spark.conf.get("spark.checkpoint.dir", None)
    if not path:
        if not sc.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
        path = tempfile.mkdtemp(prefix="walkcover-checkpoint-")
    sc.setCheckpointDir(path)
    return sc._jsc.sc().getCheckpointDir().get()


def cut(spark: SparkSession, df: DataFrame) -> DataFrame:
    """Materialises a frame in the shared folder, so that later jobs neither recompute it nor depend on one executor."""
    shared_dir(spark)
    return df.checkpoint(eager=True)


def with_columns(df: DataFrame, names: list[str]) -> DataFrame:
    """Just the named columns; a missing text column is a null string."""
    return df.select(*[df[n] if n in df.columns else F.lit(None).cast("string").alias(n) for n in names])


def hash_sample(df: DataFrame, key: str, bound: int, seed: int = 17) -> DataFrame:
    """About ``bound`` rows at most, chosen by a hash of ``key`` alone; all rows if there are no more than that.

    The share is bound / count, so the sample's size is bounded whatever the table's size is.
    """
    n = df.count()
    if n <= bound:
        return df
    cells = 1 << 30
    return df.where(F.pmod(F.xxhash64(F.lit(seed), F.col(key)), F.lit(cells)) < int(cells * (bound / n)))
