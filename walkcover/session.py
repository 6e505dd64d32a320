"""Session helpers: materialisation in the shared folder, and small frames of driver values."""

from __future__ import annotations

import os
import tempfile
import zipfile

from pyspark.sql import DataFrame, SparkSession


def session(name: str = "walkcover", **conf: str) -> SparkSession:
    b = SparkSession.builder.appName(name).config("spark.sql.session.timeZone", "UTC").config("spark.sql.adaptive.enabled", "true")
    for k, v in conf.items():
        b = b.config(k.replace("_", "."), v)
    return b.getOrCreate()


def cut(df: DataFrame) -> DataFrame:
    """Writes a frame to the session's checkpoint folder and reads it from there; an own folder only where none is set."""
    sc = df.sparkSession.sparkContext
    if not sc._jsc.sc().getCheckpointDir().isDefined():
        path = df.sparkSession.conf.get("spark.checkpoint.dir", None)
        if not path and not sc.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
        sc.setCheckpointDir(path or tempfile.mkdtemp(prefix="walkcover-checkpoint-"))
    return df.checkpoint(eager=True)


_SHIPPED: set[str] = set()


def ship(spark: SparkSession) -> None:
    """Sends this package to the Python workers, once for each application; a local session's need it too if it was started in another folder."""
    sc = spark.sparkContext
    if sc.applicationId in _SHIPPED:
        return
    top = os.path.dirname(os.path.abspath(__file__))
    out = os.path.join(tempfile.mkdtemp(), "walkcover_src.zip")
    with zipfile.ZipFile(out, "w") as z:
        for d, _, names in os.walk(top):
            for path in (os.path.join(d, n) for n in names if n.endswith(".py")):
                z.write(path, os.path.join("walkcover", os.path.relpath(path, top)))
    sc.addPyFile(out)
    _SHIPPED.add(sc.applicationId)


def rows(spark: SparkSession, data: list[tuple], schema) -> DataFrame:
    """A frame of values that the driver holds, such as at most k seeds."""
    return spark.createDataFrame(data, schema)
