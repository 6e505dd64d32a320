"""Streams over the events table: windows, sessions, joins, hand-offs between users, and seeds that are chosen anew."""

from __future__ import annotations

import time
import uuid
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..operators.graphs import Graph
from ..operators.greedy import bounded_greedy
from ..schema import TABLES
from ..session import cut, ship
from ..sources.tables import table

DELAY = "10 minutes"


def shared(spark: SparkSession, name: str) -> str:
    """A folder of its own below the session's checkpoint folder, which driver and executors share."""
    cut(spark.range(1))
    return f"{spark.sparkContext._jsc.sc().getCheckpointDir().get()}/{name}-{uuid.uuid4()}"


def late_batches(spark: SparkSession, events: DataFrame, since: str, newest: str) -> DataFrame:
    """A stream of three micro-batches: events from ``newest`` on, those from ``since`` (SQL expressions) to it, and the older ones, which come too late.

    A batch drops what lies behind the watermark that the batch before it ran under, so the second one still counts and the third does not.
    """
    home = shared(spark, "late")
    late, new = F.col("ts") < F.expr(since), F.col("ts") >= F.expr(newest)
    for part in (new, ~late & ~new, late):
        events.where(part).coalesce(1).write.mode("append").parquet(f"{home}/events")
        time.sleep(1.1)  # files are taken in order of their times, which may be whole seconds
    return spark.readStream.schema(events.schema).option("maxFilesPerTrigger", 1).parquet(f"{home}/events")


def stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.readStream.schema(TABLES["events"]).option("pathGlobFilter", "events.parquet").parquet(sf_dir)


def drain(df: DataFrame, mode: str = "append") -> DataFrame:
    """Runs a stream over all that is there and returns its result; of complete output the last batch's, of updates all rows. Nothing passes the driver."""
    spark = df.sparkSession
    home = shared(spark, "stream")
    if mode == "append":
        q = df.writeStream.format("parquet").outputMode(mode).option("path", f"{home}/out").option("checkpointLocation", f"{home}/state").trigger(availableNow=True).start()
        q.awaitTermination()
        return spark.read.schema(df.schema).parquet(f"{home}/out")
    done: list[str] = []

    def store(rows: DataFrame, epoch: int) -> None:
        where = f"{home}/out-{epoch}"
        rows.write.mode("overwrite").parquet(where)
        done.append(where)

    df.writeStream.foreachBatch(store).outputMode(mode).option("checkpointLocation", f"{home}/state").trigger(availableNow=True).start().awaitTermination()
    if not done:
        return spark.createDataFrame([], df.schema)
    return spark.read.schema(df.schema).parquet(*(done[-1:] if mode == "complete" else done))


def tumbling(events: DataFrame, size: str = "1 hour", slide: str | None = None) -> DataFrame:
    """(start, user_id, events) by window; with a slide, windows overlap."""
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    return events.withWatermark("ts", DELAY).groupBy(w.alias("w"), "user_id").agg(F.count("*").alias("events")).select(F.col("w.start").alias("start"), "user_id", "events")


def sessions(events: DataFrame, gap: str = "30 minutes") -> DataFrame:
    own = events.withWatermark("ts", DELAY).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("events"))
    return own.select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "user_id", "events")


def deduplicated(events: DataFrame) -> DataFrame:
    return events.withWatermark("ts", DELAY).dropDuplicatesWithinWatermark(["event_id"]).select("event_id", "user_id")


def join_static(events: DataFrame, kinds: DataFrame) -> DataFrame:
    return events.join(F.broadcast(kinds), "event_type").select("event_id", "event_type", "worth")


def join_interval(views: DataFrame, purchases: DataFrame, span: str = "30 minutes") -> DataFrame:
    """(view_id, event_id): purchases within ``span`` after a view of the same user; both sides forget what is too old."""
    v = views.where("event_type = 'view'").select(F.col("event_id").alias("view_id"), F.col("user_id").alias("viewer"), F.col("ts").alias("seen")).withWatermark("seen", DELAY)
    p = purchases.where("event_type = 'purchase'").select("event_id", "user_id", "ts").withWatermark("ts", DELAY)
    return v.join(p, F.expr(f"viewer = user_id and ts >= seen and ts <= seen + interval {span}")).select("view_id", "event_id")


HANDED = "hour string, turn long, src bigint, dst bigint"


def _follow(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
    first, last, turn = state.get if state.exists else (None, None, 0)
    own = pd.concat(list(batches)).sort_values(["ts", "event_id"])
    users = ([] if turn == 0 else [last]) + own["user_id"].tolist()
    first, last = (users[0] if turn == 0 else first), users[-1]
    state.update((int(first), int(last), turn + 1))
    pairs = [(0, a, b) for a, b in zip(users, users[1:], strict=False) if a != b] + [(turn + 1, first, last)]
    yield pd.DataFrame([(key[0], *p) for p in pairs], columns=["hour", "turn", "src", "dst"])


def hand_offs(events: DataFrame) -> DataFrame:
    """(hour, turn, src, dst): each change of user within an hour (turn 0), and each time an hour grows its first and last user (turn 1, 2, ...).

    The last user of each hour is state that outlives the batch. No key holds more than an hour; ``joined`` adds the changes between hours.
    """
    ship(events.sparkSession)
    own = events.withColumn("hour", F.date_trunc("hour", "ts").cast("string")).select("hour", "ts", "event_id", "user_id")
    return own.groupBy("hour").applyInPandasWithState(_follow, HANDED, "first bigint, last bigint, turn bigint", "append", GroupStateTimeout.NoTimeout)


def latest_ends(rows: DataFrame) -> DataFrame:
    """Each hour's first and last user as last told."""
    last = rows.where("turn > 0").groupBy("hour").agg(F.max(F.struct("turn", "src", "dst")).alias("e"))
    return last.select("hour", "e.turn", "e.src", "e.dst")


def across(ends: DataFrame) -> DataFrame:
    """(hour, src, dst): changes from an hour's last user to the next hour's first. One row an hour meets in the window."""
    both = ends.select("hour", F.col("dst").alias("a"), F.lead("src").over(Window.orderBy("hour")).alias("b"))
    return both.where("b is not null and a <> b").select("hour", F.col("a").alias("src"), F.col("b").alias("dst"))


def joined(rows: DataFrame) -> DataFrame:
    """(day, src, dst): all changes of user of what hand_offs gave, those between hours and over midnight included."""
    every = rows.where("turn = 0").select("hour", "src", "dst").union(across(latest_ends(rows)))
    return every.select(F.substring("hour", 1, 10).alias("day"), "src", "dst")


def refresh_seeds(events: DataFrame, k: int, budget: int, sink: Callable[[DataFrame, int], None], batch: int = 32) -> None:
    """Adds each micro-batch's hand-offs to the arc table in the shared folder and chooses seeds anew; margins of an older graph are not reused."""
    spark = events.sparkSession
    home = shared(spark, "refresh")
    seen = {"epoch": None, "seeds": []}

    def step(rows: DataFrame, epoch: int) -> None:
        new, ends = rows.where("turn = 0").groupBy("src", "dst").agg(F.count("*").cast("double").alias("weight")), rows.where("turn > 0")
        if seen["epoch"] is not None:
            old = seen["epoch"]
            new = spark.read.parquet(f"{home}/pairs-{old}").union(new).groupBy("src", "dst").agg(F.sum("weight").alias("weight"))
            ends = spark.read.parquet(f"{home}/ends-{old}").unionByName(ends)
        new.write.mode("overwrite").parquet(f"{home}/pairs-{epoch}")
        latest_ends(ends).write.mode("overwrite").parquet(f"{home}/ends-{epoch}")
        seen["epoch"] = epoch
        border = across(spark.read.parquet(f"{home}/ends-{epoch}")).select("src", "dst", F.lit(1.0).alias("weight"))
        arcs = cut(spark.read.parquet(f"{home}/pairs-{epoch}").union(border).groupBy("src", "dst").agg(F.sum("weight").alias("weight")))
        nodes = arcs.select(F.col("src").alias("id")).union(arcs.select("dst")).distinct().select("id", F.lit("orig").alias("kind"), F.col("id").cast("string").alias("key"))
        found = bounded_greedy(Graph(nodes, arcs, True), k, budget, batch=batch, warm_start=seen["seeds"] or None)
        seen["seeds"] = [r["id"] for r in found.collect()]
        sink(found, epoch)

    hand_offs(events).writeStream.foreachBatch(step).option("checkpointLocation", f"{home}/state").trigger(availableNow=True).start().awaitTermination()
