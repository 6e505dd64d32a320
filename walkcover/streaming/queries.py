"""Registered streaming queries. Append output holds windows that the watermark has closed; the SQL twins keep the same ones."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import udfs
from ..functions.draws import unit_draw_sql
from ..operators import bounds, sampling
from ..plans import oracle as O
from ..plans.queries import B, R, _walks_sql, nation, prepared, r6
from ..sources.tables import adjacency, table, write_adjacency
from . import jobs

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def add(fn):
        QUERIES[name] = fn
        if sql is not None:
            ORACLES[name] = sql
        return fn

    return add


_HOUR = "SELECT time_bucket(INTERVAL 1 HOUR, ts) AS start, user_id, count(*) AS events FROM events GROUP BY 1, 2"
query("st_tumbling", _HOUR)(lambda spark, d: jobs.drain(jobs.tumbling(jobs.stream(spark, d)), "complete"))
query("st_tumbling_closed", _HOUR.replace("SELECT", "SELECT * FROM (SELECT", 1) + ") WHERE start + INTERVAL 1 HOUR <= (SELECT max(ts) FROM events) - INTERVAL 10 MINUTE")(lambda spark, d: jobs.drain(jobs.tumbling(jobs.stream(spark, d))))
query("st_sliding", "SELECT start, user_id, count(*) AS events FROM (SELECT user_id, unnest([time_bucket(INTERVAL 15 MINUTE, ts) - i * INTERVAL 15 MINUTE for i in range(4)]) AS start FROM events) GROUP BY 1, 2")(lambda spark, d: jobs.drain(jobs.tumbling(jobs.stream(spark, d), "1 hour", "15 minutes"), "complete"))
query("st_session", "WITH m AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events), s AS (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts) AS k FROM m) SELECT min(ts) AS start, max(ts) + INTERVAL 30 MINUTE AS \"end\", user_id, count(*) AS events FROM s GROUP BY user_id, k")(
    lambda spark, d: jobs.drain(jobs.sessions(jobs.stream(spark, d)), "complete")
)
query("st_dedup", "SELECT event_id, user_id FROM events")(lambda spark, d: jobs.drain(jobs.deduplicated(jobs.stream(spark, d))))


query("st_update", _HOUR)(lambda spark, d: jobs.drain(jobs.tumbling(jobs.stream(spark, d)), "update"))


@query("st_late", "SELECT * FROM (SELECT time_bucket(INTERVAL 1 HOUR, ts) AS start, user_id, count(*) AS events FROM events WHERE ts >= (SELECT date_trunc('day', max(ts)) - INTERVAL 1 DAY FROM events) GROUP BY 1, 2) WHERE start + INTERVAL 1 HOUR <= (SELECT max(ts) FROM events) - INTERVAL 10 MINUTE")
def _(spark, d):
    """Windows of the last two days; all older events come in a second batch, behind the watermark, and are left out."""
    events = table(spark, d, "events")
    newest = events.agg(F.date_trunc("day", F.max("ts")).cast("string").alias("day")).first()["day"]
    return jobs.drain(jobs.tumbling(jobs.late_batches(spark, events, f"timestamp'{newest}' - interval 1 day", f"timestamp'{newest}'")))


@query("st_join_static", "SELECT event_id, event_type, CASE event_type WHEN 'purchase' THEN 3 ELSE 1 END AS worth FROM events WHERE event_type IN ('purchase', 'view')")
def _(spark, d):
    return jobs.drain(jobs.join_static(jobs.stream(spark, d), spark.createDataFrame([("purchase", 3), ("view", 1)], "event_type string, worth int")))


query("st_join_interval", "SELECT v.event_id AS view_id, p.event_id FROM events v JOIN events p ON v.user_id = p.user_id AND v.event_type = 'view' AND p.event_type = 'purchase' AND p.ts >= v.ts AND p.ts <= v.ts + INTERVAL 30 MINUTE")(lambda spark, d: jobs.drain(jobs.join_interval(jobs.stream(spark, d), jobs.stream(spark, d))))
query("st_handoff", "SELECT CAST(CAST(ts AS DATE) AS VARCHAR) AS day, src, dst FROM (SELECT ts, user_id AS src, lead(user_id) OVER (ORDER BY ts, event_id) AS dst FROM events) WHERE dst IS NOT NULL AND src <> dst")(
    lambda spark, d: jobs.joined(jobs.drain(jobs.hand_offs(jobs.stream(spark, d))))
)


@query("st_refresh_seeds", O.greedy("user", "probability", 1, B))
def _(spark, d):
    out: list = []
    jobs.refresh_seeds(jobs.stream(spark, d), 1, B, lambda found, epoch: out.append(found))
    return out[-1].select("rank", "id", *r6("margin", "gain"))


# User-defined functions
@query("udf_sql_draw", f"SELECT event_id, {unit_draw_sql('event_id')} AS draw FROM events")
def _(spark, d):
    udfs.register_sql(spark)
    return table(spark, d, "events").select("event_id", F.expr("walkcover_draw(CAST(event_id AS STRING), 42)").alias("draw"))


query("udf_map_draws", f"SELECT event_id, {unit_draw_sql('event_id')} AS draw FROM events")(lambda spark, d: udfs.map_draws(table(spark, d, "events"), "event_id"))
_RHO = O.base("nation", "probability") + ",\n" + O.arrival_chain(B) + ",\n" + O.arrival_rows(B) + f"\nSELECT id, round({B} + sum(CASE WHEN t > 0 THEN ({B} - t) * v ELSE 0 END), 6) AS ceiling FROM f_rows GROUP BY id"


@query("udf_ceiling", _RHO)
def _(spark, d):
    """On the nation graph no node's arrivals reach all others within the budget, so the tail formula is the whole rule."""
    t, n = prepared(spark, d)
    return bounds.arrivals(t, B, n).select("id", F.round(udfs.ceiling_udf(25, B)("hist"), 6).alias("ceiling"))


query("udaf_saved", "SELECT l_returnflag, CAST(sum(8 - least(l_linenumber, 8)) AS DOUBLE) AS saved FROM lineitem GROUP BY 1")(lambda spark, d: table(spark, d, "lineitem").select("l_returnflag", F.least("l_linenumber", F.lit(8)).cast("double").alias("cost"), F.lit(8.0).alias("budget")).groupBy("l_returnflag").agg(udfs.saved_budget("cost", "budget").alias("saved")))


@query("udtf_unit_steps", O.base("nation", "cost") + "\nSELECT sum(step)::BIGINT AS arcs, sum(step - 1)::BIGINT AS inner_nodes FROM trans")
def _(spark, d):
    udfs.register_tables(spark)
    arcs = nation(spark, d, "cost").arcs.select((F.col("src") * 100 + F.col("dst")).alias("arc"), "src", "dst", "cost")
    out = spark.sql("SELECT u.src, u.dst FROM {arcs} a, LATERAL walkcover_unit_steps(a.arc, a.src, a.dst, CAST(a.cost AS BIGINT)) u", arcs=arcs)
    return out.agg(F.count("*").alias("arcs"), F.count_if(F.col("dst") < 0).alias("inner_nodes"))


query("udf_arrow_spent", "SELECT l_orderkey, l_linenumber, CAST(least(l_linenumber + l_quantity, 20) AS DOUBLE) AS spent FROM lineitem")(
    lambda spark, d: table(spark, d, "lineitem").select("l_orderkey", "l_linenumber", udfs.spent_arrow("l_linenumber", "l_quantity", F.lit(20)).alias("spent"))
)


@query("udtf_walk", _walks_sql(B) + "\nSELECT start, CAST(walk AS INTEGER) AS walk, node FROM w1")
def _(spark, d):
    """The first hop of every walk, from adjacency rows."""
    udfs.register_tables(spark)
    cuts = sampling.intervals(prepared(spark, d)[0]).groupBy("src").agg(F.array_sort(F.collect_list(F.struct("dst", "hi"))).alias("nbrs"))
    adj = cuts.select("src", F.col("nbrs.dst").alias("ends"), F.col("nbrs.hi").alias("his"))
    return spark.sql(f"SELECT a.src AS start, h.walk, h.dst AS node FROM {{adj}} a, LATERAL walkcover_hop(a.src, {R}, 1, a.ends, a.his, 42) h", adj=adj)


@query("udtf_seeds", O.greedy("nation", "probability", 2, B))
def _(spark, d):
    """Seeds of a small graph, given as a TABLE argument."""
    udfs.register_tables(spark)
    own = nation(spark, d).arcs.select("src", "dst", "weight")
    return spark.sql(f"SELECT rank, id, round(margin, 6) AS margin, round(gain, 6) AS gain FROM walkcover_seeds(TABLE(SELECT * FROM {{arcs}}) WITH SINGLE PARTITION, 2, {B})", arcs=own)


def by_flag(spark, d) -> DataFrame:
    """Arcs of the nation graph of each return flag."""
    from ..operators.graphs import normalise_arcs

    line = table(spark, d, "lineitem").select("l_orderkey", "l_suppkey", "l_returnflag")
    own = line.join(table(spark, d, "orders"), F.col("l_orderkey") == F.col("o_orderkey")).join(table(spark, d, "customer"), F.col("o_custkey") == F.col("c_custkey")).join(table(spark, d, "supplier"), F.col("l_suppkey") == F.col("s_suppkey"))
    e = own.where("c_nationkey <> s_nationkey").groupBy("l_returnflag", F.col("c_nationkey").cast("bigint").alias("src"), F.col("s_nationkey").cast("bigint").alias("dst")).agg(F.count("*").cast("double").alias("weight"))
    both = e.union(e.select("l_returnflag", "dst", "src", "weight")).groupBy("l_returnflag", "src", "dst").agg(F.sum("weight").alias("weight"))
    return both


_PER_FLAG = " UNION ALL ".join(f"SELECT '{f}' AS l_returnflag, * FROM ({O.greedy(f'nation_{f}', 'probability', 2, B)})" for f in O.FLAGS)
for _name, _arrow in (("udf_greedy_per_group", False), ("udf_greedy_per_group_arrow", True)):
    query(_name, _PER_FLAG)(lambda spark, d, arrow=_arrow: udfs.greedy_per_group(by_flag(spark, d), "l_returnflag", 2, B, arrow).select("l_returnflag", "rank", "id", *r6("margin", "gain")))


@query("src_adjacency_text", "SELECT l_orderkey * 2 AS src, l_partkey * 2 + 1 AS dst, sum(coalesce(l_quantity, 1)) AS weight FROM lineitem WHERE l_orderkey IS NOT NULL AND l_partkey IS NOT NULL GROUP BY 1, 2")
def _(spark, d):
    """Orders (even ids) and their parts (odd ids; weight = quantity), written as adjacency text and read back by the connector."""
    home = jobs.shared(spark, "adjacency")
    write_adjacency(table(spark, d, "lineitem").select((F.col("l_orderkey") * 2).alias("src"), (F.col("l_partkey") * 2 + 1).alias("dst"), F.col("l_quantity").alias("weight")), home)
    return adjacency(spark, home)
