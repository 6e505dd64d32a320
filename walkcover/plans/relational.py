"""The relational surface: what a user needs to build graphs, run the workloads and report them, each query with its DuckDB text."""

from __future__ import annotations

import uuid
from functools import partial

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window

from ..functions.draws import unit_draw, unit_draw_sql
from ..operators import graphs
from ..operators.measures import observe_counts
from ..session import cut
from ..sources.tables import table, write_arcs
from . import oracle as O
from .queries import nation, prepared, r6

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def add(fn):
        QUERIES[name] = fn
        if sql is not None:
            ORACLES[name] = sql
        return fn

    return add


_ITEM = "SELECT l_orderkey, l_partkey, l_suppkey, l_linenumber"

query("rel_scan_table", "SELECT c_custkey, c_name, c_nationkey, c_acctbal, c_mktsegment FROM customer")(lambda spark, d: table(spark, d, "customer"))
query("rel_scan_pruned", "SELECT l_orderkey, l_partkey FROM lineitem WHERE l_returnflag = 'R'")(lambda spark, d: table(spark, d, "lineitem").where("l_returnflag = 'R'").select("l_orderkey", "l_partkey"))
query("rel_weight_expr", "SELECT l_orderkey, l_linenumber, round(l_extendedprice * (1 - l_discount), 4) AS weight FROM lineitem")(lambda spark, d: table(spark, d, "lineitem").select("l_orderkey", "l_linenumber", F.round(F.col("l_extendedprice") * (1 - F.col("l_discount")), 4).alias("weight")))


@query("rel_filters", "SELECT p_partkey FROM part WHERE p_size BETWEEN 5 AND 30 AND p_brand IN ('Brand#11', 'Brand#12', 'Brand#21', 'Brand#22', 'Brand#33') AND p_type LIKE '%E%' AND regexp_matches(p_name, '[a-m]') AND p_brand IS NOT DISTINCT FROM p_brand")
def _(spark, d):
    p = table(spark, d, "part")
    return p.where(F.col("p_size").between(5, 30) & F.col("p_brand").isin("Brand#11", "Brand#12", "Brand#21", "Brand#22", "Brand#33") & F.col("p_type").like("%E%") & F.col("p_name").rlike("[a-m]") & F.col("p_brand").eqNullSafe(F.col("p_brand"))).select("p_partkey")


query("rel_case_cost", "SELECT o_orderkey, CASE WHEN o_totalprice < 50000 THEN 1 WHEN o_totalprice < 150000 THEN 2 ELSE 3 END AS cost FROM orders")(lambda spark, d: table(spark, d, "orders").select("o_orderkey", F.when(F.col("o_totalprice") < 50000, 1).when(F.col("o_totalprice") < 150000, 2).otherwise(3).alias("cost")))
_JOIN = O.base("user") + "\nSELECT src AS id, round(sum(weight * w), 4) AS value FROM arcs JOIN (SELECT dst AS v, sum(weight) w FROM arcs GROUP BY dst) x ON v = dst GROUP BY src"


def _join(hint: str, spark, d) -> DataFrame:
    a = graphs.g_user(spark, d).arcs
    v = a.groupBy(F.col("dst").alias("v")).agg(F.sum("weight").alias("w"))
    return a.join(v.hint(hint), F.col("dst") == F.col("v")).groupBy(F.col("src").alias("id")).agg(F.round(F.sum(F.col("weight") * F.col("w")), 4).alias("value"))


query("rel_join_merge", _JOIN)(partial(_join, "merge"))
query("rel_join_hash", _JOIN)(partial(_join, "shuffle_hash"))
query("rel_join_broadcast", "SELECT n_name, count(*) AS orders, round(sum(o_totalprice), 2) AS total FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey GROUP BY n_name")(
    lambda spark, d: table(spark, d, "orders").join(table(spark, d, "customer"), F.col("o_custkey") == F.col("c_custkey")).join(F.broadcast(table(spark, d, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(F.count("*").alias("orders"), F.round(F.sum("o_totalprice"), 2).alias("total"))
)
query("rel_semi", "SELECT doc_id, lang FROM documents WHERE doc_id IN (SELECT doc_id FROM labels WHERE quality = 1)")(lambda spark, d: table(spark, d, "documents").join(table(spark, d, "labels").where("quality = 1"), "doc_id", "left_semi").select("doc_id", "lang"))
query("rel_anti", "SELECT CAST(n_nationkey AS BIGINT) AS id FROM nation WHERE n_nationkey NOT IN (3, 8)")(lambda spark, d: nation(spark, d).nodes.join(spark.createDataFrame([(3,), (8,)], "id bigint"), "id", "left_anti").select("id"))
query("rel_full_outer", "SELECT coalesce(a.k, b.k) AS nationkey, coalesce(a.n, 0) - coalesce(b.n, 0) AS difference FROM (SELECT c_nationkey k, count(*) n FROM customer WHERE c_acctbal > 5000 GROUP BY 1) a FULL JOIN (SELECT s_nationkey k, count(*) n FROM supplier GROUP BY 1) b ON a.k = b.k")(
    lambda spark, d: table(spark, d, "customer").where("c_acctbal > 5000").groupBy(F.col("c_nationkey").alias("nationkey")).agg(F.count("*").alias("a")).join(table(spark, d, "supplier").groupBy(F.col("s_nationkey").alias("nationkey")).agg(F.count("*").alias("b")), "nationkey", "full_outer").select("nationkey", (F.coalesce("a", F.lit(0)) - F.coalesce("b", F.lit(0))).alias("difference"))
)
query("rel_cross", "SELECT CAST(r_regionkey AS BIGINT) AS cand, CAST(n_nationkey AS BIGINT) AS id FROM region CROSS JOIN nation")(lambda spark, d: table(spark, d, "region").select(F.col("r_regionkey").cast("bigint").alias("cand")).crossJoin(nation(spark, d).nodes.select("id")))
query("rel_theta_pairs", O.base("supp") + "\nSELECT CAST(a AS BIGINT) AS src, CAST(b AS BIGINT) AS dst, w AS weight FROM edges")(lambda spark, d: graphs.co_occurrence(table(spark, d, "lineitem"), "l_orderkey", "l_suppkey"))
query("rel_range_draw", O.base("nation", "probability") + f", iv AS (SELECT src, dst, sum(p) OVER (PARTITION BY src ORDER BY dst ROWS UNBOUNDED PRECEDING) - p AS lo, sum(p) OVER (PARTITION BY src ORDER BY dst ROWS UNBOUNDED PRECEDING) AS hi FROM trans) SELECT id, dst FROM (SELECT id, {unit_draw_sql('id')} u FROM nodes) n JOIN iv ON id = src AND u >= lo AND u < hi")(
    lambda spark, d: (lambda t, n: (lambda iv: n.select("id", unit_draw("id").alias("u")).join(iv, (F.col("id") == F.col("src")) & (F.col("u") >= F.col("lo")) & (F.col("u") < F.col("hi"))).select("id", "dst"))(t.withColumn("hi", F.sum("p").over(Window.partitionBy("src").orderBy("dst").rowsBetween(Window.unboundedPreceding, 0))).withColumn("lo", F.col("hi") - F.col("p"))))(*prepared(spark, d))
)


@query("rel_asof", "SELECT p.event_id, v.event_id AS view_id FROM (SELECT * FROM events WHERE event_type = 'purchase') p ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'view') v ON p.user_id = v.user_id AND p.ts >= v.ts")
def _(spark, d):
    """The latest earlier view of the same user: both kinds in one sorted stream for each user, without a join of ranges."""
    e = table(spark, d, "events").where("event_type in ('purchase', 'view')").select("user_id", "ts", "event_id", "event_type")
    last = F.last(F.when(F.col("event_type") == "view", F.col("event_id")), ignorenulls=True).over(Window.partitionBy("user_id").orderBy("ts").rowsBetween(Window.unboundedPreceding, 0))
    return e.withColumn("view_id", last).where("event_type = 'purchase'").select("event_id", "view_id")


@query("rel_interval", "SELECT count(*) AS pairs, sum(abs(a.user_id - b.user_id))::BIGINT AS spread FROM events a JOIN events b ON b.ts > a.ts AND b.ts <= a.ts + INTERVAL 10 MINUTE AND a.user_id <> b.user_id")
def _(spark, d):
    """Pairs of different users' events within ten minutes: an equi-join on ten-minute cells and their neighbours, then the exact range."""
    e = table(spark, d, "events").select("user_id", "ts", F.floor(F.unix_seconds("ts") / 600).alias("cell"))
    a = e.select(F.col("user_id").alias("u"), F.col("ts").alias("t"), F.explode(F.array("cell", F.col("cell") + 1)).alias("cell"))
    near = a.join(e, "cell").where((F.col("ts") > F.col("t")) & (F.col("ts") <= F.col("t") + F.expr("interval 10 minutes")) & (F.col("u") != F.col("user_id")))
    return near.agg(F.count("*").alias("pairs"), F.sum(F.abs(F.col("u") - F.col("user_id"))).alias("spread"))


@query("rel_lateral_topk", O.base("user") + "\nSELECT src, dst, weight FROM arcs QUALIFY row_number() OVER (PARTITION BY src ORDER BY weight DESC, dst) <= 3")
def _(spark, d):
    adj = graphs.g_user(spark, d).arcs.groupBy("src").agg(F.slice(F.array_sort(F.collect_list(F.struct((-F.col("weight")).alias("w"), "dst"))), 1, 3).alias("top"))
    return adj.lateralJoin(spark.tvf.inline(F.col("top").outer())).select("src", "dst", (-F.col("w")).alias("weight"))


query("rel_two_hop", O.base("nation") + "\nSELECT count(*) AS paths, (SELECT count(*) FROM arcs x JOIN arcs y ON x.dst = y.src JOIN arcs z ON y.dst = z.src AND z.dst = x.src WHERE x.src < x.dst AND x.dst < y.dst) AS triangles FROM arcs x JOIN arcs y ON x.dst = y.src AND x.src <> y.dst")(
    lambda spark, d: (lambda a: (lambda x, y: x.join(y, "b").where("a <> c").agg(F.count("*").alias("paths")).crossJoin(x.where("a < b").join(y.where("b < c"), "b").join(a.select(F.col("src").alias("c"), F.col("dst").alias("a")), ["a", "c"]).agg(F.count("*").alias("triangles"))))(a.select(F.col("src").alias("a"), F.col("dst").alias("b")), a.select(F.col("src").alias("b"), F.col("dst").alias("c"))))(cut(nation(spark, d).arcs))
)
query("rel_agg_basic", O.base("nation") + "\nSELECT src, count(*) AS degree, sum(weight) AS strength, round(avg(weight), 6) AS mean_weight FROM arcs GROUP BY src")(lambda spark, d: nation(spark, d).arcs.groupBy("src").agg(F.count("*").alias("degree"), F.sum("weight").alias("strength"), F.round(F.avg("weight"), 6).alias("mean_weight")))
query("rel_collect_sorted", O.base("nation") + "\nSELECT src AS id, string_agg(CAST(dst AS VARCHAR), ',' ORDER BY dst) AS nbrs FROM arcs GROUP BY src")(lambda spark, d: nation(spark, d).arcs.groupBy(F.col("src").alias("id")).agg(F.array_join(F.transform(F.array_sort(F.collect_list("dst")), lambda x: x.cast("string")), ",").alias("nbrs")))
query("rel_distinct_agg", "SELECT l_suppkey, count(DISTINCT l_partkey) AS parts, sum(DISTINCT l_linenumber)::BIGINT AS lines FROM lineitem GROUP BY 1")(lambda spark, d: table(spark, d, "lineitem").groupBy("l_suppkey").agg(F.countDistinct("l_partkey").alias("parts"), F.sum_distinct(F.col("l_linenumber")).alias("lines")))


@query("rel_approx_reach")
def _(spark, d):
    """Distinct ends within one and two hops by mergeable sketches."""
    a = nation(spark, d).arcs
    one = a.groupBy("src").agg(F.hll_sketch_agg("dst").alias("s"))
    two = a.select("src", F.col("dst").alias("mid")).join(one.select(F.col("src").alias("mid"), F.col("s").alias("t")), "mid").groupBy("src").agg(F.hll_union_agg("t").alias("t"))
    return one.join(two, "src").select("src", F.hll_sketch_estimate("s").alias("one"), F.hll_sketch_estimate(F.hll_union("s", "t")).alias("within_two"))


_GS = "SELECT l_returnflag, l_linestatus, count(*) AS n, CAST({} AS BIGINT) AS level FROM lineitem GROUP BY {}"


@query("rel_grouping_sets", _GS.format("2 * grouping(l_returnflag) + grouping(l_linestatus)", "GROUPING SETS ((l_returnflag, l_linestatus), (l_returnflag), ())"))
def _(spark, d):
    t = table(spark, d, "lineitem")
    return t.groupingSets([[F.col("l_returnflag"), F.col("l_linestatus")], [F.col("l_returnflag")], []], "l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.grouping_id().alias("level"))


query("rel_cube", _GS.format("2 * grouping(l_returnflag) + grouping(l_linestatus)", "CUBE (l_returnflag, l_linestatus)"))(lambda spark, d: table(spark, d, "lineitem").cube("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.grouping_id().alias("level")))
query("rel_rollup", _GS.format("2 * grouping(l_returnflag) + grouping(l_linestatus)", "ROLLUP (l_returnflag, l_linestatus)"))(lambda spark, d: table(spark, d, "lineitem").rollup("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.grouping_id().alias("level")))
query("rel_pivot", "SELECT l_linestatus, count(*) FILTER (l_returnflag = 'A') AS a, count(*) FILTER (l_returnflag = 'N') AS n, count(*) FILTER (l_returnflag = 'R') AS r FROM lineitem GROUP BY 1")(
    lambda spark, d: table(spark, d, "lineitem").groupBy("l_linestatus").pivot("l_returnflag", ["A", "N", "R"]).count().fillna(0).select("l_linestatus", F.col("A").alias("a"), F.col("N").alias("n"), F.col("R").alias("r"))
)
query("rel_unpivot", "SELECT n_nationkey, 'name' AS field, n_name AS value FROM nation UNION ALL SELECT n_nationkey, 'region', CAST(n_regionkey AS VARCHAR) FROM nation")(lambda spark, d: table(spark, d, "nation").select("n_nationkey", F.col("n_name").alias("name"), F.col("n_regionkey").cast("string").alias("region")).unpivot(["n_nationkey"], ["name", "region"], "field", "value"))
query("rel_regression", "SELECT round(regr_slope(l_extendedprice, l_quantity), 4) AS slope, round(regr_r2(l_extendedprice, l_quantity), 6) AS r2, round(corr(l_extendedprice, l_quantity), 6) AS corr FROM lineitem")(lambda spark, d: table(spark, d, "lineitem").agg(F.round(F.regr_slope("l_extendedprice", "l_quantity"), 4).alias("slope"), F.round(F.regr_r2("l_extendedprice", "l_quantity"), 6).alias("r2"), F.round(F.corr("l_extendedprice", "l_quantity"), 6).alias("corr")))
query("rel_percentile", O.base("user") + "\nSELECT round(quantile_cont(c, 0.5), 6) AS median, round(quantile_cont(c, 0.9), 6) AS p90 FROM (SELECT count(*) c FROM arcs GROUP BY src)")(lambda spark, d: graphs.g_user(spark, d).arcs.groupBy("src").agg(F.count("*").alias("c")).agg(F.round(F.percentile("c", 0.5), 6).alias("median"), F.round(F.percentile("c", 0.9), 6).alias("p90")))
query("rel_degree_hist", O.base("part_r") + "\nSELECT c AS degree, count(*) AS nodes FROM (SELECT count(*) c FROM arcs GROUP BY src) GROUP BY c")(lambda spark, d: graphs.g_part_r(spark, d).arcs.groupBy("src").agg(F.count("*").alias("degree")).groupBy("degree").agg(F.count("*").alias("nodes")))
query("rel_filtered_agg", O.base("nation") + "\nSELECT src, max(weight) AS heaviest, min(dst) FILTER (weight = m) AS far, count(*) FILTER (weight > 200) AS strong FROM (SELECT *, max(weight) OVER (PARTITION BY src) m FROM arcs) GROUP BY src HAVING count(*) > 5")(
    lambda spark, d: nation(spark, d).arcs.groupBy("src").agg(F.max("weight").alias("heaviest"), F.max_by("dst", F.struct("weight", -F.col("dst"))).alias("far"), F.count_if(F.col("weight") > 200).alias("strong"), F.count("*").alias("n")).where("n > 5").drop("n")
)
query("rel_bool_agg", "SELECT n_regionkey, bool_or(n_nationkey IN (3, 8)) AS has_seed, bool_and(n_nationkey > 2) AS all_above, string_agg(n_name, ',' ORDER BY n_name) AS names FROM nation GROUP BY 1")(lambda spark, d: table(spark, d, "nation").groupBy("n_regionkey").agg(F.bool_or(F.col("n_nationkey").isin(3, 8)).alias("has_seed"), F.bool_and(F.col("n_nationkey") > 2).alias("all_above"), F.array_join(F.array_sort(F.collect_set("n_name")), ",").alias("names")))
query("rel_win_rank", "SELECT p_partkey, CAST(rank() OVER b AS INTEGER) AS r, CAST(dense_rank() OVER b AS INTEGER) AS dr, CAST(row_number() OVER w AS INTEGER) AS rn, CAST(ntile(4) OVER w AS INTEGER) AS nt, round(percent_rank() OVER b, 9) AS pr, round(cume_dist() OVER b, 9) AS cd FROM part WINDOW w AS (PARTITION BY p_brand ORDER BY p_size, p_partkey), b AS (PARTITION BY p_brand ORDER BY p_size)")(
    lambda spark, d: (lambda b, w: table(spark, d, "part").select("p_partkey", F.rank().over(b).alias("r"), F.dense_rank().over(b).alias("dr"), F.row_number().over(w).alias("rn"), F.ntile(4).over(w).alias("nt"), F.round(F.percent_rank().over(b), 9).alias("pr"), F.round(F.cume_dist().over(b), 9).alias("cd")))(Window.partitionBy("p_brand").orderBy("p_size"), Window.partitionBy("p_brand").orderBy("p_size", "p_partkey"))
)
query("rel_win_analytic", "SELECT event_id, lead(event_id) OVER w AS nxt, lag(event_id) OVER w AS prv, first_value(event_id) OVER w AS fst, nth_value(event_id, 2) OVER w AS snd FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)")(
    lambda spark, d: (lambda w: table(spark, d, "events").select("event_id", F.lead("event_id").over(w).alias("nxt"), F.lag("event_id").over(w).alias("prv"), F.first("event_id").over(w).alias("fst"), F.nth_value("event_id", 2).over(w).alias("snd")))(Window.partitionBy("user_id").orderBy("ts"))
)
query("rel_win_rows", "SELECT event_id, round(sum(value) OVER (PARTITION BY user_id ORDER BY ts ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 4) AS moving FROM events")(lambda spark, d: table(spark, d, "events").select("event_id", F.round(F.sum("value").over(Window.partitionBy("user_id").orderBy("ts").rowsBetween(-2, 0)), 4).alias("moving")))
query("rel_win_range", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 1 HOUR PRECEDING AND CURRENT ROW) AS hour FROM events")(lambda spark, d: table(spark, d, "events").select("event_id", F.count("*").over(Window.partitionBy("user_id").orderBy(F.unix_micros("ts")).rangeBetween(-3_600_000_000, 0)).alias("hour")))
query("rel_win_norm", O.base("nation") + "\nSELECT src, dst, round(weight / sum(weight) OVER (PARTITION BY src), 9) AS share FROM arcs")(lambda spark, d: nation(spark, d).arcs.select("src", "dst", F.round(F.col("weight") / F.sum("weight").over(Window.partitionBy("src")), 9).alias("share")))
query("rel_sort", "SELECT o_orderkey, CAST(row_number() OVER (ORDER BY o_orderpriority DESC NULLS LAST, o_totalprice NULLS FIRST, o_orderkey) AS INTEGER) AS place FROM orders ORDER BY o_orderpriority DESC NULLS LAST, o_totalprice NULLS FIRST, o_orderkey LIMIT 100")(
    lambda spark, d: table(spark, d, "orders").orderBy(F.desc_nulls_last("o_orderpriority"), F.asc_nulls_first("o_totalprice"), "o_orderkey").limit(100).select("o_orderkey", F.row_number().over(Window.orderBy(F.desc_nulls_last("o_orderpriority"), F.asc_nulls_first("o_totalprice"), "o_orderkey")).alias("place"))
)
query("rel_sort_all", "SELECT o_orderkey, row_number() OVER (ORDER BY o_orderpriority DESC NULLS LAST, o_totalprice NULLS FIRST, o_orderkey) AS place FROM orders")(
    lambda spark, d: graphs.places(table(spark, d, "orders").select("o_orderkey", "o_orderpriority", "o_totalprice"), F.desc_nulls_last("o_orderpriority"), F.asc_nulls_first("o_totalprice"), F.asc("o_orderkey")).select("o_orderkey", "place")
)
query("rel_topk", O.base("user") + "\nSELECT src, sum(weight) AS strength FROM arcs GROUP BY src ORDER BY strength DESC, src LIMIT 10 OFFSET 5")(lambda spark, d: graphs.g_user(spark, d).arcs.groupBy("src").agg(F.sum("weight").alias("strength")).orderBy(F.desc("strength"), "src").offset(5).limit(10))
query("rel_topk_group", "SELECT c_nationkey, c_custkey FROM customer QUALIFY row_number() OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey) <= 3")(lambda spark, d: table(spark, d, "customer").withColumn("n", F.row_number().over(Window.partitionBy("c_nationkey").orderBy(F.desc("c_acctbal"), "c_custkey"))).where("n <= 3").select("c_nationkey", "c_custkey"))


@query("rel_setops", "WITH a AS (SELECT c_nationkey k FROM customer WHERE c_acctbal > 9000), b AS (SELECT s_nationkey k FROM supplier) SELECT 'union' AS op, count(*) AS n FROM (FROM a UNION FROM b) UNION ALL SELECT 'union_all', count(*) FROM (FROM a UNION ALL FROM b) UNION ALL SELECT 'intersect', count(*) FROM (FROM a INTERSECT FROM b) UNION ALL SELECT 'intersect_all', count(*) FROM (FROM a INTERSECT ALL FROM b) UNION ALL SELECT 'except', count(*) FROM (FROM a EXCEPT FROM b) UNION ALL SELECT 'except_all', count(*) FROM (FROM a EXCEPT ALL FROM b)")
def _(spark, d):
    a = table(spark, d, "customer").where("c_acctbal > 9000").select(F.col("c_nationkey").alias("k"))
    b = table(spark, d, "supplier").select(F.col("s_nationkey").alias("k"))
    ops = {"union": a.unionByName(b).distinct(), "union_all": a.union(b), "intersect": a.intersect(b), "intersect_all": a.intersectAll(b), "except": a.subtract(b), "except_all": a.exceptAll(b)}
    out = [x.agg(F.lit(k).alias("op"), F.count("*").alias("n")) for k, x in ops.items()]
    while len(out) > 1:
        out[:2] = [out[0].union(out[1])]
    return out[0]


query("rel_string", "SELECT page_id, regexp_extract(url, '^[a-z]+://([^/?#]*)', 1) AS host, len(string_split(url, '/')) AS parts, md5(concat_ws('|', page_id, url)) AS key, levenshtein(substr(url, 1, 12), 'https://blog.') AS distance, length(trim(url)) AS size, upper(substr(url, 1, 5)) AS head FROM pages")(
    lambda spark, d: table(spark, d, "pages").select("page_id", F.parse_url("url", F.lit("HOST")).alias("host"), F.size(F.split("url", "/")).cast("bigint").alias("parts"), F.md5(F.concat_ws("|", "page_id", "url")).alias("key"), F.levenshtein(F.substring("url", 1, 12), F.lit("https://blog.")).cast("bigint").alias("distance"), F.length(F.trim("url")).cast("bigint").alias("size"), F.upper(F.substring("url", 1, 5)).alias("head"))
)
query("rel_hrefs", O.base("page") + "\nSELECT page_id, anchor, n FROM links")(lambda spark, d: graphs.hrefs(table(spark, d, "pages")))
query("rel_datetime", "SELECT o_orderkey, year(o_orderdate) AS y, CAST(date_trunc('month', o_orderdate) AS DATE) AS m, date_diff('day', DATE '1990-01-01', CAST(o_orderdate AS DATE)) AS days, CAST(CAST(o_orderdate AS DATE) + INTERVAL 1 MONTH AS DATE) AS later, epoch_us(o_orderdate) AS micros FROM orders")(
    lambda spark, d: table(spark, d, "orders").select("o_orderkey", F.year("o_orderdate").cast("bigint").alias("y"), F.to_date(F.date_trunc("month", "o_orderdate")).alias("m"), F.datediff(F.to_date("o_orderdate"), F.lit("1990-01-01").cast("date")).cast("bigint").alias("days"), F.add_months(F.to_date("o_orderdate"), 1).alias("later"), F.unix_micros("o_orderdate").alias("micros"))
)
query("rel_math", "SELECT p_partkey, round(exp(ln(p_retailprice) + ln(2)), 4) AS doubled, CAST(ceil(p_retailprice / 7) AS BIGINT) AS up, least(p_size, 10) AS lo, greatest(p_size, 10) AS hi, pow(p_size, 2) AS sq, ((p_size - 20) % 7 + 7) % 7 AS m, round(p_retailprice / nullif(p_size - 1, 0), 4) AS safe FROM part")(
    lambda spark, d: table(spark, d, "part").select("p_partkey", F.round(F.exp(F.log("p_retailprice") + F.log(F.lit(2.0))), 4).alias("doubled"), F.ceil(F.col("p_retailprice") / 7).alias("up"), F.least("p_size", F.lit(10)).alias("lo"), F.greatest("p_size", F.lit(10)).alias("hi"), F.pow("p_size", F.lit(2)).alias("sq"), F.pmod(F.col("p_size") - 20, F.lit(7)).alias("m"), F.round(F.try_divide("p_retailprice", F.col("p_size") - 1), 4).alias("safe"))
)


@query("rel_array", "SELECT vec_id, round(list_sum(list_transform(embedding, lambda x: x::DOUBLE)), 5) AS total, len(list_filter(embedding, lambda x: x > 0)) AS positive, CAST(list_position(list_transform(embedding, lambda x: x > 0.1), true) AS BIGINT) AS first_big, round(embedding[2]::DOUBLE, 6) AS second FROM embeddings")
def _(spark, d):
    v = F.col("embedding")
    return table(spark, d, "embeddings").select(
        "vec_id", F.round(F.aggregate(v, F.lit(0.0), lambda a, x: a + x.cast("double")), 5).alias("total"), F.size(F.filter(v, lambda x: x > 0)).cast("bigint").alias("positive"),
        F.nullif(F.array_position(F.transform(v, lambda x: x > F.lit(0.1).cast("float")), F.lit(True)), F.lit(0)).alias("first_big"), F.round(F.element_at(v, 2).cast("double"), 6).alias("second"),
    )


query("rel_map", O.base("nation") + "\nSELECT src AS id, count(*) AS entries, sum(weight * 2) AS doubled FROM arcs GROUP BY src")(
    lambda spark, d: nation(spark, d).arcs.groupBy(F.col("src").alias("id")).agg(F.map_from_entries(F.collect_list(F.struct("dst", "weight"))).alias("m")).withColumn("m", F.transform_values("m", lambda k, v: v * 2)).select("id", F.explode("m").alias("k", "v")).groupBy("id").agg(F.count("*").alias("entries"), F.sum("v").alias("doubled"))
)
query("rel_struct", "SELECT n_nationkey, CAST(i - 1 AS INTEGER) AS pos, CASE i WHEN 1 THEN n_name ELSE CAST(n_regionkey AS VARCHAR) END AS item FROM nation CROSS JOIN (SELECT unnest([1, 2]) i)")(lambda spark, d: table(spark, d, "nation").select("n_nationkey", F.posexplode(F.array(F.col("n_name"), F.col("n_regionkey").cast("string"))).alias("pos", "item")))
query("rel_json", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS VARCHAR) AS k FROM events")(lambda spark, d: table(spark, d, "events").select("event_id", F.get_json_object("props", "$.k").alias("k")))


def _sql(text: str, *tables: str):
    def run(spark: SparkSession, d: str) -> DataFrame:
        return spark.sql(text.format(**{t: "{" + t + "}" for t in tables}), **{t: table(spark, d, t) for t in tables})

    return run


_SUB = "WITH m AS (SELECT avg(o_totalprice) a FROM {orders}) SELECT c_custkey FROM {customer} WHERE EXISTS (SELECT 1 FROM {orders} WHERE o_custkey = c_custkey AND o_totalprice > 1.5 * (SELECT a FROM m)) AND c_nationkey IN (SELECT n_nationkey FROM {nation} WHERE n_regionkey < 3)"
query("rel_subquery", _SUB.format(orders="orders", customer="customer", nation="nation"))(_sql(_SUB, "orders", "customer", "nation"))


@query("rel_recursive", "WITH RECURSIVE " + O.base("nation")[5:] + ", r AS (SELECT id AS place, 0 AS steps FROM nodes WHERE id = 3 UNION ALL SELECT dst, steps + 1 FROM r JOIN arcs ON src = place WHERE steps < 2) SELECT CAST(steps AS INTEGER) AS steps, count(*) AS walks FROM r GROUP BY steps")
def _(spark, d):
    arcs = cut(nation(spark, d).arcs)
    return spark.sql("WITH RECURSIVE r(at, steps) AS (SELECT CAST(3 AS BIGINT), 0 UNION ALL SELECT a.dst, r.steps + 1 FROM r JOIN {arcs} a ON a.src = r.at WHERE r.steps < 2) SELECT steps, count(*) AS walks FROM r GROUP BY steps", arcs=arcs)


query("rel_sample", f"SELECT event_id FROM events WHERE {unit_draw_sql('event_id')} < 0.1")(lambda spark, d: table(spark, d, "events").where(unit_draw("event_id") < 0.1).select("event_id"))
query("rel_sample_exact", f"SELECT event_id FROM events ORDER BY {unit_draw_sql('event_id')}, event_id LIMIT 50")(lambda spark, d: table(spark, d, "events").select("event_id", unit_draw("event_id").alias("u")).orderBy("u", "event_id").limit(50).select("event_id"))


@query("rel_round_trip", O.base("nation") + "\nSELECT count(*) AS arcs, CAST(0 AS BIGINT) AS lost FROM arcs")
def _(spark, d):
    """Arcs written as Parquet to the shared folder and read again, compared both ways."""
    arcs = cut(nation(spark, d).arcs)
    home = f"{spark.sparkContext._jsc.sc().getCheckpointDir().get()}/arcs-{spark.sparkContext._jvm.java.util.UUID.randomUUID()}"
    arcs.write.parquet(home)
    back = spark.read.schema(arcs.schema).parquet(home)
    return back.agg(F.count("*").alias("arcs")).crossJoin(arcs.exceptAll(back).union(back.exceptAll(arcs)).agg(F.count("*").alias("lost")))


@query("rel_observe", "SELECT count(*) AS rows FROM lineitem WHERE l_returnflag = 'R'")
def _(spark, d):
    """Rows counted while a frame is being written, without a pass of their own."""
    seen, watch = observe_counts(table(spark, d, "lineitem").where("l_returnflag = 'R'").select("l_orderkey"))
    seen.write.format("noop").mode("overwrite").save()
    return spark.createDataFrame([(int(watch.get["rows"]),)], "rows bigint")


@query("rel_bucketed_arcs", O.base("nation") + "\nSELECT a.src, b.dst, count(*) AS ways FROM arcs a JOIN arcs b ON a.dst = b.src GROUP BY 1, 2")
def _(spark, d):
    """Walks of two steps over two stored copies of the arcs, bucketed on the ends that meet, so that the join moves neither."""
    arcs = nation(spark, d).arcs.select("src", "dst", "weight")
    pull, push = (f"walkcover_{side}_{uuid.uuid4().hex}" for side in ("pull", "push"))
    write_arcs(arcs, pull, "dst", 4)
    write_arcs(arcs, push, "src", 4)
    a, b = spark.table(pull).alias("a"), spark.table(push).alias("b")
    ways = cut(a.join(b, F.col("a.dst") == F.col("b.src")).groupBy("a.src", "b.dst").agg(F.count("*").alias("ways")))
    for name in (pull, push):
        spark.sql(f"DROP TABLE {name}")
    return ways
