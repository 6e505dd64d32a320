"""Fixed schemas of the given tables and of the graph frames."""

from __future__ import annotations

from pyspark.sql import types as T


_KINDS = {"int": T.IntegerType(), "bigint": T.LongType(), "double": T.DoubleType(), "string": T.StringType(), "timestamp": T.TimestampType(), "array<float>": T.ArrayType(T.FloatType())}


def _of(columns: str) -> T.StructType:
    """A schema from "name kind" pairs; unlike Spark's own parser it needs no session."""
    return T.StructType([T.StructField(n, _KINDS[k]) for n, k in (c.split() for c in columns.split(","))])


TABLES = {
    "region": _of("r_regionkey int, r_name string"),
    "nation": _of("n_nationkey int, n_name string, n_regionkey int"),
    "customer": _of("c_custkey bigint, c_name string, c_nationkey int, c_acctbal double, c_mktsegment string"),
    "supplier": _of("s_suppkey bigint, s_name string, s_nationkey int, s_acctbal double"),
    "part": _of("p_partkey bigint, p_name string, p_brand string, p_type string, p_size int, p_retailprice double"),
    "orders": _of("o_orderkey bigint, o_custkey bigint, o_orderstatus string, o_totalprice double, o_orderdate timestamp, o_orderpriority string"),
    "lineitem": _of("l_orderkey bigint, l_partkey bigint, l_suppkey bigint, l_linenumber int, l_quantity double, l_extendedprice double, l_discount double, l_tax double, l_returnflag string, l_linestatus string, l_shipdate timestamp"),
    "events": _of("event_id bigint, ts timestamp, user_id bigint, event_type string, value double, props string"),
    "documents": _of("doc_id bigint, text string, lang string, source string, n_chars bigint"),
    "labels": _of("doc_id bigint, quality int, toxic int"),
    "benchmark": _of("item_id bigint, text string"),
    "embeddings": _of("vec_id bigint, embedding array<float>, label int"),
    "pages": _of("page_id bigint, url string, html string"),
    "conversations": _of("conv_id bigint, turn bigint, role string, text string"),
}

NODES = _of("id bigint, kind string, key string")
ARCS = _of("src bigint, dst bigint, weight double")
TRANS = _of("src bigint, dst bigint, p double, step int")
SEEDS = _of("rank int, id bigint, margin double, gain double, evaluations bigint")
WALKS = _of("start bigint, walk int, step int, node bigint")
