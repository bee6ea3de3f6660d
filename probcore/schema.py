"""Schemas of base tables and of the frames that operators exchange."""

from __future__ import annotations

from pyspark.sql import types as T

_KINDS = {"long": T.LongType(), "int": T.IntegerType(), "double": T.DoubleType(), "string": T.StringType(), "ntz": T.TimestampNTZType(), "floats": T.ArrayType(T.FloatType())}


def _fields(text: str) -> T.StructType:
    return T.StructType([T.StructField(n, _KINDS[k], True) for n, k in (x.split(":") for x in text.split())])


TABLES = {
    "region": _fields("r_regionkey:int r_name:string"),
    "nation": _fields("n_nationkey:int n_name:string n_regionkey:int"),
    "customer": _fields("c_custkey:long c_name:string c_nationkey:int c_acctbal:double c_mktsegment:string"),
    "supplier": _fields("s_suppkey:long s_name:string s_nationkey:int s_acctbal:double"),
    "part": _fields("p_partkey:long p_name:string p_brand:string p_type:string p_size:int p_retailprice:double"),
    "orders": _fields("o_orderkey:long o_custkey:long o_orderstatus:string o_totalprice:double o_orderdate:ntz o_orderpriority:string"),
    "lineitem": _fields("l_orderkey:long l_partkey:long l_suppkey:long l_linenumber:int l_quantity:double l_extendedprice:double l_discount:double l_tax:double l_returnflag:string l_linestatus:string l_shipdate:ntz"),
    "events": _fields("event_id:long ts:ntz user_id:long event_type:string value:double props:string"),
    "documents": _fields("doc_id:long text:string lang:string source:string n_chars:long"),
    "labels": _fields("doc_id:long quality:int toxic:int"),
    "embeddings": _fields("vec_id:long embedding:floats label:int"),
    "pages": _fields("page_id:long url:string html:string"),
    "benchmark": _fields("item_id:long text:string"),
    "conversations": _fields("conv_id:long turn:long role:string text:string"),
}

EDGE = "src bigint, dst bigint, p double"
ETA = "k int, vertex bigint, eta double, peel_rank bigint"
NEIGHBOURS = "array<struct<v:bigint,p:double>>"
EDGE_SCHEMA = _fields("src:long dst:long p:double")
RUN_LOG = "workload string, graph string, sf string, method string, repeat int, status string, seconds double, counters map<string,double>"
