"""Declared schemas, keys, foreign keys and functional dependencies of the warehouse tables."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

DDL = {
    "region": "r_regionkey INT, r_name STRING",
    "nation": "n_nationkey INT, n_name STRING, n_regionkey INT",
    "customer": "c_custkey BIGINT, c_name STRING, c_nationkey INT, c_acctbal DOUBLE, c_mktsegment STRING",
    "supplier": "s_suppkey BIGINT, s_name STRING, s_nationkey INT, s_acctbal DOUBLE",
    "part": "p_partkey BIGINT, p_name STRING, p_brand STRING, p_type STRING, p_size INT, p_retailprice DOUBLE",
    "orders": "o_orderkey BIGINT, o_custkey BIGINT, o_orderstatus STRING, o_totalprice DOUBLE, o_orderdate TIMESTAMP_NTZ, o_orderpriority STRING",
    "lineitem": "l_orderkey BIGINT, l_partkey BIGINT, l_suppkey BIGINT, l_linenumber INT, l_quantity DOUBLE, l_extendedprice DOUBLE, l_discount DOUBLE, l_tax DOUBLE, l_returnflag STRING, l_linestatus STRING, l_shipdate TIMESTAMP_NTZ",
    "events": "event_id BIGINT, ts TIMESTAMP_NTZ, user_id BIGINT, event_type STRING, value DOUBLE, props STRING",
    "partsupp": "ps_partkey BIGINT, ps_suppkey BIGINT, ps_availqty BIGINT, ps_supplycost DOUBLE",
}
KEYS = {"region": ("r_regionkey",), "nation": ("n_nationkey",), "customer": ("c_custkey",), "supplier": ("s_suppkey",), "part": ("p_partkey",), "orders": ("o_orderkey",), "partsupp": ("ps_partkey", "ps_suppkey")}


@dataclass(frozen=True)
class Edge:
    child: str
    column: str
    parent: str
    key: str


EDGES = (
    Edge("nation", "n_regionkey", "region", "r_regionkey"),
    Edge("customer", "c_nationkey", "nation", "n_nationkey"),
    Edge("supplier", "s_nationkey", "nation", "n_nationkey"),
    Edge("orders", "o_custkey", "customer", "c_custkey"),
    Edge("lineitem", "l_orderkey", "orders", "o_orderkey"),
    Edge("lineitem", "l_partkey", "part", "p_partkey"),
    Edge("lineitem", "l_suppkey", "supplier", "s_suppkey"),
    Edge("partsupp", "ps_partkey", "part", "p_partkey"),
    Edge("partsupp", "ps_suppkey", "supplier", "s_suppkey"),
)


def schema(table: str) -> StructType:
    return StructType.fromDDL(DDL[table])


def check_schema(df: DataFrame, table: str) -> DataFrame:
    """Refuse a table whose columns differ from the declaration in name or type (extra columns are let pass)."""
    found, wanted = dict(df.dtypes), dict((f.name, f.dataType.simpleString()) for f in schema(table).fields)
    wrong = {c: (t, found.get(c)) for c, t in wanted.items() if found.get(c) != t}
    if wrong:
        raise ValueError(f"{table}: declared and found types differ: {wrong}")
    return df


def derive_partsupp(lineitem: DataFrame) -> DataFrame:
    """The missing part-supplier table, from the lines."""
    return lineitem.groupBy(F.col("l_partkey").alias("ps_partkey"), F.col("l_suppkey").alias("ps_suppkey")).agg(F.sum(F.col("l_quantity").cast("decimal(18,2)")).cast("bigint").alias("ps_availqty"), F.min("l_extendedprice").alias("ps_supplycost"))
