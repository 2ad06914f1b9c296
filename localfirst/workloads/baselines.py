"""The systems compared, as policies over the same queries."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from localfirst.session import FULL, Policy
from localfirst.workloads import tpch

#: plain files, full scans, joins that shuffle everything, one statement per join
FLAT_SHUFFLE = Policy(layout="flat", semijoin="reduce", split_join="reduce", pre_agg=False, top_n=False, step_writes=True)
#: a parallel row database: primary-key hashing, dated tables cut by month, customers and suppliers ordered by nation,
#: row backend, its own broadcast of small tables
PK_LAYOUT = Policy(layout="pk", semijoin="local", split_join="local", pre_agg=False, backend="row", months=True)
#: the engine's first version: local joins on primary-key buckets, none of the newer techniques
LOCAL_ONLY = Policy(layout="pk", semijoin="reduce", split_join="reduce", post_agg=False, pre_agg=False, top_n=False)
ROW_BACKEND = FULL.but(backend="row")
COLUMN_BACKEND = FULL
#: today's Spark left alone on plain files
CATALYST = Policy(layout="flat", catalyst=True)

ALL = {"flat_shuffle": FLAT_SHUFFLE, "pk_layout": PK_LAYOUT, "local_only": LOCAL_ONLY, "row_backend": ROW_BACKEND, "column_backend": COLUMN_BACKEND, "catalyst_default": CATALYST}


def run(baseline: str, query: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    return tpch.run(query, spark, sf_dir, ALL[baseline])
