"""Working folder, technique switches and the sessions that carry them."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid
from dataclasses import dataclass, replace

from pyspark.sql import SparkSession

_FOLDERS: dict[str, str] = {}
_SESSIONS: dict[tuple, SparkSession] = {}
_PATHS: dict[str, list[str]] = {}


def shared_folder(spark: SparkSession) -> str:
    """``spark.checkpoint.dir``, which driver and executors share; a temporary folder only where it is unset, and never on a
    cluster, whose machines don't share it."""
    named = spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if named:
        return named.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("spark.checkpoint.dir has to name a folder that driver and executors share")
    app = spark.sparkContext.applicationId
    if app not in _FOLDERS:
        _FOLDERS[app] = tempfile.mkdtemp(prefix="localfirst-")
        atexit.register(shutil.rmtree, _FOLDERS[app], ignore_errors=True)
    return "file://" + _FOLDERS[app]


def fresh_path(spark: SparkSession, tag: str) -> str:
    path = f"{shared_folder(spark)}/localfirst/{tag}-{uuid.uuid4().hex}"
    _PATHS.setdefault(spark.sparkContext.applicationId, []).append(path)
    return path


def clear_workspace(spark: SparkSession) -> int:
    """Delete the working files of this application, once no result that reads them is needed. Returns their number."""
    paths = _PATHS.pop(spark.sparkContext.applicationId, [])
    for p in paths:
        at = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(p)
        at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(at, True)
    return len(paths)


@dataclass(frozen=True)
class Policy:
    """The technique switches of one run.

    ``layout``: ref, pk or flat. ``semijoin``: how a small restricting table restricts a large one: in_list (key list
    pushed into the scan), local (broadcast in the engine), task (hash probe in task code), reduce (both sides
    shuffled). ``split_join``: the same choice, without in_list, for joins that need more than a key list. ``backend``:
    column or row. ``catalyst``: leave every choice to Spark's own optimizer. ``step_writes``: write each join's result and read
    it back, as a series of separate statements does. ``months``: dated tables are also cut into months, and date ranges
    skip the others. ``sort_agg``: aggregate by sorting where the input is sorted already.
    """

    layout: str = "ref"
    semijoin: str = "in_list"
    split_join: str = "local"
    post_agg: bool = True
    pre_agg: bool = True
    top_n: bool = True
    backend: str = "column"
    catalyst: bool = False
    adaptive: bool = True
    step_writes: bool = False
    months: bool = False
    sort_agg: bool = False

    def __post_init__(self):
        if self.layout not in ("ref", "pk", "flat") or self.semijoin not in ("in_list", "local", "task", "reduce") or self.split_join not in ("local", "task", "reduce") or self.backend not in ("column", "row"):
            raise ValueError(f"no such policy: {self}")

    def but(self, **changes) -> Policy:
        return replace(self, **changes)


FULL = Policy()


def policy_session(spark: SparkSession, policy: Policy, buckets: int) -> SparkSession:
    """A session of its own per policy: its settings never reach the caller's session, catalog and cache are shared."""
    key = (spark.sparkContext.applicationId, policy, buckets)
    if key in _SESSIONS:
        return _SESSIONS[key]
    own = spark.newSession()
    conf = {
        "spark.sql.session.timeZone": "UTC",
        "spark.sql.adaptive.enabled": str(policy.adaptive).lower(),
        "spark.sql.shuffle.partitions": str(buckets),
        "spark.sql.requireAllClusterKeysForCoPartition": "false",
        "spark.sql.legacy.bucketedTableScan.outputOrdering": "true",
    }
    if not policy.catalyst:
        # joins are chosen by the engine: nothing is broadcast by a guess at its size
        conf |= {"spark.sql.autoBroadcastJoinThreshold": "-1", "spark.sql.adaptive.autoBroadcastJoinThreshold": "-1", "spark.sql.optimizer.runtime.bloomFilter.enabled": "false", "spark.sql.optimizer.dynamicPartitionPruning.enabled": "false"}
    if policy.sort_agg:
        conf["spark.sql.execution.replaceHashWithSortAgg"] = "true"
    if policy.backend == "row":
        conf |= {"spark.sql.parquet.enableVectorizedReader": "false", "spark.sql.codegen.wholeStage": "false"}
    for k, v in conf.items():
        own.conf.set(k, v)
    _SESSIONS[key] = own
    return own


def refresh_everywhere(spark: SparkSession, relation: str) -> None:
    """Sessions cache the files of a table: after an append all of them list it anew."""
    app = spark.sparkContext.applicationId
    for s in [spark, *[s for k, s in _SESSIONS.items() if k[0] == app]]:
        s.catalog.refreshTable(relation)
