"""Costs read off executed plans: exchanges, bytes and rows through them, columns read, join locality, spill, time.

All walk the executed plan, through adaptive stages, of a DataFrame whose noop write has run."""

from __future__ import annotations

import re
import time
from dataclasses import dataclass, field

from pyspark.sql import DataFrame


@dataclass
class Node:
    name: str
    text: str
    metrics: dict[str, int]
    children: list[Node] = field(default_factory=list)

    def walk(self):
        yield self
        for c in self.children:
            yield from c.walk()


_INNER = ("AdaptiveSparkPlan", "ShuffleQueryStage", "BroadcastQueryStage", "TableCacheQueryStage", "ResultQueryStage", "AQEShuffleRead", "ReusedExchange")


def _seq(s) -> list:
    return [s.apply(i) for i in range(s.size())]


def _node(plan) -> Node:
    name = plan.nodeName().strip()
    if name.startswith("AdaptiveSparkPlan"):
        return _node(plan.executedPlan())
    if name.startswith(("ShuffleQueryStage", "BroadcastQueryStage", "ResultQueryStage", "TableCacheQueryStage")):
        return _node(plan.plan())
    if name.startswith("ReusedExchange"):
        return Node("ReusedExchange", plan.simpleString(1000), {})
    kept, it = {}, plan.metrics().iterator()
    while it.hasNext():
        pair = it.next()
        kept[pair._1()] = pair._2().value()
    if name.startswith(("Scan", "FileScan", "BatchScan")):
        kept["columnsRead"] = plan.output().size()
    return Node(re.sub(r" \(\d+\)$", "", name), plan.simpleString(2000), kept, [_node(c) for c in _seq(plan.children())])


def executed(df: DataFrame) -> Node:
    """Run ``df`` once and return its final plan with metrics. The same query execution that ran is the one read."""
    qe = df._jdf.queryExecution()
    qe.toRdd().count()
    return _node(qe.executedPlan())


def planned(df: DataFrame) -> Node:
    return _node(df._jdf.queryExecution().executedPlan())


def exchange_count(node: Node) -> dict[str, int]:
    """Jobs of a plan: exchanges by kind."""
    out = {"hash": 0, "range": 0, "single": 0, "round_robin": 0, "broadcast": 0, "reused": 0}
    for x in node.walk():
        if x.name == "Exchange":
            kind = "hash" if "hashpartitioning" in x.text else "range" if "rangepartitioning" in x.text else "single" if "SinglePartition" in x.text else "round_robin"
            out[kind] += 1
        elif x.name == "BroadcastExchange":
            out["broadcast"] += 1
        elif x.name == "ReusedExchange":
            out["reused"] += 1
    return out


def exchange_bytes(node: Node) -> dict[str, int]:
    """Bytes and records written into exchanges, the last (topmost) one alone, and broadcast bytes."""
    found = [x for x in node.walk() if x.name == "Exchange"]
    written = [x.metrics.get("shuffleBytesWritten", 0) for x in found]
    records = [x.metrics.get("shuffleRecordsWritten", 0) for x in found]
    data = [x.metrics.get("dataSize", 0) for x in found]
    cast = sum(x.metrics.get("dataSize", 0) for x in node.walk() if x.name == "BroadcastExchange")
    return {"bytes": sum(written), "records": sum(records), "data": sum(data), "last_bytes": written[0] if written else 0, "last_records": records[0] if records else 0, "broadcast": cast}


def local_rows(node: Node) -> int:
    """Rows that leave the narrow fragments: the sum over the lowest exchanges' inputs (or the result, without any)."""
    lowest = [x for x in node.walk() if x.name == "Exchange" and not any(y.name == "Exchange" for c in x.children for y in c.walk())]
    if lowest:
        return sum(x.metrics.get("shuffleRecordsWritten", 0) for x in lowest)
    return next((x.metrics["numOutputRows"] for x in node.walk() if "numOutputRows" in x.metrics), 0)


def columns_read(node: Node) -> int:
    """Columns that all scans produce."""
    return sum(x.metrics.get("columnsRead", 0) for x in node.walk())


def join_locality(node: Node) -> dict[str, int]:
    """Joins with no exchange right below either input are local; broadcast joins are counted apart."""
    out = {"local": 0, "broadcast": 0, "moved": 0}

    def exchanged(x: Node) -> bool:
        while x.name in ("Sort", "Filter", "Project", "InputAdapter", "AQEShuffleRead", "ColumnarToRow") or x.name.startswith("WholeStageCodegen"):
            if not x.children:
                return False
            x = x.children[0]
        return x.name in ("Exchange", "ReusedExchange")

    for x in node.walk():
        if x.name in ("BroadcastHashJoin", "BroadcastNestedLoopJoin"):
            out["broadcast"] += 1
        elif x.name in ("SortMergeJoin", "ShuffledHashJoin"):
            out["moved" if any(exchanged(c) for c in x.children) else "local"] += 1
    return out


def spill_and_sort(node: Node) -> dict[str, int]:
    return {"spill": sum(x.metrics.get("spillSize", 0) for x in node.walk()), "sort_ms": sum(x.metrics.get("sortTime", 0) for x in node.walk()), "sorts": sum(x.name == "Sort" for x in node.walk())}


def reduction(node: Node) -> tuple[int, int]:
    """(bytes scanned, bytes broadcast): how small a selected side became."""
    return sum(x.metrics.get("filesSize", 0) for x in node.walk()), exchange_bytes(node)["broadcast"]


def timed(df: DataFrame) -> float:
    began = time.perf_counter()
    df.write.format("noop").mode("overwrite").save()
    return time.perf_counter() - began


def mean_ratio(a: dict[str, float], b: dict[str, float]) -> float:
    """Mean over common queries of a's time by b's."""
    both = [k for k in a if k in b and a[k] is not None and b[k] is not None]
    return sum(a[k] / b[k] for k in both) / len(both)


def load_report(entries) -> list[tuple[str, str, float]]:
    return [(e.layout, e.table, e.seconds) for e in entries]
