"""Local, directed, repartitioned, broadcast and split joins, and the semijoin ladder."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from localfirst.catalog import LayoutEntry
from localfirst.operators import side
from localfirst.operators.layout import write_bucketed
from localfirst.operators.sizes import BROADCAST_BYTES, TASK_ROWS, fits


def _on(l: DataFrame, r: DataFrame, on: list[tuple[str, str]]) -> Column:
    cond = None
    for a, b in on:
        c = l[a] == r[b]
        cond = c if cond is None else cond & c
    return cond


def hinted(df: DataFrame, hint: str) -> DataFrame:
    """A user's hint decides, not the cost model."""
    return df.hint(hint)


def local_join(l: DataFrame, r: DataFrame, on: list[tuple[str, str]], carry: tuple[str, str] | None = None, how: str = "inner", algo: str = "hash") -> DataFrame:
    """Both sides lie in buckets of one key, so nothing moves.

    ``carry`` adds the equality of the carried keys, (left, right), when the join itself is on a finer key: without it the
    planner can't see that matching rows share a bucket. ``algo``: hash builds a table per bucket, merge streams."""
    pairs = [*on, carry] if carry and carry not in on else on
    return l.join(r.hint("shuffle_hash" if algo == "hash" else "merge"), _on(l, r, pairs), how)


def sorted_merge_join(l: DataFrame, r: DataFrame, on: list[tuple[str, str]], how: str = "inner") -> DataFrame:
    """Inputs already sorted by the keys (one file per bucket): a merge without a sort."""
    return l.join(r.hint("merge"), _on(l, r, on), how)


def repartition_join(l: DataFrame, r: DataFrame, on: list[tuple[str, str]], how: str = "inner", n: int | None = None) -> DataFrame:
    """Both sides are dealt out by the key."""
    if n:
        l, r = l.repartition(n, *[l[a] for a, _ in on]), r.repartition(n, *[r[b] for _, b in on])
    return l.join(r.hint("merge"), _on(l, r, on), how)


def directed_join(anchor: DataFrame, moving: DataFrame, on: list[tuple[str, str]], how: str = "inner") -> DataFrame:
    """Only ``moving`` is dealt out, by the bucket function of ``anchor``."""
    return anchor.join(moving.hint("shuffle_hash"), _on(anchor, moving, on), how)


def materialize_directed(anchor: LayoutEntry, moving: DataFrame, key: str, where: Column | None, table: str) -> LayoutEntry:
    """Select, deal out by the anchor's function and write straight into its layout; later joins with it are local."""
    rows = moving.where(where) if where is not None else moving
    return write_bucketed(rows, key, anchor.buckets, (key,), table, anchor.layout)


def local_broadcast_join(large: DataFrame, small: DataFrame, on: list[tuple[str, str]], how: str = "inner", most_bytes: int = BROADCAST_BYTES) -> DataFrame:
    """The small side goes to every executor once, shared by its tasks, and is probed inside the scan's stage.

    Beyond ``most_bytes`` both sides are dealt out instead."""
    if not fits(small, most_bytes):
        return repartition_join(large, small, on, how)
    return large.join(F.broadcast(small), _on(large, small, on), how)


def map_side_join(large: DataFrame, small: DataFrame, on: tuple[str, str], columns: list[str], most_rows: int = TASK_ROWS, semi: bool = False) -> DataFrame:
    """The comparison plan: a hash table in task code, probed by batches of the large table outside the engine.

    Refuses a small side of more than ``most_rows``. Inner join that adds ``columns``; with ``semi`` only a filter."""
    rows = small.select(on[1], *columns).limit(most_rows + 1).collect()
    if len(rows) > most_rows:
        raise side.TooManyKeys(f"more than {most_rows} rows for a task-side hash table")
    held: dict = {}
    for r in rows:
        held.setdefault(r[0], []).append(tuple(r)[1:])
    shared = large.sparkSession.sparkContext.broadcast(held)
    added = [] if semi else [small.schema[c] for c in columns]
    kinds = StructType([*large.schema.fields, *added])
    at = large.columns.index(on[0])

    def probe(batches):
        table = shared.value
        for b in batches:
            take, values = [], [[] for _ in added]
            for i, k in enumerate(b.column(at).to_pylist()):
                found = table.get(k, ()) if k is not None else ()
                for row in found[:1] if semi else found:
                    take.append(i)
                    for v, x in zip(values, row, strict=False):
                        v.append(x)
            part = b.take(pa.array(take, pa.int64()))
            extra = [pa.array(v, _arrow(f)) for v, f in zip(values, added, strict=True)]
            yield pa.RecordBatch.from_arrays([*part.columns, *extra], [*b.schema.names, *[f.name for f in added]])

    return large.mapInArrow(probe, kinds)


def _arrow(f):
    from pyspark.sql.pandas.types import to_arrow_type

    return to_arrow_type(f.dataType)


def cogroup_join(l: DataFrame, r: DataFrame, l_key: str, r_key: str, fn: Callable, schema: str) -> DataFrame:
    """The tagged two-input form: ``fn(left group, right group)`` once per key. For keys of bounded groups."""
    return l.groupBy(l_key).cogroup(r.groupBy(r_key)).applyInPandas(fn, schema)


def join_then_aggregate(l: DataFrame, r: DataFrame, on: list[tuple[str, str]], group: list[str], aggs: list[Column], having: Column | None = None) -> DataFrame:
    """Join, aggregate and filter on one composite key behind one exchange per input.

    Both sides are dealt out by the grouping key, so the aggregation finds its groups in place."""
    out = l.join(r.hint("shuffle_hash"), _on(l, r, on)).groupBy(*group).agg(*aggs)
    return out.where(having) if having is not None else out


# ---- semijoins


def key_set(dim: DataFrame, key: str, where: Column | str | None = None) -> DataFrame:
    """Select, project the join key, make it distinct."""
    return (dim.where(where) if where is not None else dim).select(key).where(F.col(key).isNotNull()).distinct()


def split_semijoin(fact: DataFrame, fk: str, dim: DataFrame, pk: str, where: Column | str | None = None, mode: str = "in_list", max_keys: int = side.MAX_KEYS, most_bytes: int = BROADCAST_BYTES) -> DataFrame:
    """Rows of ``fact`` whose ``fk`` is a selected key of ``dim``. Duplicate keys never multiply, null keys never match.

    in_list: keys become a pushed-down predicate; with more than ``max_keys`` it falls to local. local: broadcast of
    the distinct keys, beyond its bound dealt out. task: hash probe in task code. reduce: both sides dealt out."""
    keys = key_set(dim, pk, where)
    if mode == "in_list":
        try:
            return fact.where(F.col(fk).isin(side.lookup_keys(keys, pk, limit=max_keys)))
        except side.TooManyKeys:
            mode = "local"
    if mode == "task":
        return map_side_join(fact, keys, (fk, pk), [], semi=True)
    if mode == "local" and fits(keys, most_bytes):
        return fact.join(F.broadcast(keys), fact[fk] == keys[pk], "left_semi")
    return fact.join(keys.hint("merge"), fact[fk] == keys[pk], "left_semi")


def split_antijoin(fact: DataFrame, fk: str, dim: DataFrame, pk: str, where: Column | str | None = None, most_bytes: int = BROADCAST_BYTES) -> DataFrame:
    """NOT EXISTS: rows of ``fact`` without a selected key; a null ``fk`` stays."""
    keys = key_set(dim, pk, where)
    return fact.join(F.broadcast(keys) if fits(keys, most_bytes) else keys.hint("merge"), fact[fk] == keys[pk], "left_anti")


# ---- the decision


@dataclass(frozen=True)
class Sides:
    """What the ladder needs to know of a join of R (large) with S, after selections."""

    co_partitioned: bool = False
    only_restricts: bool = False  # no column of S but its key is used
    s_dictionary: bool = False
    s_keys: int | None = None
    s_bytes: float = float("inf")
    r_bytes: float = float("inf")
    bucketed_on_key: bool = False
    eager_groups: float | None = None  # V(group) * V(join key)
    r_rows: float | None = None


def choose_join(s: Sides, executors: int, max_keys: int = side.MAX_KEYS, most_bytes: int = BROADCAST_BYTES) -> str:
    """local, side_lookup, in_list, broadcast, directed, pre_aggregate or repartition."""
    if s.co_partitioned:
        return "local"
    few = s.s_keys is not None and s.s_keys <= max_keys
    if s.only_restricts and few:
        return "side_lookup" if s.s_dictionary else "in_list"
    if s.s_bytes <= most_bytes and s.s_bytes * executors <= s.r_bytes + s.s_bytes:
        return "broadcast"
    if s.bucketed_on_key:
        return "directed"
    if s.eager_groups is not None and s.r_rows is not None and s.eager_groups < s.r_rows:
        return "pre_aggregate"
    return "repartition"
