"""Aggregation after, before and without a join."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from localfirst.operators.layout import ndv

MONEY = "decimal(18,2)"


def money(name: str | Column) -> Column:
    return (F.col(name) if isinstance(name, str) else name).cast(MONEY)


def revenue() -> Column:
    """price * (1 - discount) in decimal, so sums don't depend on their order."""
    return money("l_extendedprice") * (F.lit(1) - money("l_discount"))


@dataclass(frozen=True)
class Agg:
    """One aggregate that can be split into partials: sum, count, min, max or avg of a decimal or integer expression."""

    fn: str
    expr: Column | None
    alias: str

    def __post_init__(self):
        if self.fn not in ("sum", "count", "min", "max", "avg"):
            raise ValueError(f"{self.fn} can't be computed from partials")


def spec(fn: str, expr: Column | None, alias: str, where: Column | None = None) -> Agg:
    """``where`` keeps other rows out of the aggregate."""
    if where is not None:
        expr = F.when(where, expr if expr is not None else F.lit(1))
    return Agg(fn, expr, alias)


def final(aggs: list[Agg]) -> list[Column]:
    out = []
    for a in aggs:
        x = a.expr if a.expr is not None else F.lit(1)
        if a.fn == "avg":
            out.append((F.sum(x).cast("double") / F.count(x)).alias(a.alias))
        else:
            out.append(getattr(F, a.fn)(x).alias(a.alias))
    return out


def partials(aggs: list[Agg]) -> tuple[list[Column], list[Column]]:
    """Columns that sum a group up before a join, and those that finish the sums behind it."""
    first, last = [], []
    for k, a in enumerate(aggs):
        x, name = a.expr if a.expr is not None else F.lit(1), f"__p{k}"
        first.append((F.sum if a.fn in ("sum", "avg") else getattr(F, a.fn))(x).alias(name))
        if a.fn == "avg":
            first.append(F.count(x).alias(f"{name}c"))
            last.append((F.sum(name).cast("double") / F.sum(f"{name}c")).alias(a.alias))
        else:
            last.append((F.sum if a.fn in ("sum", "count") else getattr(F, a.fn))(name).alias(a.alias))
    return first, last


def local_aggregate(df: DataFrame, keys: list[str], aggs: list[Column], carried: str | None = None) -> DataFrame:
    """Groups lie whole in their bucket: no exchange. ``carried`` is the bucket key, when the group key is finer and determines it."""
    if carried and carried not in keys:
        return df.groupBy(*keys, carried).agg(*aggs).drop(carried)
    return df.groupBy(*keys).agg(*aggs)


def post_join_aggregate(joined: DataFrame, keys: list[str], aggs: list[Column], enabled: bool = True, n: int | None = None) -> DataFrame:
    """Partial sums at the end of the join's stage, finished behind the exchange. Off: raw rows cross the exchange."""
    if not enabled:
        parts = n or int(joined.sparkSession.conf.get("spark.sql.shuffle.partitions"))
        joined = joined.repartition(parts, *keys)
    return joined.groupBy(*keys).agg(*aggs)


def eager_pays(fact: DataFrame, join_key: str, group: list[str], rows: int | None = None, sketches: dict[str, int] | None = None) -> bool:
    """Whether V(group) * V(join key) is below the number of rows."""
    known = dict(sketches or {})
    if missing := [c for c in (join_key, *group) if c not in known]:
        known |= ndv(fact, *missing)
    product = known[join_key]
    for g in group:
        product *= known[g]
    return product < (fact.count() if rows is None else rows)


def pre_join_aggregate(fact: DataFrame, other: DataFrame, on: tuple[str, str], fact_group: list[str], other_group: list[str], aggs: list[Agg], decide: str = "auto", broadcast: bool = False, rows: int | None = None, sketches: dict[str, int] | None = None) -> DataFrame:
    """Group and sum the fact by (join key, its group columns), then join, then finish.

    ``decide``: auto (the distinct-count rule, on ``rows`` and ``sketches`` if the catalog has them), eager or late. The other side's key needn't be unique: a partial row
    that matches m rows of it counts m times, as its raw rows would. Groups without a match fall out in the join."""
    fk, pk = on
    eager = decide == "eager" or decide == "auto" and eager_pays(fact, fk, fact_group, rows, sketches)
    side_cols = other.select(F.col(pk).alias("__pk"), *other_group)
    side = F.broadcast(side_cols) if broadcast else side_cols.hint("shuffle_hash")
    keys = [*fact_group, *other_group]
    if not eager:
        return fact.join(side, F.col(fk) == F.col("__pk")).groupBy(*keys).agg(*final(aggs))
    partial, finish = partials(aggs)
    return fact.groupBy(fk, *fact_group).agg(*partial).join(side, F.col(fk) == F.col("__pk")).groupBy(*keys).agg(*finish)


def count_distinct(df: DataFrame, keys: list[str], column: str, alias: str) -> DataFrame:
    """Two phases: distinct (key, value) pairs, then a count; no group is held as a set."""
    return df.select(*keys, column).where(F.col(column).isNotNull()).distinct().groupBy(*keys).agg(F.count("*").alias(alias))
