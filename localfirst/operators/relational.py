"""The surrounding relational operators: predicates, joins beyond equality, windows, grouping sets, set operations."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from localfirst.operators.joins import fits

# ---- predicates


def where(df: DataFrame, cond: Column | str) -> DataFrame:
    return df.where(cond)


def like(column: Column, pattern: str, negate: bool = False) -> Column:
    """A trailing-% prefix becomes startswith, which reaches the scan."""
    plain = pattern.rstrip("%")
    out = column.startswith(plain) if pattern == plain + "%" and not set("%_\\") & set(plain) else column.like(pattern)
    return ~out if negate else out


def any_of(*conds: Column) -> Column:
    return reduce(lambda a, b: a | b, conds)


def exists(l: DataFrame, r: DataFrame, on: Column, negate: bool = False) -> DataFrame:
    return l.join(r, on, "left_anti" if negate else "left_semi")


def in_subquery(l: DataFrame, column: str, sub: DataFrame, negate: bool = False) -> DataFrame:
    """IN, and NOT IN with its null rules: a null in the list leaves nothing, a null operand only passes an empty list."""
    (key,) = sub.columns
    keys = sub.select(F.col(key).alias("__k"))
    if not negate:
        return l.join(keys, F.col(column) == F.col("__k"), "left_semi")
    facts = keys.agg(F.count("*").alias("__n"), F.sum(F.when(F.col("__k").isNull(), 1).otherwise(0)).alias("__nulls"))  # one row
    rest = l.join(keys.where("__k is not null"), F.col(column) == F.col("__k"), "left_anti").join(F.broadcast(facts))
    return rest.where((F.col("__n") == 0) | (F.col("__nulls") == 0) & F.col(column).isNotNull()).drop("__n", "__nulls")


# ---- joins


def join(l: DataFrame, r: DataFrame, on: list[tuple[str, str]], how: str = "inner", null_safe: bool = False) -> DataFrame:
    """Any join type on any number of keys; ``null_safe`` lets nulls match each other."""
    conds = [l[a].eqNullSafe(r[b]) if null_safe else l[a] == r[b] for a, b in on]
    return l.join(r, reduce(lambda a, b: a & b, conds), how) if on else l.crossJoin(r)


def theta_join(l: DataFrame, r: DataFrame, equi: list[tuple[str, str]], residual: Column, how: str = "inner") -> DataFrame:
    """Equality finds the pairs, the residual filters them in the join."""
    return l.join(r, reduce(lambda a, b: a & b, [l[a] == r[b] for a, b in equi]) & residual, how)


def nested_loop_join(l: DataFrame, r: DataFrame, cond: Column, max_pairs: int = 10_000_000) -> DataFrame:
    """No equality to go by: refused beyond ``max_pairs``, since the work is the product of the sides."""
    pairs = l.count() * r.count()
    if pairs > max_pairs:
        raise ValueError(f"{pairs} pairs to compare; the bound is {max_pairs}")
    return l.join(F.broadcast(r) if fits(r) else r, cond)


def range_join(l: DataFrame, r: DataFrame, point: str, lo: str, hi: str, width: float) -> DataFrame:
    """Points in half-open intervals [lo, hi): bins of ``width`` make it an equality join, with the exact test as residual."""
    left = l.withColumn("__bin", F.floor(F.col(point).cast("double") / width))
    last = F.ceil(F.col(hi).cast("double") / width) - 1
    right = r.where(F.col(lo) < F.col(hi)).withColumn("__b", F.explode(F.sequence(F.floor(F.col(lo).cast("double") / width), F.greatest(last, F.floor(F.col(lo).cast("double") / width)))))
    return left.join(right, (F.col("__bin") == F.col("__b")) & (F.col(point) >= F.col(lo)) & (F.col(point) < F.col(hi))).drop("__bin", "__b")


def overlap_join(l: DataFrame, r: DataFrame, l_span: tuple[str, str], r_span: tuple[str, str], width: float) -> DataFrame:
    """Pairs of overlapping half-open intervals, each once: only the bin where the later of the two begins reports it."""
    def bins(df, span, name):
        lo, hi = (F.col(c).cast("double") for c in span)
        first = F.floor(lo / width)
        return df.where(F.col(span[0]) < F.col(span[1])).withColumn(name, F.explode(F.sequence(first, F.greatest(F.ceil(hi / width) - 1, first))))

    left, right = bins(l, l_span, "__a"), bins(r, r_span, "__b")
    begin = F.floor(F.greatest(F.col(l_span[0]), F.col(r_span[0])).cast("double") / width)
    touch = (F.col(l_span[0]) < F.col(r_span[1])) & (F.col(r_span[0]) < F.col(l_span[1]))
    return left.join(right, (F.col("__a") == F.col("__b")) & touch & (F.col("__a") == begin)).drop("__a", "__b")


def asof_join(l: DataFrame, r: DataFrame, l_time: str, r_time: str, by: list[tuple[str, str]], take: list[str], tolerance: str | None = None) -> DataFrame:
    """For each left row the latest right row at or before its time, per key: one union and one sorted window, no pairs.

    ``tolerance`` (an SQL interval) drops matches that are older. Ties in time take the greatest of the taken values."""
    pack = F.struct(F.col(r_time).alias("__t"), *[F.col(c).alias(c) for c in take])
    keys = [f"__k{i}" for i in range(len(by))]
    left = l.select(F.struct(*l.columns).alias("__row"), F.col(l_time).alias("__at"), F.lit(1).alias("__kind"), F.lit(None).cast(r.select(pack.alias("p")).schema["p"].dataType).alias("__hit"), *[F.col(a).alias(k) for (a, _), k in zip(by, keys, strict=True)])
    right = r.where(F.col(r_time).isNotNull()).select(F.lit(None).cast(left.schema["__row"].dataType).alias("__row"), F.col(r_time).alias("__at"), F.lit(0).alias("__kind"), pack.alias("__hit"), *[F.col(b).alias(k) for (_, b), k in zip(by, keys, strict=True)])
    w = Window.partitionBy(*keys).orderBy("__at", "__kind", "__hit").rowsBetween(Window.unboundedPreceding, 0)
    seen = left.unionByName(right).withColumn("__last", F.last("__hit", ignorenulls=True).over(w)).where("__kind = 1")
    hit = F.col("__last")
    if tolerance:
        hit = F.when(F.col("__last.__t") >= F.col("__at") - F.expr(f"INTERVAL {tolerance}"), F.col("__last"))
    return seen.withColumn("__last", hit).select("__row.*", *[F.col(f"__last.{c}").alias(c) for c in take])


# ---- windows


def rank(df: DataFrame, fn: str, by: list[str], order: list[Column], as_: str, n: int | None = None) -> DataFrame:
    """row_number, rank, dense_rank, percent_rank, cume_dist or ntile(n)."""
    f = F.ntile(n) if fn == "ntile" else getattr(F, fn)()
    return df.withColumn(as_, f.over(Window.partitionBy(*by).orderBy(*order)))


def analytic(df: DataFrame, fn: str, column: str, by: list[str], order: list[Column], as_: str, offset: int = 1) -> DataFrame:
    """lag, lead, first_value, last_value or nth_value over the whole group for the last three."""
    w = Window.partitionBy(*by).orderBy(*order)
    if fn in ("lag", "lead", "nth_value"):
        f = getattr(F, fn)(column, offset)
    else:
        f = getattr(F, fn)(column)
    return df.withColumn(as_, f.over(w if fn in ("lag", "lead") else w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)))


def framed(df: DataFrame, agg: Column, by: list[str], order: list[Column], kind: str, lo: int, hi: int, as_: str) -> DataFrame:
    w = Window.partitionBy(*by).orderBy(*order)
    return df.withColumn(as_, agg.over(w.rowsBetween(lo, hi) if kind == "rows" else w.rangeBetween(lo, hi)))


# ---- grouping


def rollup(df: DataFrame, keys: list[str], aggs: list[Column]) -> DataFrame:
    return df.rollup(*keys).agg(*aggs)


def cube(df: DataFrame, keys: list[str], aggs: list[Column]) -> DataFrame:
    return df.cube(*keys).agg(*aggs)


def grouping_sets(df: DataFrame, sets: list[list[str]], aggs: list[Column]) -> DataFrame:
    keys = list(dict.fromkeys(k for s in sets for k in s))
    return df.groupingSets([[F.col(k) for k in s] for s in sets], *keys).agg(*aggs)


def pivot(df: DataFrame, keys: list[str], column: str, values: list, agg: Column) -> DataFrame:
    """``values`` are given, so no extra job looks for them."""
    return df.groupBy(*keys).pivot(column, values).agg(agg)


def correlated_agg(outer: DataFrame, inner: DataFrame, on: tuple[str, str], agg: Column, test: Column) -> DataFrame:
    """A correlated scalar subquery, decorrelated: aggregate by key once, join, test. ``agg`` is named ``scalar``."""
    by = inner.groupBy(F.col(on[1]).alias("__k")).agg(agg.alias("scalar"))
    return outer.join(by, F.col(on[0]) == F.col("__k")).where(test).drop("__k", "scalar")


# ---- sets


def union(frames: list[DataFrame], distinct: bool = False) -> DataFrame:
    out = reduce(lambda a, b: a.unionByName(b), frames)
    return out.distinct() if distinct else out


def intersect(l: DataFrame, r: DataFrame, all_: bool = False) -> DataFrame:
    return l.intersectAll(r) if all_ else l.intersect(r)


def except_(l: DataFrame, r: DataFrame, all_: bool = False) -> DataFrame:
    return l.exceptAll(r) if all_ else l.subtract(r)


def dedup(df: DataFrame, keys: list[str], order: list[Column] | None = None) -> DataFrame:
    """One row a key: any, or the first by ``order``."""
    if order is None:
        return df.dropDuplicates(keys)
    return df.withColumn("__n", F.row_number().over(Window.partitionBy(*keys).orderBy(*order))).where("__n = 1").drop("__n")
