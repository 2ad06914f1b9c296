"""Side lookups: bounded reads of small tables while a plan is being built, and late decoding of identifiers."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from localfirst.operators.sizes import estimated_bytes, fits

MAX_KEYS = 1_000  # literals in a plan
DICTIONARY_ROWS = 10_000
LOOKUP_BYTES = 256 << 20  # a table beyond this is no small table: it isn't read while a plan is built


class TooManyKeys(ValueError):
    """The table holds more keys than may become literals; the caller falls back to a broadcast."""


def lookup_keys(df: DataFrame, key: str, where: Column | str | None = None, limit: int = MAX_KEYS) -> list:
    """The distinct keys of a small table, at most ``limit``. A table beyond ``LOOKUP_BYTES`` is refused without a scan."""
    found = (df.where(where) if where is not None else df).where(F.col(key).isNotNull()).select(key)
    if estimated_bytes(found) > LOOKUP_BYTES:
        raise TooManyKeys(f"{key}: the table is too large to be read while a plan is built")
    rows = found.distinct().limit(limit + 1).collect()
    if len(rows) > limit:
        raise TooManyKeys(f"more than {limit} values of {key}")
    return sorted(r[0] for r in rows)


def lookup_chain(steps: list[tuple[DataFrame, str | None, str, Column | str | None]], limit: int = MAX_KEYS) -> list:
    """Nested lookups through dictionaries: each step is (table, column restricted by the keys before, key to fetch, predicate)."""
    keys: list | None = None
    for df, by, key, where in steps:
        rows = df if keys is None else df.where(F.col(by).isin(keys))
        keys = lookup_keys(rows, key, where, limit)
    return keys or []


def dictionary(df: DataFrame, key: str, text: str, limit: int = DICTIONARY_ROWS) -> dict:
    rows = df.select(key, text).limit(limit + 1).collect()
    if len(rows) > limit:
        raise TooManyKeys(f"more than {limit} rows in the dictionary of {key}")
    return {r[0]: r[1] for r in rows}


def decorate(df: DataFrame, id_col: str, dict_df: DataFrame, key: str, text: str, as_: str, drop_id: bool = True) -> DataFrame:
    """Replace an identifier by its text right before output: a literal map while the dictionary is small, else a join
    with the whole dictionary, broadcast if it fits and dealt out by the identifier if not."""
    try:
        known = dictionary(dict_df, key, text, MAX_KEYS)
    except TooManyKeys:
        rows = dict_df.select(F.col(key).alias("__id"), F.col(text).alias(as_))
        rows = F.broadcast(rows) if fits(rows) else rows.hint("merge")
        out = df.join(rows, F.col(id_col) == F.col("__id"), "left").drop("__id")
    else:
        pairs = [F.lit(x) for item in sorted(known.items()) for x in item]
        out = df.withColumn(as_, F.element_at(F.create_map(*pairs), F.col(id_col)) if pairs else F.lit(None).cast("string"))
    return out.drop(id_col) if drop_id else out
