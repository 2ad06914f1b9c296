"""Scalar helpers where engines differ or a rule is worth a name. All are built-in expressions."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def at(text: str) -> Column:
    """A timestamp without zone; never passes through the session's zone."""
    return F.expr(f"TIMESTAMP_NTZ'{text}'")


def in_window(column: str, first: str, before: str) -> Column:
    return (F.col(column) >= at(first)) & (F.col(column) < at(before))


def month_of(column: str) -> Column:
    return F.date_format(column, "yyyy-MM")


def mean_of_sum(total: Column, count: Column) -> Column:
    """Double division: decimal division differs in scale between engines."""
    return total.cast("double") / count


def decode_id(column: str, names: dict) -> Column:
    """Dictionary identifier to text by a literal map."""
    return F.element_at(F.create_map(*[F.lit(x) for kv in sorted(names.items()) for x in kv]), F.col(column))


def bucket_of(column: str, n: int) -> Column:
    """The bucket that a row lies in: Spark's Murmur3 modulo n. Keys are cast to bigint, as the layouts do."""
    return F.pmod(F.hash(F.col(column).cast("bigint")), F.lit(n))


def json_number(column: str, key: str) -> Column:
    return F.get_json_object(column, f"$.{key}").cast("bigint")


def json_map(column: str, value: str = "bigint") -> Column:
    return F.from_json(column, f"map<string,{value}>")


def dot(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: x.cast("double") * y), F.lit(0.0), lambda s, x: s + x)


def norm(a: Column) -> Column:
    return F.sqrt(F.aggregate(F.transform(a, lambda x: x.cast("double") * x), F.lit(0.0), lambda s, x: s + x))


def initials(column: str, words: int = 2) -> Column:
    """First letters of the first words, joined."""
    parts = F.slice(F.split(F.trim(F.col(column)), r"\s+"), 1, words)
    return F.concat_ws("", F.transform(parts, lambda w: F.upper(F.substring(w, 1, 1))))
