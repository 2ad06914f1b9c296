"""Size checks that stand before every broadcast and every read at plan time."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

BROADCAST_BYTES = 512 << 20  # a relation that an executor can hold beside its work
TASK_ROWS = 2_000_000
MEASURE = 128  # a relation whose estimate is beyond so many times the bound isn't read to find out


def estimated_bytes(df: DataFrame) -> int:
    """The optimizer's bound on a relation's size."""
    return int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))


def measured(df: DataFrame) -> tuple[int, int]:
    """Rows and bytes of ``df`` by one aggregation: real lengths of texts, fixed widths of the rest."""
    fixed, lengths = 8, []
    for f, j in zip(df.schema.fields, df._jdf.schema().fields(), strict=True):
        kind = f.dataType.typeName()
        if kind in ("string", "binary"):
            lengths.append(F.octet_length(F.col(f"`{f.name}`")))
        elif kind in ("array", "map", "struct"):
            lengths.append(F.octet_length(F.to_json(F.struct(F.col(f"`{f.name}`")))))
        fixed += j.dataType().defaultSize() if kind not in ("array", "map", "struct") else 16
    each = F.lit(fixed)
    for x in lengths:
        each = each + F.coalesce(x, F.lit(0))
    row = df.agg(F.count("*").alias("rows"), F.sum(each.cast("long")).alias("bytes")).first()
    return row["rows"], row["bytes"] or 0


def fits(df: DataFrame, most_bytes: int = BROADCAST_BYTES, most_rows: int = TASK_ROWS) -> bool:
    """Whether ``df`` may be broadcast: by estimate, else by its real rows and bytes, unless even the estimate is far off."""
    estimate = estimated_bytes(df)
    if estimate <= most_bytes:
        return True
    if estimate > MEASURE * most_bytes:
        return False
    rows, size = measured(df)
    return rows <= most_rows and size <= most_bytes
