"""Connected components of a link table by alternating star contractions, all on DataFrames.

Every step moves links only: it is a map-side combined minimum per node and a join, so a node with very many links
is split by the adaptive skew join. Each round is written to the shared folder, which cuts lineage.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from localfirst.llm.common import materialize


def _print(links: DataFrame) -> tuple:
    r = links.agg(F.count("*").alias("n"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)")).alias("h")).first()
    return r["n"], r["h"]


def _pull(near: DataFrame, own: bool) -> DataFrame:
    """near: u, v with all v of a u. Links every v (with ``own``: also u) to the least of u and its v's."""
    least = near.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
    out = near.join(least, "u").where("v <> m").select(F.col("v").alias("a"), F.col("m").alias("b"))
    return out.unionByName(least.where("u <> m").select(F.col("u").alias("a"), F.col("m").alias("b"))) if own else out


def components(links: DataFrame, most_rounds: int = 60) -> DataFrame:
    """``links``: a, b (longs, no nulls, a <> b). Returns node, root: root is the least node reachable; roots left out."""
    now = materialize(links.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).where("a <> b").distinct(), "links")
    seen = _print(now)
    if not seen[0]:
        return now.select(F.col("a").alias("node"), F.col("b").alias("root"))
    for _ in range(most_rounds):
        both = now.select(F.col("a").alias("u"), F.col("b").alias("v")).unionByName(now.select(F.col("b").alias("u"), F.col("a").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        # larger neighbours go to the least around a node, then a node and its smaller neighbours do
        large = both.join(least, "u").where("v > u").select(F.col("v").alias("a"), F.col("m").alias("b")).where("a <> b").distinct()
        large = materialize(large, "links")
        small = _pull(large.select(F.col("a").alias("u"), F.col("b").alias("v")), own=True)
        now = materialize(small.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), "links")
        new = _print(now)
        if new == seen:
            return now.select(F.col("a").alias("node"), F.col("b").alias("root"))
        seen = new
    raise RuntimeError("the components didn't settle")
