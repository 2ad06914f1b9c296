"""Technique ladders: each step turns one more technique off; the answers stay, the costs move."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from localfirst.catalog import Stopwatch
from localfirst.plans import metrics
from localfirst.session import FULL, Policy, fresh_path
from localfirst.workloads import tpch

LADDERS: dict[str, dict[str, Policy]] = {
    "q05": {
        "full": FULL,
        "no_post_agg": FULL.but(post_agg=False),
        "map_side": FULL.but(post_agg=False, semijoin="task"),
        "reduce": FULL.but(post_agg=False, semijoin="reduce"),
        "pk_layout": FULL.but(layout="pk"),
    },
    "q08": {"semijoin": FULL, "map_side": FULL.but(semijoin="task"), "reduce": FULL.but(semijoin="reduce", split_join="reduce")},
    "q17": {"split_join": FULL, "map_side": FULL.but(split_join="task"), "repartition": FULL.but(split_join="reduce")},
    "q18": {"ref": FULL, "pk": FULL.but(layout="pk"), "flat": FULL.but(layout="flat", split_join="reduce")},
}
#: two more queries that are analysed: how a backend spills (q03), how many columns and local joins a wide join takes (q09)
ANALYSES: dict[str, dict[str, Policy]] = {
    "q03": {"column": FULL, "row": FULL.but(backend="row"), "pk": FULL.but(layout="pk"), "flat": FULL.but(layout="flat", semijoin="reduce", split_join="reduce")},
    "q09": {"column": FULL, "row": FULL.but(backend="row"), "pk": FULL.but(layout="pk"), "flat": FULL.but(layout="flat", semijoin="reduce", split_join="reduce")},
}
ON_ROWS = {f"{q}_row": {k: p.but(backend="row") for k, p in steps.items()} for q, steps in LADDERS.items()}


def step(query: str, name: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    return tpch.run(query.removesuffix("_row"), spark, sf_dir, (LADDERS | ON_ROWS | ANALYSES)[query][name])


def q18_sorted(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The order sums by sort-based aggregation over buckets clustered on the order key: no sort, no exchange."""
    return tpch.run("q18", spark, sf_dir, FULL.but(sort_agg=True))


_REPORT = """step STRING, plan_seconds DOUBLE, seconds DOUBLE, hash_exchanges INT, broadcasts INT, exchange_bytes BIGINT, exchange_records BIGINT, last_bytes BIGINT,
    last_records BIGINT, data_bytes BIGINT, scanned_bytes BIGINT, broadcast_bytes BIGINT, local_rows BIGINT, columns_read INT, local_joins INT, moved_joins INT,
    spill BIGINT, sorts INT, sort_share DOUBLE, result_rows BIGINT"""


def measures(query: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    """One row per step of a ladder with its costs, read off the executed plans.

    ``last_bytes``: what the last exchange hands to the last job; ``data_bytes``: size of all exchanged rows before
    serialisation; ``scanned_bytes`` and ``broadcast_bytes``: how far a selected side shrank; ``sort_share``: part of
    the running time that tasks spent sorting, per core."""
    rows = []
    for name in (LADDERS | ON_ROWS | ANALYSES)[query]:
        step(query, name, spark, sf_dir).collect()  # layouts built, code compiled
        with Stopwatch() as plan:
            df = step(query, name, spark, sf_dir)
        with Stopwatch() as watch:
            node = metrics.executed(df)
        jobs, data, joins, work = metrics.exchange_count(node), metrics.exchange_bytes(node), metrics.join_locality(node), metrics.spill_and_sort(node)
        scanned, cast = metrics.reduction(node)
        share = work["sort_ms"] / 1000 / max(watch.seconds * spark.sparkContext.defaultParallelism, 1e-9)
        rows.append((name, plan.seconds, watch.seconds, jobs["hash"], jobs["broadcast"], data["bytes"], data["records"], data["last_bytes"], data["last_records"], data["data"], scanned, cast,
                     metrics.local_rows(node), metrics.columns_read(node), joins["local"], joins["moved"], work["spill"], work["sorts"], share, df.count()))
    return spark.createDataFrame(rows, _REPORT)


def shape(query: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    """The columns of ``measures`` that don't depend on the run: plans, columns and results."""
    return measures(query, spark, sf_dir).select("step", "hash_exchanges", "broadcasts", "columns_read", "local_joins", "moved_joins", "result_rows")


def load_report(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Seconds, files and bytes of each table in each layout, built anew."""
    from localfirst.functions.udf import chunk_report
    from localfirst.operators.layout import Warehouse

    house, rows = Warehouse(spark, sf_dir), []
    for name in ("ref", "pk"):
        for entry in house.build(name):
            if entry.buckets:
                files = chunk_report(spark, entry).agg({"files": "sum", "bytes": "sum", "rows": "sum"}).first()
                rows.append((name, entry.table, entry.seconds, entry.buckets, files["sum(files)"], files["sum(bytes)"], files["sum(rows)"]))
    return spark.createDataFrame(rows, "layout STRING, table STRING, seconds DOUBLE, buckets INT, files BIGINT, bytes BIGINT, rows BIGINT")


def load_phases(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Seconds of each phase of loading each table: a plain copy of the files, primary-key and referential layouts, and the
    row backend's copy of the latter; the number of rows that arrived."""
    from localfirst.operators.layout import PK, Warehouse

    house, rows = Warehouse(spark, sf_dir), []
    for table in PK:
        path = fresh_path(spark, f"copy-{table}")
        with Stopwatch() as watch:
            house.flat(table).write.parquet(path)
        rows.append(("flat", table, "copy", watch.seconds, spark.read.parquet(path).count()))
        for name, layout, backend in (("pk", "pk", "column"), ("ref", "ref", "column"), ("ref-row", "ref", "row")):
            entry = house.entry(layout, table, backend)
            n = entry.read(spark).count()
            rows += [(name, table, phase, seconds, n) for phase, seconds in entry.phases]
    return spark.createDataFrame(rows, "layout STRING, table STRING, phase STRING, seconds DOUBLE, rows BIGINT")


def loaded_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Nothing is lost or doubled on the way into any layout."""
    return load_phases(spark, sf_dir).select("layout", "table", "phase", "rows")


def answers(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows of the result of every step of every ladder: techniques move costs, never answers."""
    rows = [(q, name, step(q, name, spark, sf_dir).count()) for q, steps in (LADDERS | ANALYSES).items() for name in steps]
    return spark.createDataFrame(rows, "query STRING, step STRING, result_rows BIGINT")


#: what the published breakdown says of costs, as far as it doesn't depend on clocks
CLAIMS = {
    ("q05", "one join moves rows"): lambda m: m["full"].moved_joins == 1,
    ("q05", "aggregation at the join cuts what reaches the last job"): lambda m: m["full"].last_records < m["no_post_agg"].last_records,
    ("q05", "joining in the last step moves more than key lists"): lambda m: m["full"].exchange_bytes < m["reduce"].exchange_bytes,
    ("q05", "primary-key layout moves one more join and more bytes"): lambda m: m["pk_layout"].moved_joins > 1 and m["pk_layout"].exchange_bytes > 2 * m["full"].exchange_bytes,
    ("q08", "key lists let the fewest rows leave the local fragments"): lambda m: m["semijoin"].local_rows <= m["map_side"].local_rows <= m["reduce"].local_rows,
    ("q08", "repartitioned joins move the most"): lambda m: m["semijoin"].exchange_bytes < m["reduce"].exchange_bytes,
    ("q17", "the broadcast side shrinks"): lambda m: 0 < m["split_join"].broadcast_bytes,
    ("q17", "the split join moves under a fifth of the repartitioned join"): lambda m: 5 * m["split_join"].exchange_bytes < m["repartition"].exchange_bytes,
    ("q18", "referential layout needs no exchange"): lambda m: m["ref"].hash_exchanges == 0,
    ("q18", "primary-key layout needs one for the customers"): lambda m: m["pk"].hash_exchanges >= 1,
    ("q18", "plain files move the most"): lambda m: m["flat"].exchange_bytes > m["pk"].exchange_bytes,
    ("q03", "referential layout moves nothing, plain files most"): lambda m: m["column"].exchange_bytes == 0 and m["flat"].exchange_bytes > m["pk"].exchange_bytes > 0,
    ("q09", "most joins run in place or by broadcast"): lambda m: m["column"].local_joins >= 2 and m["column"].moved_joins < m["flat"].moved_joins,
    ("q09", "a column backend reads less than half of the columns"): lambda m: 2 * m["column"].columns_read < 46,
}


def directions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Which of the published directions hold on these tables."""
    held = {q: {r.step: r for r in measures(q, spark, sf_dir).collect()} for q in {q for q, _ in CLAIMS}}
    return spark.createDataFrame([(q, claim, bool(holds(held[q]))) for (q, claim), holds in CLAIMS.items()], "query STRING, claim STRING, holds BOOLEAN")
