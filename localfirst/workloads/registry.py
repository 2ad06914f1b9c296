"""Named queries of the engine and their SQL."""

from __future__ import annotations

from functools import partial

from localfirst.workloads import tpch, tpch_sql

QUERIES, ORACLES = {}, {}


def add(name: str, fn, sql: str | None = None) -> None:
    if name in QUERIES:
        raise ValueError(f"two queries named {name}")
    QUERIES[name] = fn
    if sql:
        ORACLES[name] = sql


for _name in tpch.QUERIES:
    add(_name, partial(tpch.run, _name), tpch_sql.SQL[_name])


# ---- baselines and ladders: the answers of their query

from localfirst.workloads import ablation, baselines, preagg, published  # noqa: E402


def _published(spark, sf_dir):
    """Mean per-query ratios on the published seconds."""
    from localfirst.plans.metrics import mean_ratio

    base = published.SECONDS["split_column"]
    rows = [(k, round(mean_ratio(v, base), 2)) for k, v in published.SECONDS.items()]
    return spark.createDataFrame(rows, "system STRING, ratio DOUBLE")


_published_rows = ", ".join(f"('{k}', '{q}', {'NULL' if x is None else x})" for k, v in published.SECONDS.items() for q, x in v.items())
add("measures_published_ratios", _published, f"""WITH t(system, q, s) AS (VALUES {_published_rows})
    SELECT a.system AS system, round(avg(a.s::DOUBLE / b.s), 2) AS ratio FROM t a JOIN t b ON a.q = b.q AND b.system = 'split_column' GROUP BY 1""")

BASELINES = ("flat_shuffle", "pk_layout", "local_only", "row_backend", "catalyst_default")
for _base in BASELINES:
    for _name in tpch.QUERIES:
        add(f"{_base}_{_name}", partial(baselines.run, _base, _name), tpch_sql.SQL[_name])
for _q, _steps in ablation.LADDERS.items():
    for _name in _steps:
        add(f"ladder_{_q}_{_name}", partial(ablation.step, _q, _name), tpch_sql.SQL[_q])
    add(f"measures_{_q}", partial(ablation.measures, _q))
for _q in ("q05", "q08", "q17"):  # the same ladders on the row backend
    for _name in ablation.LADDERS[_q]:
        add(f"ladder_{_q}_row_{_name}", partial(ablation.step, f"{_q}_row", _name), tpch_sql.SQL[_q])
    add(f"measures_{_q}_row_backend", partial(ablation.measures, f"{_q}_row"))
for _q in ablation.ANALYSES:
    add(f"measures_{_q}", partial(ablation.measures, _q))

_answers = " UNION ALL ".join(f"SELECT '{_q}' AS query, '{_name}' AS step, (SELECT count(*) FROM ({tpch_sql.SQL[_q]})) AS result_rows" for _q, _steps in (ablation.LADDERS | ablation.ANALYSES).items() for _name in _steps)
add("measures_answers", ablation.answers, _answers)
add("measures_directions", ablation.directions, "SELECT * FROM (VALUES " + ", ".join(f"('{_q}', '{_c}', true)" for _q, _c in ablation.CLAIMS) + ") AS t(query, claim, holds)")
_counts = {"customer": "customer", "orders": "orders", "lineitem": "lineitem", "part": "part", "supplier": "supplier", "partsupp": "(SELECT DISTINCT l_partkey, l_suppkey FROM lineitem)"}
_phases = {"flat": ["copy"]} | dict.fromkeys(("pk", "ref", "ref-row"), ["distribute and sort", "statistics"])
_more = ["check the dependency", "check for orphans"]
add("measures_loaded_rows", ablation.loaded_rows, " UNION ALL ".join(f"SELECT '{_l}' AS layout, '{_t}' AS \"table\", '{_p}' AS phase, (SELECT count(*) FROM {_from}) AS rows"
    for _l, _ps in _phases.items() for _t, _from in _counts.items() for _p in _ps + _more * (_l.startswith("ref") and _t == "lineitem")))
add("load_report", ablation.load_report)
add("load_phases", ablation.load_phases)
add("q18_sorted_aggregation", ablation.q18_sorted, tpch_sql.SQL["q18"])
for _name, _sql in preagg.SQL.items():
    for _how in ("auto", "eager", "late"):
        add(f"preagg_{_name}_{_how}", partial(getattr(preagg, _name), decide=_how), _sql)


# ---- queries given as data to the planner


from localfirst.workloads import as_data  # noqa: E402


def _planned(name, spark, sf_dir):
    from localfirst.plans.planner import Planner, example_queries
    from pyspark.sql import functions as F

    planner = Planner(spark, sf_dir, most_broadcast=0) if name == "nation_quantity" else Planner(spark, sf_dir)
    out = planner.run(example_queries()[name])
    return out.withColumns({c: F.col(c).cast("double") for c in ("rev", "qty") if c in out.columns})


_PLANNED_SQL = {
    "q03": tpch_sql.SQL["q03"].replace("AS revenue", "AS rev"),
    "q05": f"""SELECT s_nationkey, CAST(sum({tpch_sql.REV}) AS DOUBLE) AS rev FROM customer, orders, lineitem, supplier, nation, region
        WHERE c_custkey = o_custkey AND l_orderkey = o_orderkey AND l_suppkey = s_suppkey AND c_nationkey = s_nationkey
        AND s_nationkey = n_nationkey AND n_regionkey = r_regionkey AND r_name = 'ASIA'
        AND o_orderdate >= TIMESTAMP '1997-01-01' AND o_orderdate < TIMESTAMP '1998-01-01' GROUP BY 1""",
    "q10": tpch_sql.SQL["q10"].replace("AS revenue", "AS rev"),
    "supplier_parts": f"WITH {tpch_sql.OFFERS} SELECT p_brand, s_nationkey, CAST(sum(ps_availqty) AS BIGINT) AS available FROM part JOIN offers ON p_partkey = ps_partkey JOIN supplier ON ps_suppkey = s_suppkey GROUP BY 1, 2",
}
_PLANNED_SQL["nation_quantity"] = preagg.SQL["nation_quantity"]
for _name, _sql in _PLANNED_SQL.items():
    add(f"planned_{_name}", partial(_planned, _name), _sql)


def _planned_workload(name, spark, sf_dir, most_broadcast=1 << 20):
    from localfirst.plans.planner import Planner

    return Planner(spark, sf_dir, most_broadcast=most_broadcast).run(as_data.queries()[name])


def _predictions(spark, sf_dir):
    """Whether each plan has the exchanges and broadcasts that splitting predicts."""
    from localfirst.plans.planner import Planner

    planner = Planner(spark, sf_dir)
    return spark.createDataFrame([(n, planner.explain_split(q)["agrees"]) for n, q in as_data.queries().items()], "query STRING, agrees BOOLEAN")


for _name in tpch.QUERIES:  # three of them are there under their own names with other columns
    add(f"planned_{_name}" if f"planned_{_name}" not in QUERIES else f"planned_whole_{_name}", partial(_planned_workload, _name), tpch_sql.SQL[_name])
add("planned_q20_without_broadcasts", partial(_planned_workload, "q20", most_broadcast=0), tpch_sql.SQL["q20"])
add("planned_predictions", _predictions, "SELECT * FROM (VALUES " + ", ".join(f"('{_n}', true)" for _n in tpch.QUERIES) + ") AS t(query, agrees)")


# ---- surrounding operators

from localfirst.workloads import surround  # noqa: E402

for _name, _fn in surround.QUERIES.items():
    add(_name, _fn, surround.SQL.get(_name))


# ---- techniques one by one

from localfirst.workloads import techniques  # noqa: E402

for _name, _fn in techniques.QUERIES.items():
    add(_name, _fn, techniques.SQL[_name])
