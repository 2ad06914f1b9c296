"""Every registered query of the engine against its SQL, and the entry point."""

import pytest
from folders import MIDDLE, SMALL

from localfirst.workloads import baselines, registry, tpch, tpch_sql


@pytest.mark.parametrize("name", sorted(registry.ORACLES))
def test_equals_sql(name, spark, duck, rows):
    assert rows(registry.QUERIES[name](spark, MIDDLE)) == duck(MIDDLE, registry.ORACLES[name])


def test_entry(spark):
    import __spark_entry__ as e

    assert e.entry(spark).count() == 1
    assert set(e.oracle_sql()) <= set(e.queries())


@pytest.mark.parametrize("name", ["q01", "q04", "q09", "q13", "q16", "q20"])
def test_smallest_scale(name, spark, duck, rows):
    assert rows(registry.QUERIES[name](spark, SMALL)) == duck(SMALL, registry.ORACLES[name])


@pytest.mark.parametrize("system", ["flat_shuffle", "local_only", "pk_layout", "catalyst_default"])
def test_baselines_answer_alike(system, spark, duck, rows):
    for q in tpch.QUERIES:
        assert rows(baselines.run(system, q, spark, SMALL)) == duck(SMALL, tpch_sql.SQL[q]), q


def test_reports(spark):
    load = registry.QUERIES["load_report"](spark, SMALL).collect()
    assert {r.layout for r in load} == {"ref", "pk"} and all(r.rows and r.files <= r.buckets for r in load)
    assert registry.QUERIES["measures_published_ratios"](spark, SMALL).count() == 4


def test_without_the_text_operators(tmp_path):
    """The entry module works where the text operators and the pipeline are gone."""
    import shutil
    import subprocess
    import sys
    from pathlib import Path

    root = Path(__file__).resolve().parents[1]
    shutil.copytree(root / "localfirst", tmp_path / "localfirst", ignore=shutil.ignore_patterns("llm", "__pycache__"))
    shutil.copy(root / "__spark_entry__.py", tmp_path)
    code = "import __spark_entry__ as e; q = e.queries(); assert 'q05' in q and 'pipeline' not in q and not any(k.startswith('op1') for k in q); e.oracle_sql()"
    subprocess.run([sys.executable, "-c", code], cwd=tmp_path, check=True)
