"""Queries that once left out part of their input, at a size where that shows."""

import pytest

from localfirst.workloads import surround

LARGE = "/root/testdata/sf0.1"


def test_stream_semijoin_takes_all_keys(spark, duck, rows):
    got = rows(surround.QUERIES["stream_semijoin"](spark, LARGE))
    assert got == duck(LARGE, surround.SQL["stream_semijoin"])


@pytest.mark.parametrize("how", ["left", "right", "full", "left_semi", "left_anti"])
def test_typed_joins_take_keys_of_every_residue(how, spark, duck, rows):
    name = f"join_whole_{how}"
    got = surround.QUERIES[name](spark, LARGE)
    key = "o_custkey" if how == "right" else "c_custkey"
    assert {k % 6 for (k,) in got.select(key).where(f"{key} >= 0").collect()} == set(range(6))
    assert rows(got) == duck(LARGE, surround.SQL[name])


def test_full_join_has_unmatched_rows_on_both_sides(spark):
    got = surround.QUERIES["join_whole_full"](spark, LARGE)
    assert got.where("o_custkey = -1").count() and got.where("c_custkey = -1").count() and got.where("c_custkey = o_custkey").count()
