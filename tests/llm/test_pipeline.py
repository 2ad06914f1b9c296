"""The pipeline's stages against brute force, each judged on its own input."""

import re
from collections import Counter

import pytest
from folders import SMALL

import corpus_pipeline
from localfirst.llm.common import materialize


@pytest.fixture(scope="module")
def stages(spark):
    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    out = [("documents", docs)]
    for name, f in corpus_pipeline.STAGES:
        docs = materialize(f(spark, docs, SMALL), f"test-{name}")
        out.append((name, docs))
    return out


def test_stages_return_the_columns_of_documents(stages):
    assert [n for n, _ in stages[1:]] == ["toxicity", "line_dedup", "near_dedup", "mixing", "packing"]
    for _, df in stages[1:-1]:
        assert df.dtypes == stages[0][1].dtypes


def test_toxic_documents_go_and_others_stay_unchanged(spark, stages):
    before, after = ({r.doc_id: r for r in stages[k][1].collect()} for k in (0, 1))
    assert all(before[d] == r for d, r in after.items())
    truth = {r.doc_id: r.toxic for r in spark.read.parquet(f"{SMALL}/labels.parquet").collect()}
    kept = Counter(truth[d] for d in after if d in truth)
    assert kept[0] >= 0.9 * sum(1 for v in truth.values() if v == 0)


def test_line_dedup(stages):
    from test_operators import lines_by_hand

    rows = [(r.doc_id, r.text) for r in stages[1][1].collect()]
    assert sorted((r.doc_id, r.text) for r in stages[2][1].collect()) == sorted((d, t) for d, _, _, t in lines_by_hand(rows))
    assert all(r.n_chars == len(r.text) for r in stages[2][1].collect())


def test_one_of_each_group_stays(stages):
    from test_operators import components_by_hand

    groups = components_by_hand([(r.doc_id, r.text) for r in stages[2][1].collect()], 5)
    assert sorted(r.doc_id for r in stages[3][1].collect()) == sorted(d for d, (_, root) in groups.items() if d == root)


def test_mix_fills_the_targets(stages):
    from test_operators import share_by_hand

    words = lambda t: len(re.findall(r"[^\x20\x09-\x0D]+", t or ""))
    have, got = Counter(), Counter()
    for r in stages[3][1].collect():
        have[r.source] += words(r.text)
    for r in stages[4][1].collect():
        got[r.source] += words(r.text)
    want = share_by_hand(dict(have))
    assert all(abs(got[s] - want[s]) <= 1 for s in have)


def test_packing_holds_every_id_once(stages):
    from test_operators import check_packing

    from localfirst.llm.tokens import encoder, vocabulary_path

    check_packing(stages[5][1].collect(), stages[4][1].collect(), encoder(vocabulary_path()))


def test_run_is_the_stages(spark, stages):
    key = lambda df: Counter((r.doc_id, r.start, r.length, r.ids_crc32) for r in df.collect())
    assert key(corpus_pipeline.run(spark, SMALL)) == key(stages[5][1])
