"""Stages of the pipeline on small tables, each against what plain Python says of its own input."""

import collections
import hashlib

import pytest

P = pytest.importorskip("streamwalk._tokenizer_assets")

import corpus_pipeline as C  # noqa: E402
from tests.llm.test_mixing import expected  # noqa: E402
from tests.llm.test_near_copies import brute as near  # noqa: E402
from tests.llm.test_substring_dedup import brute as passages  # noqa: E402

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


@pytest.fixture(scope="module")
def outputs(spark, sf_dir):
    docs, found = spark.read.parquet(f"{sf_dir}/documents.parquet"), []
    for _, stage in C.STAGES:
        out = stage(spark, docs, sf_dir).persist()
        found.append((docs, out))
        docs = out
    return found


def test_quality_drops_rows_only(outputs):
    before, after = outputs[0]
    rows = set(map(tuple, before.collect()))
    kept = list(map(tuple, after.collect()))
    assert after.columns == list(C.COLUMNS) and set(kept) <= rows and 0.5 * len(rows) < len(kept) < len(rows)


def test_one_of_each_group_stays(outputs):
    """Groups by exact Jaccard similarity, which the stage must reach; until round 2 this test held 3 bits."""
    before, after = outputs[1]
    assert sorted(r.doc_id for r in after.collect()) == near([(r.doc_id, r.text) for r in before.collect()])


def test_passages_are_cut(outputs):
    before, after = outputs[2]
    rows = [(r.doc_id, r.text) for r in before.collect()]
    want, _ = passages(rows)
    got = sorted((str(r.doc_id), hashlib.sha256(b" ".join(r.text.encode().split())).hexdigest()) for r in after.collect())
    assert got == sorted((d, h) for d, _, _, h in want) and all(r.n_chars == len(r.text) for r in after.collect())


def test_mix_repeats_rows(outputs):
    before, after = outputs[3]
    rows = [(r.doc_id, r.text, r.source) for r in before.collect()]
    _, _, taken, size = expected(rows)
    times = collections.Counter(r.doc_id for r in after.collect())
    assert all(times[d] * size(t) == taken[k] for k, (d, t, _) in enumerate(rows))
    assert after.columns == list(C.COLUMNS) and set(map(tuple, after.collect())) <= set(map(tuple, before.collect()))


def test_all_rows_are_encoded(outputs):
    before, after = outputs[4]
    want = sorted((r.doc_id, hashlib.sha256(r.text.encode()).hexdigest()) for r in before.collect())
    assert sorted((r.doc_id, r.decoded_sha256) for r in after.collect()) == want


def test_run_equals_the_stages(spark, sf_dir, outputs):
    assert sorted(map(tuple, C.run(spark, sf_dir).collect())) == sorted(map(tuple, outputs[-1][1].collect()))


def test_odd_rows_pass_all_stages(spark):
    rows = [(None, None, None, None, None), (1, "", "en", "a", 0), (1, "", "en", "a", 0), (2, "w " * 9000, None, "a", 18000)]
    docs = spark.createDataFrame(rows, SCHEMA)
    for table in (docs, docs.limit(0)):
        for _, stage in C.STAGES:
            assert stage(spark, table, "").count() <= 2 * len(rows)
