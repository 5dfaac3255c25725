from __future__ import annotations

import base64

import corpus_pipeline
from cohesion import _tokenizer_assets
import pytest

from cohesion.llm.paths import byte_ranks
from tests.llm import brute

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def stages(spark, tmp_path_factory):
    """Rows that each stage got and returned."""
    root = tmp_path_factory.mktemp("pipeline")
    docs, out = spark.read.parquet(f"{SF}/documents.parquet"), {}
    extra = spark.createDataFrame([(100_001, "12 34 !!", "en", "s", 8), (100_002, None, None, None, None)], docs.schema)
    docs = docs.unionByName(extra)
    for name, stage in corpus_pipeline.STAGES:
        before = docs
        stage(spark, docs, SF).write.parquet(f"file://{root}/{name}")
        docs = spark.read.parquet(f"file://{root}/{name}")
        out[name] = (before.collect(), docs.collect(), docs.columns)
    return out


def pairs(rows):
    return [(r.doc_id, r.text) for r in rows]


def test_stages_keep_the_columns(stages):
    for name, (_, _, columns) in list(stages.items())[:-1]:
        assert columns == ["doc_id", "text", "lang", "source", "n_chars"], name


def test_language_stage_rejects_only_texts_without_language(stages):
    before, after, _ = stages["language_id"]
    gone = {r.doc_id for r in before} - {r.doc_id for r in after}
    assert {100_001, 100_002} <= gone
    assert all(not any(c.isalpha() for c in r.text or "") for r in before if r.doc_id in gone)


def test_deduplication_stages(stages):
    before, after, _ = stages["exact_dedup"]
    assert {r.doc_id for r in after} == {r[0] for r in brute.exact(pairs(before)) if r[3]}
    before, after, _ = stages["near_dedup"]
    assert {r.doc_id for r in after} == {r[0] for r in brute.near(pairs(before)) if r[3]}


def test_decontamination_stage(spark, stages):
    items = [tuple(r) for r in spark.read.parquet(f"{SF}/benchmark.parquet").collect()]
    before, after, _ = stages["decontamination"]
    assert {r.doc_id for r in after} == {r[0] for r in brute.contaminated(pairs(before), items) if not r[5]}


def test_last_stage_and_run(spark, stages):
    import tiktoken

    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(byte_ranks(), "rb"))}
    encoding = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
    before, after, _ = stages["byte_bpe"]
    assert sorted(tuple(r) for r in after) == sorted(brute.byte_ids(pairs(before), encoding))
    assert {r.doc_id for r in corpus_pipeline.run(spark, SF).collect()} == {r.doc_id for r in after}
