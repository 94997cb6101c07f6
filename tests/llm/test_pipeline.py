"""Each stage of the pipeline, on the input it gets, against brute force or its promises."""

from __future__ import annotations

from collections import Counter

import pytest

import corpus_pipeline
from ballast.llm import quality_model, quality_rules

from .test_brute import components, shingles


@pytest.fixture(scope="module")
def stages(spark, tmp_path_factory):
    sf = "/root/testdata/sf0.01"
    out = [spark.read.parquet(f"{sf}/documents.parquet")]
    for k, (_, stage) in enumerate(corpus_pipeline.STAGES):
        path = str(tmp_path_factory.mktemp("stages") / str(k))
        stage(spark, out[-1], sf).write.parquet(path)
        out.append(spark.read.parquet(path))
    return sf, out


def test_filters(spark, stages):
    sf, (docs, ruled, scored, *_) = stages
    truth = {r["doc_id"]: r["quality"] for r in spark.read.parquet(f"{sf}/labels.parquet").collect()}
    kept = {r["doc_id"] for r in quality_rules.judge(docs, ["doc_id"]).filter("kept").select("row.doc_id").collect()}
    assert {r["doc_id"] for r in ruled.collect()} == kept and ruled.columns == docs.columns
    model = quality_model.train(docs, spark.read.parquet(f"{sf}/labels.parquet"))
    rows = ruled.collect()
    want = {r["doc_id"] for r, s in zip(rows, model.scores([r["text"] for r in rows])) if s >= 0.3}
    got = {r["doc_id"] for r in scored.collect()}
    assert got == want
    good = [i for i, q in truth.items() if q == 1]
    bad = [i for i, q in truth.items() if q == 0]
    assert sum(i in got for i in bad) <= 0.05 * len(bad)
    assert sum(i in got for i in good) >= 0.9 * len(good)


def test_near_duplicates(stages):
    _, (_, _, scored, single, *_) = stages
    want = components({r["doc_id"]: shingles(r["text"], 5) for r in scored.collect()}, 80)
    assert {r["doc_id"] for r in single.collect()} == {i for i, c in want.items() if i == c}
    assert single.columns == scored.columns


def test_mix_and_pack(stages):
    _, (_, _, _, single, mixed, packed) = stages
    assert mixed.columns == single.columns
    times = Counter(r["doc_id"] for r in mixed.collect())
    assert set(times) <= {r["doc_id"] for r in single.collect()} and max(times.values()) <= 3
    assert Counter(r["doc_id"] for r in packed.filter("piece = 0").collect()) == times
    fill = packed.groupBy("sequence_id").sum("length").collect()
    assert all(r[1] <= 1024 for r in fill)


def test_run(spark):
    out = corpus_pipeline.run(spark, "/root/testdata/sf0.001")
    assert out.count() > 0 and {"doc_id", "sequence_id", "offset"} <= set(out.columns)
