"""The pipeline, stage by stage, against plain versions."""

from __future__ import annotations

import corpus_pipeline
import pytest

from tests.llm import brute
from uncertain_agg.llm import registry, toxicity


@pytest.fixture(scope="module")
def staged(spark, tiny, tmp_path_factory):
    docs = spark.read.parquet(f"{tiny}/documents.parquet")
    kept = [docs]
    for name, stage in corpus_pipeline.STAGES:
        out = str(tmp_path_factory.mktemp("stage") / name)
        stage(spark, kept[-1], tiny).write.parquet(out)
        kept.append(spark.read.parquet(out))
    return kept


def rows(df):
    return [(r.doc_id, r.text) for r in df.collect()]


def test_columns(staged):
    for df in staged[1:-1]:
        assert df.columns == staged[0].columns and df.dtypes == staged[0].dtypes


def test_toxicity(spark, tiny, staged):
    judged = toxicity.toxicity(staged[0], spark.read.parquet(f"{tiny}/labels.parquet"))
    good = {r.doc_id for r in judged.collect() if not r.predicted}
    assert {d for d, _ in rows(staged[1])} == good and 0 < len(good) < staged[0].count()


def test_lines(staged):
    before = rows(staged[1])
    assert sorted(rows(staged[2])) == sorted(brute.line_dedup_text(before, short=True))


def test_near_copies(staged):
    before = rows(staged[2])
    want = sorted((d, t) for (d, t), c in zip(before, brute.similar_components(before)) if d == c)
    assert sorted(rows(staged[3])) == want


def test_contamination(spark, tiny, staged):
    items = [(r.item_id, r.text) for r in spark.read.parquet(f"{tiny}/benchmark.parquet").collect()]
    before = rows(staged[3])
    assert sorted(rows(staged[4])) == sorted(x for x, y in zip(before, brute.contamination(before, items)) if not y[-1])


def test_mixing(staged):
    sizes, target, taken = {}, {}, {}
    for r in staged[4].collect():
        sizes[r.source] = sizes.get(r.source, 0) + len(brute.blank_words(r.text))
    of = {r.doc_id: r.source for r in staged[4].collect()}
    for r in staged[5].collect():
        s = of[r.doc_id]
        target[s], taken[s] = r.target, taken.get(s, 0) + r.taken
        assert 0 < r.taken <= 3 * r.size and r.source_size == sizes[s]
    want = brute.fill(sizes)
    assert all(abs(target[s] - want[s]) < 1e-6 and abs(taken[s] - want[s]) <= 8 + 0.01 * want[s] for s in taken)


def test_run_is_the_stages(spark, tiny, staged):
    assert sorted(map(tuple, corpus_pipeline.run(spark, tiny).collect())) == sorted(map(tuple, staged[5].collect()))


def test_registry():
    names = registry.queries()
    assert {n.split("_")[0] for n in names if n != "pipeline"} == {f"op{i}" for i in range(1, 11)}
    assert set(registry.oracle_sql()) <= set(names)
