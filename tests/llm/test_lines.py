"""Short lines, and classes of documents that links join in a chain."""

from __future__ import annotations

import corpus_pipeline

from tests.llm.test_operators import frame
from uncertain_agg.llm import lines, registry


def report(spark, rows, tmp_path):
    frame(spark, rows).write.parquet(f"{tmp_path}/documents.parquet")
    return {r.doc_id: r for r in registry.queries()["op10_line_dedup"](spark, str(tmp_path)).collect()}


def test_short_lines_are_judged(spark, tmp_path):
    rows = [(1, "Menu\n\nHome\none"), (2, "Menu\n\n \t\ntwo\nMenu"), (3, "Menv\n \t\nHome"), (4, "alone")]
    got = report(spark, rows, tmp_path)
    assert {d: r.n_removed for d, r in got.items()} == {1: 0, 2: 2, 3: 1, 4: 0}
    assert {d: r.class_id for d, r in got.items()} == {1: 1, 2: 1, 3: 1, 4: 4}
    kept = corpus_pipeline.drop_repeated_lines(spark, frame(spark, rows), "").collect()
    assert {r.doc_id: r.text for r in kept} == {1: rows[0][1], 2: "\n \t\ntwo", 3: "Menv\n \t", 4: "alone"}


def test_classes_are_whole(spark, tmp_path):
    a, b, c = ("a line that is long enough to be judged", "one more sentence that stands in some texts", "yet another passage for the third link")
    rows = [(1, a), (2, a[:-1] + "X\n" + b), (3, b + "\n" + c), (4, c[1:] + "\ntail"), (5, "tail"), (6, "apart"), (None, "nothing\nhere"), (8, "here")]
    got = report(spark, rows, tmp_path)
    assert {d: r.class_id for d, r in got.items()} == {1: 1, 2: 1, 3: 1, 4: 1, 5: 1, 6: 6, None: 8, 8: 8}
    crowd = [(10 + i, f"variant {chr(97 + i % 26) * (1 + i // 26)} of one very common line") for i in range(60)]
    found = {r.doc_id: r.class_id for r in lines.line_report(frame(spark, crowd), hot=0, short=True, whole=True).collect()}
    near = {r.doc_id: r.class_id for r in lines.line_report(frame(spark, crowd), short=True, whole=True).collect()}
    assert found == near and len(set(found.values())) < 60


def test_many_lines_of_one_document(spark):
    n = 20_000
    text = "\n".join("the same line again and again" if i % 2 else f"{i:x} {i * 7919 % 65537} own words" for i in range(n))
    (row,) = lines.without_repeats(frame(spark, [(1, text)]), short=True).collect()
    assert row.text.split("\n").count("the same line again and again") == 1
    first = text.split("\n")[0]
    assert row.text.startswith(first) and row.text.count("\n") < n // 2 + 1
