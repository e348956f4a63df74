"""Near copies of the pipeline against all pairs of shingle sets."""

from __future__ import annotations

import random

import corpus_pipeline

from tests.llm import brute
from tests.llm.test_operators import frame
from uncertain_agg.llm import shingles


def kept(rows, width=5, least=0.8):
    sets = []
    for _, t in rows:
        w = brute.blank_words(brute.lower(t))
        sets.append({tuple(w[i : i + width]) for i in range(max(1, len(w) - width + 1))})
    root = list(range(len(rows)))

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i in range(len(rows)):
        for j in range(i):
            both = len(sets[i] & sets[j])
            if both >= least * (len(sets[i]) + len(sets[j]) - both):
                root[find(i)] = find(j)
    best = {}
    for i, (d, _) in enumerate(rows):
        best[find(i)] = min(best.get(find(i), d), d)
    return sorted((d, t) for i, (d, t) in enumerate(rows) if best[find(i)] == d)


def test_copies_beyond_two_bits_go(spark):
    rng, rows = random.Random(6), []
    for family in range(12):
        base = [f"w{rng.randint(0, 3000)}" for _ in range(rng.randint(60, 200))]
        for version in range(8):
            words = list(base)
            for _ in range(rng.randint(0, 4)):
                words[rng.randrange(len(words))] = f"new{rng.randint(0, 999)}"
            rows.append((family * 100 + version, " ".join(words)))
    rows += [(5000, ""), (5001, " \n"), (5002, "Only three words"), (5003, "only three words"), (5004, "only four words here")]
    want = kept(rows)
    got = corpus_pipeline.drop_near_copies(spark, frame(spark, rows), "")
    assert sorted((r.doc_id, r.text) for r in got.collect()) == want
    old = brute.components([(d, brute.fingerprint(t)) for d, t in rows])
    assert len(want) < sum(d == c for d, _, c in old)


def test_repeated_rows_and_no_ids(spark):
    text = " ".join(map(str, range(50)))
    rows = [(None, text), (7, text), (7, text), (9, text + " x"), (None, "another one")]
    got = corpus_pipeline.drop_near_copies(spark, frame(spark, rows), "")
    assert sorted(((r.doc_id, r.text) for r in got.collect()), key=repr) == [(7, text), (None, "another one")]
    assert corpus_pipeline.drop_near_copies(spark, frame(spark, []), "").collect() == []


def test_fingerprints_link_too(spark, monkeypatch):
    """Texts within two bits are one component although none of their five-word shingles agree."""
    a, b, c = (" ".join(f"{x}{i}" for i in range(40)) for x in "abc")
    prints = {a: 0b1011, b: 0b1000, c: 1 << 40 | 1 << 50 | 1 << 60}
    signed = shingles.signatures(frame(spark, [(1, a), (2, b), (3, c)]), 5).select("doc_id", "own", "node", "keys")
    fps = spark.createDataFrame([(1, prints[a]), (2, prints[b]), (3, prints[c])], "doc_id long, fp long")
    monkeypatch.setattr(shingles, "signatures", lambda docs, width: signed.join(fps, "doc_id").select("doc_id", "own", "node", "fp", "keys"))
    got = shingles.keep_one(frame(spark, [(1, a), (2, b), (3, c)])).collect()
    assert sorted(r.doc_id for r in got) == [1, 3]
