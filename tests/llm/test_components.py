"""Few edges are settled in one task, others in rounds: the same rows."""

from __future__ import annotations

import random

import pytest

from uncertain_agg.llm import common, toxicity


@pytest.mark.parametrize("few", [0, 1 << 20])
def test_both_ways(spark, few, monkeypatch):
    rng, n = random.Random(4), 300
    order = rng.sample(range(n), n)
    edges = [(order[i], order[i + 1]) for i in range(n - 1)] + [(5000, 5000 + i) for i in range(1, 90)] + [(-7, -9), (8, 8)]
    edges += [(rng.randint(6000, 6400), rng.randint(6000, 6400)) for _ in range(150)]
    written = []
    monkeypatch.setattr(common, "materialize", lambda df, name, real=common.materialize: (written.append(name), real(df, name))[1])
    got = sorted(map(tuple, common.components(spark.createDataFrame(edges, "a long, b long"), few=few).collect()))
    near: dict[int, set[int]] = {}
    for a, b in edges:
        near.setdefault(a, set()).add(b), near.setdefault(b, set()).add(a)
    want, seen = [], set()
    for x in sorted(near):
        todo = [] if x in seen else [x]
        while todo:
            if (y := todo.pop()) not in seen:
                seen.add(y)
                want += [(y, x)] if y != x else []
                todo += near[y]
    assert got == sorted(want)
    assert (len(written) == 2) == (few > 0)
    assert common.components(spark.createDataFrame([(3, 3)], "a long, b long"), few=few).collect() == []


def test_training_in_blocks(monkeypatch):
    import numpy as np

    rng = np.random.default_rng(1)
    n_sentences = rng.integers(0, 20, 400)
    sizes = rng.integers(0, 30, n_sentences.sum())
    given = rng.integers(0, 60, sizes.sum()), sizes, rng.integers(1, 3, len(sizes)), n_sentences, rng.integers(0, 2, 400), 60, 20
    whole = toxicity._train(*given)
    monkeypatch.setattr(toxicity, "BLOCK", 700)
    parts = toxicity._train(*given)
    assert np.allclose(whole["w"], parts["w"], rtol=0, atol=1e-9) and abs(whole["bias"] - parts["bias"]) < 1e-9
