"""Large groups of versions of one text: the same components as all pairs, without making the pairs."""

from __future__ import annotations

import random

import numpy as np

from tests.llm.test_operators import frame
from tests.llm.test_shingles import kept
from uncertain_agg.llm import shingles


def family(rng, base, n, most, cut=False):
    out = []
    for _ in range(n):
        words = list(base)
        for _ in range(rng.randint(0, most)):
            words[rng.randrange(len(words))] = f"new{rng.randint(0, 10**6)}"
        out.append(" ".join(words[: rng.randint(len(words) // 2, len(words))] if cut and rng.random() < 0.3 else words))
    return out


def crowd(seed, n):
    rng = random.Random(seed)
    word = lambda k: [f"w{rng.randint(0, 10**6)}" for _ in range(k)]
    base, passage = word(120), word(40)
    texts = family(rng, base, n, 9, cut=True)
    variant = base[:40] + word(40) + base[80:]  # a family within the family
    texts += family(rng, variant, n // 8, 5)
    texts += [" ".join(word(rng.randint(3, 60)) + passage + word(rng.randint(0, 5))) for _ in range(n // 4)]
    rng.shuffle(texts)
    return list(enumerate(texts))


def verified(monkeypatch):
    counts, plain = [], shingles._verified

    def counted(pairs, sets, least):
        counts.append(pairs.count())
        return plain(pairs, sets, least)

    monkeypatch.setattr(shingles, "_verified", counted)
    return counts


def only_sets(monkeypatch):
    monkeypatch.setattr(shingles, "print_links", lambda signed: signed.selectExpr("node AS a", "node AS b").where("a != b"))


def test_crowds_are_whole_and_make_few_pairs(spark, monkeypatch):
    only_sets(monkeypatch)
    counts, rows = verified(monkeypatch), crowd(3, 480)
    got = shingles.keep_one(frame(spark, rows)).collect()
    assert sorted((r.doc_id, r.text) for r in got) == kept(rows)
    assert sum(counts) < 8 * len(rows)


def test_crowds_within_crowds(spark, monkeypatch):
    """Frequent shingles outside the core are crowds again, down to pairs at the last level."""
    only_sets(monkeypatch)
    rows, links = crowd(4, 100), shingles.links
    monkeypatch.setattr(shingles, "LEVELS", 3)
    monkeypatch.setattr(shingles, "SHARE", 0.6)
    monkeypatch.setattr(shingles, "links", lambda *a: links(*a, hot=3))
    got = shingles.keep_one(frame(spark, rows)).collect()
    assert sorted((r.doc_id, r.text) for r in got) == kept(rows)


def labels(n, links):
    root = list(range(n))

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i, j in links:
        root[max(find(i), find(j))] = min(find(i), find(j))
    return [find(i) for i in range(n)]


def rows_of(rng, n, width=144):
    """Versions of a text that has all of the core: runs of five bits are off, as many shingles are its own."""
    bits = np.ones((n, width), bool)
    for row in bits:
        for _ in range(rng.integers(0, 8)):
            at = rng.integers(0, width - 5)
            row[at : at + 5] = False
    own = np.minimum(29, width - bits.sum(axis=1) + rng.integers(0, 3, n))
    return bits.sum(axis=1) + own, np.packbits(bits, axis=1), bits.astype(np.int64)


def test_core_links_are_those_of_all_pairs():
    rng = np.random.default_rng(5)
    for n in (1, 2, 150, 400):
        size, packed, bits = rows_of(rng, n)
        both = bits @ bits.T
        x, y = np.nonzero(both >= 0.8 * (size[:, None] + size[None] - both))
        assert labels(n, shingles.core_links(size, packed, 0.8)[0]) == labels(n, zip(x.tolist(), y.tolist(), strict=True))


def test_core_links_compare_less_than_the_square():
    rng = np.random.default_rng(6)
    few, many = (shingles.core_links(*rows_of(rng, n)[:2], 0.8)[1] for n in (2_000, 8_000))
    assert many < 8 * few


def test_first_shingles_of_similar_sets_meet():
    rng = np.random.default_rng(7)
    for _ in range(300):
        every = np.arange(1, 60, dtype=np.uint64)
        a = np.sort(rng.choice(every, rng.integers(5, 40), replace=False))
        b = np.union1d(rng.choice(a, max(1, len(a) - rng.integers(0, 4)), replace=False), rng.choice(every, rng.integers(0, 4)))
        core = np.sort(rng.choice(every, rng.integers(0, 50), replace=False))
        both = len(np.intersect1d(a, b))
        if both >= 0.8 * (len(a) + len(b) - both):
            (x, own), (y, others) = shingles.part(a, core, 0.8), shingles.part(b, core, 0.8)
            if not set(own.tolist()) & set(others.tolist()):
                within = np.bitwise_count(np.frombuffer(x, np.uint8) & np.frombuffer(y, np.uint8)).sum()
                assert within == both
