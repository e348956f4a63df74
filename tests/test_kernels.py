"""Algebra, distributions and trees against their definitions."""

from __future__ import annotations

import random

import numpy as np
import pytest

from uncertain_agg.functions import dtree as D
from uncertain_agg.functions import expr as E
from uncertain_agg.functions import pmf as P
from uncertain_agg.functions.algebra import BOOLEAN, COUNT, MAX, MIN, MONOIDS, NATURAL, PROD, SUM, UnlawfulPair, laws, pair, register_monoid, register_semiring
from uncertain_agg.functions.pmf import BudgetExceeded, Pmf, binomial, grid_of_terms
from uncertain_agg.sources import generator


def random_pmf(rng, n=6, low=-3, high=9):
    values = rng.choice(np.arange(low, high), size=rng.integers(1, n), replace=False)
    masses = rng.random(len(values))
    return Pmf.of(zip(values.tolist(), (masses / masses.sum()).tolist()))


def loops(p, q, op):
    out = {}
    for a, x in p.items():
        for b, y in q.items():
            out[op(a, b)] = out.get(op(a, b), 0) + x * y
    return out


def close(p, want):
    got = dict(p.items())
    return all(abs(got.get(k, 0) - want.get(k, 0)) < 1e-12 for k in got.keys() | want.keys())


def test_laws():
    for m in (SUM, COUNT, MIN, MAX, PROD):
        assert all(ok for _, ok in laws(NATURAL, m)), m.name
    for m in (MIN, MAX):
        assert all(ok for _, ok in laws(BOOLEAN, m))
    assert dict(laws(BOOLEAN, SUM))["action of a sum of scalars"] is False
    with pytest.raises(UnlawfulPair):
        pair(BOOLEAN, SUM)
    assert pair(BOOLEAN, SUM, allow_unlawful=True)(1, 17) == 17
    own = register_semiring("tropical", np.minimum, lambda a, b: a + b, 1 << 40, 0)
    assert all(ok for law, ok in laws(own) if "annihilates" not in law)
    assert all(ok for _, ok in laws(NATURAL, register_monoid("BOUNDED", lambda a, b: np.minimum(a, b), 1 << 62, True)))


def test_convolutions():
    rng = np.random.default_rng(42)
    for _ in range(200):
        p, q, r = (random_pmf(rng) for _ in range(3))
        assert close(P.add(p, q), loops(p, q, lambda a, b: a + b))
        assert close(P.multiply(p, q), loops(p, q, lambda a, b: a * b))
        assert close(P.least(p, q), loops(p, q, min))
        assert close(P.greatest(p, q), loops(p, q, max))
        for theta in P.THETAS:
            assert abs(P.compare(p, theta, q) - loops(p, q, lambda a, b: P.holds(a, theta, b)).get(True, 0)) < 1e-12
        assert abs(P.add(p, q).masses.sum() - 1) < 1e-12
        assert close(P.add(P.add(p, q), r), dict(P.add(p, P.add(q, r)).items()))
        assert close(P.by_pairs(p, q, PROD.plus), loops(p, q, lambda a, b: a * b))


def test_boolean_closed_forms():
    p, q = Pmf.bernoulli(0.3), Pmf.bernoulli(0.6)
    assert close(P.either(p, q), {0: 0.28, 1: 0.72})
    assert close(P.both(p, q), {0: 0.82, 1: 0.18})
    half = Pmf.bernoulli(0.5)
    assert close(P.either(half, half), {0: 0.25, 1: 0.75})
    assert close(P.add(half, half), {0: 0.25, 1: 0.5, 2: 0.25})


def test_fft_is_exact_enough():
    rng = np.random.default_rng(1)
    a, b = rng.random(3000), rng.random(2500)
    a, b = a / a.sum(), b / b.sum()
    assert np.abs(P.grid_convolve(a, b) - np.convolve(a, b)).max() < 1e-12


def test_caps_and_statistics():
    p = Pmf.of([(0, 0.2), (3, 0.3), (9, 0.5)])
    assert P.capped(p, 4).items() == [(0, 0.2), (3, 0.3), (5, 0.5)]
    assert abs(p.mean() - 5.4) < 1e-12 and abs(p.tail(3) - 0.8) < 1e-12 and p.quantile(0.5) == 3
    low, masses = P.grid_of_terms(np.array([2, -3, 5]), np.array([0.5, 0.25, 1.0]))
    want = P.many([Pmf.of([(0, 0.5), (2, 0.5)]), Pmf.of([(0, 0.75), (-3, 0.25)]), Pmf.point(5)], SUM)
    assert close(Pmf.of([(low + i, m) for i, m in enumerate(masses.tolist()) if m]), dict(want.items()))
    with pytest.raises(P.BudgetExceeded):
        P.grid_of_terms(np.array([1 << 40]), np.array([0.5]))


class Maker:
    def __init__(self, seed):
        self.rng = random.Random(seed)
        self.laws = {i: Pmf.bernoulli(self.rng.random()) if self.rng.random() < 0.7 else Pmf.of([(0, 0.2), (1, 0.3), (2, 0.5)]) for i in range(1, 7)}

    def presence(self, depth):
        if depth == 0 or self.rng.random() < 0.3:
            return ("v", self.rng.randint(1, 6))
        kids = [self.presence(depth - 1) for _ in range(self.rng.randint(2, 3))]
        return E.plus(kids) if self.rng.random() < 0.5 else E.product(kids)

    def total(self, m):
        low, high = (0, 1) if m == "PROD" else (1, 1) if m == "COUNT" else (-2, 5)
        return E.msum(m, [("a", m, self.presence(2), self.rng.randint(low, high)) for _ in range(self.rng.randint(1, 4))])

    def any(self):
        m = self.rng.choice(["SUM", "MIN", "MAX", "COUNT", "PROD"])
        e = self.total(m)
        if self.rng.random() < 0.5:
            e = ("?", self.rng.choice(P.THETAS), e, self.rng.choice([("c", self.rng.randint(0, 6)), self.total(m)]))
        return e


@pytest.mark.parametrize("seed", range(8))
def test_trees_are_the_definition(seed):
    for i in range(60):
        m = Maker(seed * 1000 + i)
        e = m.any()
        want = {k[0]: p for k, p in D.enumerate_pmf((e,), m.laws).items()}
        full, plain = D.Compiler(m.laws), D.Compiler(m.laws, rules=frozenset())
        assert close(full.distribution(e), want) and close(plain.distribution(e), want)
        lower, open_mass, _ = D.approximate(e, m.laws, 0.0, leaf_nodes=3)
        assert open_mass < 1e-9 and all(abs(lower.get(k, 0) - p) < 1e-9 for k, p in want.items())
        lower, open_mass, _ = D.approximate(e, m.laws, 0.3, leaf_nodes=3)
        assert all(lower.get(k, 0) - 1e-9 <= p <= lower.get(k, 0) + open_mass + 1e-9 for k, p in want.items())
        e2 = ("?", "<>", E.plus([m.presence(1), m.presence(2)]), ("c", 0))
        both, truth = D.joint((e, e2), m.laws), D.enumerate_pmf((e, e2), m.laws)
        assert all(abs(both.get(k, 0) - truth.get(k, 0)) < 1e-9 for k in both.keys() | truth.keys())
        there = sum(p for k, p in truth.items() if k[1])
        if there > 0:
            given = D.condition(e, e2, m.laws)
            assert all(abs(given.get(k[0], 0) - p / there) < 1e-9 for k, p in truth.items() if k[1])


@pytest.mark.parametrize("seed", range(4))
def test_boolean_trees(seed):
    for i in range(40):
        m = Maker(seed * 77 + i)
        m.laws = {k: Pmf.bernoulli(0.1 * k) for k in m.laws}
        e = m.total(m.rng.choice(["MIN", "MAX"]))
        assert close(D.Compiler(m.laws, BOOLEAN).distribution(e), {k[0]: p for k, p in D.enumerate_pmf((e,), m.laws, boolean=True).items()})


def test_worked_branching():
    laws_ = {i: Pmf.bernoulli(0.5) for i in (1, 2, 3)}
    a, b, c = (("v", i) for i in (1, 2, 3))
    e = E.msum("SUM", [("a", "SUM", E.product([a, E.plus([b, c])]), 10), ("a", "SUM", c, 20)])
    comp = D.Compiler(laws_)
    tree = comp.compile(e)
    assert tree.kind == "mutex" and tree.data[0] == 3
    assert close(comp.evaluate(tree), {0: 3 / 8, 10: 1 / 8, 20: 1 / 4, 30: 1 / 8, 40: 1 / 8})
    rows = D.export(tree)
    assert rows[0]["parent"] is None and {r["weight"] for r in rows if r["parent"] == 0} == {0.5}
    assert D.influence(e, laws_, 3) > D.influence(e, laws_, 2) > 0


def test_rules_save_nodes():
    laws_ = {i: Pmf.bernoulli(0.5) for i in range(12)}
    e = E.msum("COUNT", [("a", "COUNT", ("v", i), 1) for i in range(12)])
    full, plain = D.Compiler(laws_), D.Compiler(laws_, rules=frozenset())
    assert close(full.distribution(e), dict(plain.distribution(e).items()))
    assert full.nodes < plain.nodes
    with pytest.raises(P.BudgetExceeded):
        D.Compiler(laws_, rules=frozenset(), max_nodes=10).compile(e)


def test_capped_comparison_keeps_supports_short():
    laws_ = {i: Pmf.bernoulli(0.5) for i in range(200)}
    e = ("?", "<=", E.msum("SUM", [("a", "SUM", ("v", i), 50) for i in range(200)]), ("c", 100))
    comp = D.Compiler(laws_)
    p = dict(comp.distribution(e).items())[1]
    assert abs(p - (1 + 200 + 200 * 199 / 2) / 2.0**200) < 1e-60


def test_sampling_is_close_and_repeatable():
    m = Maker(5)
    e = m.total("SUM")
    want = {k[0]: p for k, p in D.enumerate_pmf((e,), m.laws).items()}
    got = D.sample(e, m.laws, 4000, 1)
    assert got == D.sample(e, m.laws, 4000, 1)
    assert all(abs(got.get(k, 0) - p) < 0.05 for k, p in want.items())


def test_impossible_condition():
    laws_ = {1: Pmf.bernoulli(0.5)}
    with pytest.raises(D.ImpossibleCondition):
        D.condition(("v", 1), ("?", ">", ("v", 1), ("c", 5)), laws_)


def test_monoids_registered():
    assert {"SUM", "COUNT", "MIN", "MAX", "PROD"} <= MONOIDS.keys()


def test_all_worlds_at_once():
    """Subset sums and minima, elimination and compilation agree; so do few and many bits done at once."""
    for monoid in ("SUM", "COUNT", "MIN", "MAX"):
        for seed in range(3):
            e, laws = generator.expression(seed, generator.Shape(9, 25, 0, 3, 3, 40, monoid))
            want = dict(D.Compiler(laws).distribution(e[2]).items())
            found = [D.lattice_pmf(e[2], laws), D.lattice_pmf(e[2], laws, low_bits=4)]
            if monoid in ("MIN", "MAX"):
                found.append(D.extreme_pmf(e[2], laws))
            for pmf in found:
                got = dict(pmf.items())
                assert all(abs(got.get(v, 0.0) - want.get(v, 0.0)) < 1e-12 for v in got.keys() | want.keys())


def test_elimination_beyond_enumeration():
    """A chain of 60 variables of which no two neighbours may be there: a linear recurrence gives the same."""
    p = 0.3
    none = D.absence_by_elimination({frozenset((i, i + 1)) for i in range(59)}, dict.fromkeys(range(60), p))
    off, on = 1 - p, p
    for _ in range(59):
        off, on = (off + on) * (1 - p), off * p
    assert abs(none - off - on) < 1e-12
    with pytest.raises(BudgetExceeded):
        D.absence_by_elimination({frozenset((i, j)) for i in range(30) for j in range(i)}, dict.fromkeys(range(30), p), widest=10)


def test_draws_are_plain_arithmetic():
    import duckdb

    got = duckdb.sql(f"SELECT s, t, {generator.draw_sql('s', '1', 't', '2', '0')} FROM (SELECT unnest(range(5)) AS s) a, (SELECT unnest(range(7)) AS t) b").fetchall()
    assert all(x == generator.draw(s, 1, t, 2, 0) for s, t, x in got) and len({x for *_, x in got}) == 35


def test_grid_of_repeated_signed_terms():
    """Counted terms of both signs against all worlds of them."""
    from itertools import product as worlds

    law = [(3, 0.2, 0.5, 2), (-2, 0.4, 0.1, 1), (0, 0.3, 0.3, 3), (5, 0.0, 1.0, 1), (1, 1.0, 0.0, 2)]
    v, up, down, n = (np.array(x) for x in zip(*law))
    low, masses = grid_of_terms(v, up, counts=n, down=down)
    want = {}
    terms = [(a, b, c) for a, b, c, k in law for _ in range(k)]
    for steps in worlds((1, 0, -1), repeat=len(terms)):
        mass, total = 1.0, 0
        for s, (a, b, c) in zip(steps, terms):
            mass *= b if s > 0 else c if s < 0 else 1 - b - c
            total += s * a
        want[total] = want.get(total, 0.0) + mass
    assert all(abs(masses[k - low] - p) < 1e-12 for k, p in want.items() if p > 0)
    assert abs(binomial(1000, 0.3).sum() - 1) < 1e-12 and abs(binomial(1000, 0.3) @ np.arange(1001) - 300) < 1e-9


def test_joint_of_capped_sums():
    laws = {i: Pmf.bernoulli(0.3 + 0.001 * i) for i in range(200)}
    total = E.msum("SUM", [("a", "SUM", ("v", i), 1 + i % 3) for i in range(200)])
    some = ("?", ">=", E.msum("SUM", [("a", "SUM", ("v", i), 1) for i in range(0, 200, 9)]), ("c", 3))
    both = D.joint((total, some), laws)
    alone = dict(D.Compiler(laws).distribution(total).items())
    seen = {}
    for (v, _), p in both.items():
        seen[v] = seen.get(v, 0.0) + p
    assert all(abs(seen.get(v, 0.0) - p) < 1e-12 for v, p in alone.items())
    assert abs(sum(p for (_, s), p in both.items() if s) - float(D.Compiler(laws).distribution(some).masses[-1])) < 1e-12
