"""What is asked of rows that are variables of their own goes around expressions, with the same rows."""

from __future__ import annotations

import numpy as np
import pytest
from pyspark.sql import functions as F

from uncertain_agg.functions.pmf import BudgetExceeded, grid_of_terms
from uncertain_agg.operators import baselines, closed_form, distributed
from uncertain_agg.operators.frame import ANN, PROB, AnnotatedFrame
from uncertain_agg.workloads import catalogue

ROWS = [("a", 3, 0.5, 1), ("a", 3, 0.25, 2), ("a", 7, 0.4, 3), ("a", 9, 1.0, 4), ("b", 2, 0.3, 5), ("b", -4, 0.6, 6), ("c", 8, 0.0, 7), (None, 1, 0.2, 8), (None, 5, 0.9, 9)]


def frame(spark, rows=ROWS):
    return AnnotatedFrame.independent(spark.createDataFrame(rows, "k string, v long, p double, tid long")).select("k", "v")


def by_kernel(f):
    """The same without what leads to closed forms."""
    return AnnotatedFrame(f.bare, f.wsums, f.semiring)


def seen(df):
    return sorted(((*r[:-1], round(r[-1], 9)) for r in df.collect() if r[-1] > 1e-12), key=repr)


@pytest.fixture
def no_kernel(monkeypatch):
    def never(*_):
        raise AssertionError("expressions are compiled")

    monkeypatch.setattr(AnnotatedFrame, "_kernel", never)


def test_min_and_max(spark):
    f = frame(spark).group_by("k").agg(low=("MIN", "v"), high=("MAX", "v"))
    assert seen(f.joint()) == seen(by_kernel(f).joint())
    g = frame(spark).group_by("k").agg(high=("MAX", "v"), low=("MIN", "v"))
    assert seen(g.joint()) == seen(by_kernel(g).joint()) and g.joint().columns == ["k", "high", "low", "present", "prob"]


def test_min_and_max_makes_no_expressions(spark, no_kernel):
    assert frame(spark).group_by("k").agg(low=("MIN", "v"), high=("MAX", "v")).joint().count()


def test_bounds(spark):
    """Groups of one leaf by closed forms, longer ones expanded: the same rows as by expressions alone."""
    rows = [*ROWS, *((None, v, p, 10 + v) for v, p in ((2, 1.0), (6, 0.5))), *(("long", v % 5, 0.3 + v / 100, 100 + v) for v in range(24))]
    for monoid in ("SUM", "COUNT"):
        f = frame(spark, rows).group_by("k").agg(x=(monoid, "v" if monoid == "SUM" else None))
        order = lambda df: sorted(((r.k, r.val, r.steps, round(r.lower, 9), round(r.upper, 9)) for r in df.collect() if r.upper > 1e-12), key=repr)
        got = order(f.bounds("x", 0.05))
        assert got == order(by_kernel(f).bounds("x", 0.05))
        assert {k for k, _, steps, *_ in got if steps > 1} == {"long"}
        met = f.bounded_distribution("x", 0.05)
        assert seen(met.select("k", "val", "prob")) == seen(f.distribution("x"))
        limits = {(k, v): (lower, upper) for k, v, _, lower, upper in got}
        for r in met.where("prob > 1e-12").collect():
            assert r.lower - 1e-9 <= r.prob <= r.upper + 1e-9
            assert (round(r.lower, 9), round(r.upper, 9)) == limits.get((r.k, r.val), (0.0, round(r.upper, 9)))


def test_bounds_of_small_groups_make_no_expressions(spark, no_kernel):
    assert frame(spark).group_by("k").agg(x=("SUM", "v")).bounds("x").count()


@pytest.mark.parametrize("theta", ["=", "<>", "<", "<=", ">", ">="])
def test_holds(spark, theta):
    f = frame(spark).group_by("k").agg(total=("SUM", "v"))
    for c in (-5, -4, 0, 6, 40):
        assert seen(f.holds("total", theta, c)) == seen(by_kernel(f).holds("total", theta, c))


def test_holds_up_to_a_constant(spark):
    f = frame(spark, [r for r in ROWS if r[1] >= 0]).group_by("k").agg(total=("SUM", "v"))
    for c in (0, 3, 9, 100):
        want = seen(by_kernel(f).holds("total", "<=", c))
        assert seen(f.holds("total", "<=", c)) == want
        rows = f.origin[0].df
        assert seen(closed_form.sum_at_most(rows, ["k"], "v", c, PROB, most_terms=1)) == want


def test_holds_makes_no_expressions(spark, no_kernel):
    assert frame(spark).group_by("k").agg(total=("SUM", "v")).holds("total", "<=", 3).count() == 4


def test_alternatives_know_their_probability(spark, no_kernel):
    rows = spark.createDataFrame([(1, "x", 0.25), (1, "y", 0.5), (2, "x", 0.1)], "block long, name string, p double")
    got = AnnotatedFrame.alternatives(rows, ["block"], "p", ["name"]).select("block", "name").confidence()
    assert sorted(map(tuple, got.collect())) == [(1, "x", 0.25), (1, "y", 0.5), (2, "x", 0.1)]


def test_alternatives_beyond_one_are_refused(spark):
    rows = spark.createDataFrame([(1, "x", 0.7), (1, "y", 0.5)], "block long, name string, p double")
    with pytest.raises(Exception, match="no distribution"):
        AnnotatedFrame.alternatives(rows, ["block"], "p", ["name"]).select("name").confidence().collect()


def test_influences_on_presence(spark):
    f = frame(spark).project(["k"])
    want = by_kernel(f).presence_influences()
    assert seen(f.presence_influences()) == seen(want)


def test_influences_make_no_expressions(spark, no_kernel):
    assert frame(spark).project(["k"]).presence_influences().count() == len(ROWS)


def test_large_sides_intersect(spark):
    make = lambda n, base: AnnotatedFrame.independent(spark.range(n).select((F.col("id") % 3).alias("k"), F.lit(0.0001).alias("p"), (F.col("id") + base).alias("tid"))).select("k")
    got = make(60_000, 0).intersect(make(30_000, 1_000_000)).confidence().collect()
    want = (1 - 0.9999**20_000) * (1 - 0.9999**10_000)
    assert len(got) == 3 and all(abs(r.confidence - want) < 1e-9 for r in got)
    both = make(6, 0)
    shared = {r.k: r.confidence for r in both.intersect(both).confidence().collect()}
    assert all(abs(p - (1 - 0.9999**2)) < 1e-9 for p in shared.values())  # one variable on both sides counts once


def test_worlds_of_seventeen_rows(spark):
    rows = spark.range(17).select(F.lit(1).alias("k"), F.col("id").alias("v"), F.lit(0.5).alias("p"))
    got = baselines.worldsplit_agg(rows, ["k"], "v", "SUM")
    one = got.agg(F.count("*").alias("n"), F.countDistinct("world").alias("w"), F.max("world").alias("most"), F.sum("prob").alias("mass"), F.max("val").alias("top")).first()
    assert tuple(one) == (1 << 17, 1 << 17, (1 << 17) - 1, 1.0, 136)


def test_conditions_on_large_groups(spark):
    small = spark.createDataFrame([("a", 1, 0, 0.5), ("a", 1, 1, 0.25), ("a", 0, 2, 0.4), ("b", 2, 1, 0.3)], "k string, v long, g long, p double")
    f = AnnotatedFrame.independent(small.withColumn("tid", F.monotonically_increasing_id())).group_by("k").agg(t=("SUM", "v"), q=("SUM", "g"))
    from uncertain_agg.functions import expr as E

    ready = AnnotatedFrame(f.df.select("k", "t", E.cond(F.col("q"), ">=", E.const(1)).alias("good"), ANN), {"t": "SUM", "good": "COND"})
    assert seen(closed_form.conditioned_pmf(small, ["k"], "v", "g")) == seen(ready.given("t", "good"))
    large = spark.range(60_000).select(F.lit("x").alias("k"), (F.col("id") % 2).alias("v"), (F.col("id") % 3 == 0).cast("long").alias("g"), (F.col("id") % 89 / 100 + 0.05).alias("p"))
    mass, mean = closed_form.conditioned_pmf(large, ["k"], "v", "g").agg(F.sum("prob"), F.sum(F.col("prob") * F.col("val"))).first()
    assert abs(mass - 1) < 1e-9 and abs(mean - large.agg(F.sum(F.col("v") * F.col("p"))).first()[0]) < 1e-3
    assert PROB


def test_long_supports_are_windows():
    """A vector beyond the bound keeps the window around its mean: the same masses there, nothing that counts outside."""
    rng = np.random.default_rng(8)
    values, p = rng.integers(-3, 40, 900), rng.uniform(0, 1, 900)
    down, counts = rng.uniform(0, 1, 900) * (1 - p), rng.integers(1, 9, 900)
    for less in (None, down):
        low, whole = grid_of_terms(values, p, 20_000_000, counts, less)
        at, part = grid_of_terms(values, p, len(whole) // 2, counts, less)
        assert len(part) < len(whole) // 2 and at > low
        assert np.abs(whole[at - low : at - low + len(part)] - part).max() < 1e-15 and abs(part.sum() - 1) < 1e-11
    with pytest.raises(BudgetExceeded):
        grid_of_terms(values, p, 5000, counts)


def test_parts_meet_in_windows(spark):
    df = spark.range(6000).select((F.col("id") % 50 + 1).alias("v"), ((F.col("id") * 37 % 99 + 1) / 100).alias("p"))
    whole = {r.val: r.prob for r in closed_form.sum_pmf(df, [], "v").where("prob > 1e-12").collect()}
    part = {r.val: r.prob for r in closed_form.sum_pmf(df, [], "v", part_terms=400, max_support=80_000).where("prob > 1e-12").collect()}
    assert len(whole) > 1000 and max(abs(whole.get(v, 0) - part.get(v, 0)) for v in {*whole, *part}) < 1e-14


def test_waves_of_components(spark):
    """Components branch apart, below any budget of a task, and meet in the group's distribution."""
    one = AnnotatedFrame.independent(spark.createDataFrame([(g, k, 0.3 + k / 20, 100 * k + ord(g)) for g in "ab" for k in range(6)], "g string, k long, p double, tid long")).select("g", "k")
    two = AnnotatedFrame.independent(spark.createDataFrame([(i % 6, 3 + i, 0.1 + i / 30, 5000 + i) for i in range(20)], "k long, v long, p double, tid long")).select("k", "v")
    joined = one.join(two, ["k"])
    want = seen(joined.group_by("g").agg(x=("SUM", "v")).distribution("x"))
    for limits in ({}, {"max_nodes": 3, "branches": 4}):
        assert seen(distributed.component_waves(distributed.long_terms(joined, ["g"], "SUM", "v"), ["g"], "SUM", **limits)) == want


def test_shared_multiplicities(spark, tiny):
    """Items that share a supplier's multiplicity: no expressions, and the same rows as by annotated tables."""
    got = catalogue.QUERIES["union_join_items"](spark, tiny)
    assert "Python" not in got._jdf.queryExecution().toString() and "Arrow" not in got._jdf.queryExecution().toString()
    assert seen(got) == seen(catalogue.union_join_items_annotated(spark, tiny))
