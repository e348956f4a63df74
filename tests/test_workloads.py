"""Workloads on slices with answers that were found by enumeration or signed sums, outside the engine."""

from __future__ import annotations

import pytest
from pyspark.sql import functions as F

from uncertain_agg.operators import closed_form, distributed
from uncertain_agg.operators.frame import AnnotatedFrame, compare
from uncertain_agg.plans.hierarchy import tractability
from uncertain_agg.sources.tables import with_p, with_tid
from uncertain_agg.workloads import catalogue, metrics


def side(f: AnnotatedFrame, name: str) -> AnnotatedFrame:
    return f.where(F.col("segment") == name).select("l_quantity").agg(**{name.lower(): ("SUM", "l_quantity")})


@pytest.mark.parametrize(("where", "a", "b", "want"), [("l_partkey < 5", "FURNITURE", "HOUSEHOLD", 0.492992), ("l_partkey < 5", "AUTOMOBILE", "BUILDING", 0.912612), ("l_partkey = 0", "AUTOMOBILE", "BUILDING", 0.832862)])
def test_side_capacity(spark, small, where, a, b, want):
    f = catalogue.candidates(spark, small, where)
    got = compare(side(f, a), a.lower(), ">=", side(f, b), b.lower()).confidence().first().confidence
    assert abs(got - want) < 1e-6
    share = lambda name: F.sum(F.when(F.col("segment") == name, F.col("share")).otherwise(0.0))
    rows = catalogue.candidate_shares(spark, small, where).groupBy("tid").agg(F.first("l_quantity").alias("v"), share(a).alias("plus"), share(b).alias("minus"))
    for part_terms in (7, 4096):
        vector = closed_form.signed_vector(rows, "v", "plus", "minus", part_terms).first()
        assert abs(sum(m for i, m in enumerate(vector.masses) if i + vector.low >= 0) - want) < 1e-6


def test_min_le_count(spark, small):
    part, customer, orders = with_p(spark, small, "part").where("p_partkey < 8"), with_p(spark, small, "customer").where("c_custkey < 12"), with_p(spark, small, "orders").where("o_custkey < 12")
    inner = orders.select(F.col("o_custkey").alias("c_custkey"), "p")
    count = closed_form.convolve_all(closed_form.mixture_count(customer.select("c_custkey", "p"), inner, "c_custkey"), fan=4)
    assert abs(closed_form.compare_frames(closed_form.minmax_pmf(part, [], "p_size"), "<=", count).first().prob - 0.979685) < 1e-6
    least = AnnotatedFrame.independent(with_tid(part, "part")).select("p_size").agg(low=("MIN", "p_size"))
    n = AnnotatedFrame.independent(with_tid(customer, "customer")).select("c_custkey").join(AnnotatedFrame.independent(with_tid(orders, "orders")).select("o_custkey").alias(c_custkey="o_custkey"), ["c_custkey"]).agg(n=("COUNT", None))
    assert abs(compare(least, "low", "<=", n, "n").confidence().first().confidence - 0.979685) < 1e-6


def test_branching_over_tasks(spark, small):
    c = AnnotatedFrame.independent(with_tid(with_p(spark, small, "customer").where("c_custkey < 25"), "customer")).select("c_custkey", "c_nationkey")
    o = AnnotatedFrame.independent(with_tid(with_p(spark, small, "orders").where("o_custkey < 25"), "orders")).select("o_custkey").alias(c_custkey="o_custkey")
    f = c.join(o, ["c_custkey"]).group_by("c_nationkey").agg(n=("COUNT", None))
    waves = distributed.waves(f, "n", ["c_nationkey"], max_nodes=60, branches=8)
    worst = metrics.accuracy(waves, f.distribution("n"), ["c_nationkey"]).agg(F.max("max_error"), F.max("lost_mass")).first()
    assert max(worst) < 1e-12


def test_growth_is_linear_for_whole_numbers(spark, small):
    rows = {r.n: (r.whole_support, r.real_support) for r in catalogue.QUERIES["pmf_growth"](spark, small).collect()}
    assert [rows[n][0] for n in (4, 8, 12, 16)] == [15, 81, 291, 413] and [rows[n][1] for n in (4, 8, 12, 16)] == [16, 256, 4096, 65536]
    assert metrics.growth([(2, 4.0), (4, 16.0), (8, 64.0)]) == pytest.approx(2.0)


def test_verdicts_of_orders():
    assert not tractability(catalogue.order_query([("1", "fA sF q0", False), ("2", "fA sF q1", False), ("3", "fB sF q0", True)])).tractable
    assert tractability(catalogue.order_query([("1", "fA sO q0", False), ("2", "fA sO q0", False), ("3", "fB sO q1", True)])).tractable
    assert not tractability(catalogue.order_query([("1", "fA sO q0", False), ("1", "fA sO q0", True)])).tractable  # a table twice
    crossing = [("1", "fA sO q0"), ("2", "fA sF q0"), ("3", "fB sO q1")]  # the status crosses the flag, and is in the head of the whole alone
    assert tractability(catalogue.order_query([(*a, False) for a in crossing])).tractable
    assert not tractability(catalogue.order_query([(*a, True) for a in crossing])).tractable


@pytest.mark.parametrize("name", ["hierarchy_verdicts", "gen_source", "exp_const", "exp_const_checked", "bound_and_work"])
def test_reads_lineitem(spark, tiny, name):
    assert any(f.endswith("lineitem.parquet") for f in catalogue.QUERIES[name](spark, tiny).inputFiles())


def test_named_verdicts():
    got = {name: tractability(q).tractable for name, q in catalogue.verdict_cases()}
    assert [n for n, t in got.items() if not t] == ["chain", "self-join", "nested chain"] and len(got) == 9
