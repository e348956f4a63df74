"""Annotated tables: homomorphism with plain runs, semantics, completeness, refusals."""

from __future__ import annotations

import random

import pytest
from pyspark.errors import PySparkException
from pyspark.sql import functions as F

from uncertain_agg.functions import expr as E
from uncertain_agg.operators import baselines, closed_form
from uncertain_agg.operators import frame as frame_module
from uncertain_agg.operators.frame import ANN, AnnotatedFrame, UnsupportedNegation, compare, nested
from uncertain_agg.plans import ir, strategy
from uncertain_agg.plans.hierarchy import Atom, Query
from uncertain_agg.sources import generator
from uncertain_agg.sources.tables import assert_unique, with_p, with_tid


def rows(spark, data, schema):
    return spark.createDataFrame(data, schema)


@pytest.fixture(scope="module")
def r(spark):
    return rows(spark, [("a", 1, 0.5, 1), ("a", 2, 0.5, 2), ("b", 3, 0.5, 3), ("b", 4, 0.5, 4)], "g string, v long, p double, tid long")


def test_grouped_sum(r):
    got = AnnotatedFrame.independent(r).select("g", "v").group_by("g").agg(x=("SUM", "v")).joint().collect()
    want = {("a", 0, False), ("a", 1, True), ("a", 2, True), ("a", 3, True), ("b", 0, False), ("b", 3, True), ("b", 4, True), ("b", 7, True)}
    assert {(x.g, x.x, x.present) for x in got} == want and all(abs(x.prob - 0.25) < 1e-12 for x in got)


def test_homomorphism(spark):
    """Evaluating expressions under a valuation is running the plain query on that world's tables."""
    rng = random.Random(3)
    left = [(k, v, 0.5, 100 + i) for i, (k, v) in enumerate([(1, 5), (1, 5), (2, 7), (3, 1)])]
    right = [(k, w, 0.5, 200 + i) for i, (k, w) in enumerate([(1, 2), (2, 3), (2, 4)])]
    a, b = rows(spark, left, "k long, v long, p double, tid long"), rows(spark, right, "k long, w long, p double, tid long")
    plan = lambda x, y: ir.Aggregate(ir.Join(ir.Project(x, ("k", "v")), y, ("k",)), ("k",), (("total", "SUM", "w"), ("n", "COUNT", None)))
    frame = ir.annotated(ir.rewrite(plan(ir.Scan(a), ir.Scan(b))))
    worlds = [{t: rng.choice([0, 1, 1]) for *_, t in left + right} for _ in range(12)]
    at = rows(spark, list(enumerate(worlds)), "world_id long, at map<long, long>")
    got = {(x.world_id, x.k, x.total, x.n) for x in frame.valuate(at).collect()}
    want = set()
    for i, w in enumerate(worlds):
        x, y = (ir.Scan(df.where(F.col("tid").isin([t for t, on in w.items() if on])), None) for df in (a, b))
        x, y = (ir.Scan(s.df.drop("p", "tid"), None) for s in (x, y))
        want |= {(i, o.k, o.total, o.n) for o in ir.plain(plan(x, y)).collect()}
    assert got == want


def test_certain_inputs_are_plain(spark, tiny):
    item = with_tid(with_p(spark, tiny, "lineitem").where("l_orderkey < 20").withColumn("p", F.lit(1.0)), "lineitem")
    got = AnnotatedFrame.independent(item).select("l_orderkey", "l_quantity").group_by("l_orderkey").agg(x=("SUM", "l_quantity"), m=("MIN", "l_quantity")).joint()
    plain = item.groupBy("l_orderkey").agg(F.sum("l_quantity").cast("long").alias("x"), F.min("l_quantity").cast("long").alias("m"))
    assert {(o.l_orderkey, o.x, o.m) for o in got.where("prob > 0.999 AND present").collect()} == {tuple(o) for o in plain.collect()}


def test_completeness(spark):
    one, two = rows(spark, [(1,), (1,), (2,)], "x long"), rows(spark, [(2,)], "x long")
    f = AnnotatedFrame.from_worlds([(one, 0.6), (two, 0.4)])
    back = {(w.world_prob, w.x, w.multiplicity) for w in f.to_worlds().collect()}
    assert back == {(0.6, 1, 2), (0.6, 2, 1), (0.4, 2, 1)}


def test_global_aggregate_of_nothing(spark, r):
    got = AnnotatedFrame.independent(r.where("v > 99")).agg(s=("SUM", "v"), m=("MIN", "v")).joint().collect()
    assert [(x.s, x.m, x.present, x.prob) for x in got] == [(0, None, True, 1.0)]


def test_minimum_of_nothing_is_not_small(spark, r):
    none = AnnotatedFrame.independent(r.where("v > 99")).agg(m=("MIN", "v"))
    some = AnnotatedFrame.independent(r).agg(n=("COUNT", None))
    assert compare(none, "m", "<=", some, "n").confidence().first().confidence == 0


def test_self_join_shares_variables(r):
    f = AnnotatedFrame.independent(r.where("g = 'a'")).select("g", "v")
    other = f.alias(w="v")
    got = {(x.v, x.w): x.confidence for x in f.join(other, ["g"]).confidence().collect()}
    assert abs(got[1, 1] - 0.5) < 1e-12 and abs(got[1, 2] - 0.25) < 1e-12


def test_value_zero_is_not_absence(spark):
    z = rows(spark, [("g", 0, 0.5, 1), ("g", 4, 0.5, 2)], "g string, v long, p double, tid long")
    got = {(x.x, x.present): x.prob for x in AnnotatedFrame.independent(z).select("g", "v").group_by("g").agg(x=("SUM", "v")).joint().collect()}
    assert got == {(0, False): 0.25, (0, True): 0.25, (4, True): 0.5}


def test_refusals(spark, r):
    f = AnnotatedFrame.independent(r)
    with pytest.raises(UnsupportedNegation):
        f.minus(f)
    with pytest.raises(PySparkException):
        AnnotatedFrame.independent(r.withColumn("p", F.lit(1.5))).confidence().collect()
    bad = r.withColumn("dist", F.array(F.struct(F.lit(0).cast("long").alias("val"), F.lit(0.5).alias("prob"))))
    with pytest.raises(PySparkException):
        AnnotatedFrame.multiplicity(bad, "dist").confidence().collect()
    with pytest.raises(ValueError):
        assert_unique(r.union(r))


def test_packed_limit(spark, monkeypatch):
    """Groups beyond a packed cell: refused where expressions are needed, exact where one aggregate is asked for."""
    monkeypatch.setattr(frame_module, "PACKED_MAX_TERMS", 10_000)
    many = spark.range(12_001).select(F.lit(1).alias("g"), (F.col("id") % 3).alias("v"), F.lit(0.5).alias("p"), F.col("id").alias("tid"))
    grouped = AnnotatedFrame.independent(many).select("g", "v").group_by("g").agg(x=("SUM", "v"), n=("COUNT", None), low=("MIN", "v"))
    with pytest.raises(PySparkException, match="closed forms"):
        grouped.joint().collect()
    for column, mean in (("x", 6000.0), ("n", 6000.5)):
        got = grouped.distribution(column).collect()
        assert abs(sum(r.prob for r in got) - 1) < 1e-9 and abs(sum(r.val * r.prob for r in got) - mean) < 1e-6
    assert [(r.val, round(r.prob, 12)) for r in grouped.distribution("low").collect() if r.prob > 1e-12] == [(0, 1.0)]
    merged = AnnotatedFrame.independent(many).select("g").project(["g"])
    assert merged.confidence().first().confidence == 1.0


def test_large_groups_that_share_variables(spark, monkeypatch):
    monkeypatch.setattr(frame_module, "LONG_FROM", 3)
    left = AnnotatedFrame.independent(rows(spark, [(k, 0.5, k) for k in range(4)], "k long, p double, tid long")).select("k")
    right = AnnotatedFrame.independent(rows(spark, [(1, i % 4, 0.5, 100 + i) for i in range(9)], "g long, k long, p double, tid long")).select("g", "k")
    f = left.join(right, ["k"]).group_by("g").agg(n=("COUNT", None))
    long = {r.val: r.prob for r in f.distribution("n").collect()}
    monkeypatch.setattr(frame_module, "LONG_FROM", 100)
    packed = {r.val: r.prob for r in f.distribution("n").collect()}
    assert long.keys() == packed.keys() and all(abs(long[v] - packed[v]) < 1e-12 for v in long)


def test_vectors_do_not_depend_on_the_order_of_rows(spark):
    """The same parts, hence the same bits, whatever task has which rows and however often it runs."""
    df = spark.range(3000).select((F.col("id") % 2).alias("g"), (F.col("id") % 37 - 5).alias("v"), ((F.col("id") * 7 % 89 + 1) / 100).alias("p"))
    one = {r.g: (r.low, r.masses) for r in closed_form.sum_vectors(df, ["g"], "v", part_terms=50).collect()}
    two = {r.g: (r.low, r.masses) for r in closed_form.sum_vectors(df.orderBy(F.desc("id")).repartition(7), ["g"], "v", part_terms=50).collect()}
    whole = {r.g: (r.low, r.masses) for r in closed_form.sum_vectors(df, ["g"], "v").collect()}
    assert one == two
    for g in (0, 1):
        assert one[g][0] == whole[g][0] and max(abs(a - b) for a, b in zip(one[g][1], whole[g][1], strict=True)) < 1e-12
        assert abs(sum(one[g][1]) - 1) < 1e-9
    empty = closed_form.aggregate_pmf(df.where("false"), [], "SUM", "v")
    assert [(r.val, r.prob) for r in empty.collect()] == [(0, 1.0)]
    assert [(r.val, r.prob) for r in closed_form.aggregate_pmf(df.where("false"), [], "MIN", "v").collect()] == [(None, 1.0)]


def test_strategies_that_run(spark):
    df = rows(spark, [(1, 3, 0.5, 1), (1, 4, 0.25, 2)], "g long, v long, p double, tid long")
    for name in ("vectors", "kernel"):
        got = strategy.run_independent(df, ["g"], "SUM", "v", strategy.Strategy(name, ""))
        assert {r.val: round(r.prob, 12) for r in got.collect()} == {0: 0.375, 3: 0.375, 4: 0.125, 7: 0.125}
    assert strategy.run_independent(df, ["g"], "SUM", "v", strategy.Strategy("plain", "")).collect()[0].val == 7
    assert "upper" in strategy.run_independent(df, ["g"], "SUM", "v", strategy.Strategy("bounds", "")).columns
    with pytest.raises(ValueError, match="no strategy"):
        strategy.run_independent(df, ["g"], "SUM", "v", strategy.Strategy("other", ""))


def test_worlds_are_counted_before_they_are_made(spark):
    df = AnnotatedFrame.independent(rows(spark, [(i, 0.5, i) for i in range(200)], "v long, p double, tid long"))
    with pytest.raises(RuntimeError, match="worlds"):
        df.select("v").to_worlds()


def test_alternatives_exclude_each_other(spark):
    choice = rows(spark, [(1, "x", 0.5), (1, "y", 0.3), (2, "x", 1.0)], "b long, v string, p double")
    f = AnnotatedFrame.alternatives(choice, ["b"], "p", ["v"])
    got = {(x.b, x.v): x.confidence for x in f.select("b", "v").confidence().collect()}
    assert {k: round(v, 12) for k, v in got.items()} == {(1, "x"): 0.5, (1, "y"): 0.3, (2, "x"): 1.0}
    both = f.where("b = 1").select("b").group_by("b").agg(n=("COUNT", None)).distribution("n")
    assert {x.val: round(x.prob, 12) for x in both.collect()} == {0: 0.2, 1: 0.8}


def test_closed_forms_agree_with_trees(spark, tiny):
    item = with_tid(with_p(spark, tiny, "lineitem").where("l_orderkey < 40"), "lineitem").cache()
    f = AnnotatedFrame.independent(item).select("l_orderkey", "l_quantity").group_by("l_orderkey")
    for kind, closed in (("MIN", closed_form.minmax_pmf(item, ["l_orderkey"], "l_quantity", "MIN")), ("SUM", closed_form.sum_pmf(item, ["l_orderkey"], "l_quantity", part_terms=2)), ("COUNT", closed_form.count_pmf(item, ["l_orderkey"], part_terms=1))):
        a = {(x.l_orderkey, x.val): x.prob for x in closed.collect()}
        b = {(x.l_orderkey, x.val): x.prob for x in f.agg(x=(kind, "l_quantity")).distribution("x").collect()}
        assert a.keys() == b.keys() and all(abs(a[k] - b[k]) < 1e-12 for k in a)
        assert all(abs(sum(p for k, p in a.items() if k[0] == g) - 1) < 1e-9 for g in {k[0] for k in a})


def test_partitions_do_not_matter(spark, tiny):
    item = with_p(spark, tiny, "lineitem")
    one = closed_form.sum_vectors(item, ["l_returnflag"], "l_quantity", part_terms=500)
    two = closed_form.sum_vectors(item.repartition(9), ["l_returnflag"], "l_quantity", part_terms=100)
    a, b = ({x.l_returnflag: x.masses for x in d.collect()} for d in (one, two))
    assert all(len(a[k]) == len(b[k]) and max(abs(x - y) for x, y in zip(a[k], b[k])) < 1e-12 for k in a)


def test_certain_rows_in_closed_forms(spark):
    z = rows(spark, [("g", 3, 1.0), ("g", 2, 0.25), ("g", 9, 0.5), ("h", 1, 0.0)], "g string, v long, p double")
    got = {(x.g, x.val): x.prob for x in closed_form.minmax_pmf(z, ["g"], "v").collect()}
    assert got == {("g", 2): 0.25, ("g", 3): 0.75, ("h", None): 1.0}
    assert {x.g: x.prob for x in closed_form.exists_prob(z, ["g"]).collect()} == {"g": 1.0, "h": 0.0}


def test_baselines(spark, r):
    split = {(x.g, x.val): x.prob for x in baselines.worldsplit_pmf(r, ["g"], "v", "SUM").collect()}
    assert split["a", 3] == 0.25 and baselines.worldsplit_agg(r, ["g"], "v", "SUM").count() == 8
    merged = rows(spark, [("k", 7, 0.25, 1), ("k", 7, 0.25, 2)], "g string, v long, p double, tid long")
    boolean = AnnotatedFrame.independent(merged, semiring="B", allow_unlawful=True).select("g", "v").project(["g", "v"]).group_by("g").agg(x=("SUM", "v")).distribution("x")
    assert {x.val: round(x.prob, 12) for x in boolean.collect()} == {0: 0.5625, 7: 0.4375}


def test_rewrites():
    scan = ir.Scan("t")
    q = ir.rewrite(ir.Filter(ir.Project(ir.Union(scan, scan), ("k",)), "k > 1"))
    assert q == ir.Project(ir.Union(ir.Filter(scan, "k > 1"), ir.Filter(scan, "k > 1")), ("k",))
    assert ir.rewrite(ir.Filter(ir.Filter(scan, "a"), "b")) == ir.Filter(scan, "(a) AND (b)")


def test_strategies():
    one = Query((Atom.of("T", "x y"),), frozenset("x"))
    chain = Query((Atom.of("R", "x"), Atom.of("S", "x y"), Atom.of("T", "y")))
    assert strategy.choose(one, "MIN", 10).name == "closed form"
    assert strategy.choose(one, "COUNT", 10**5).name == "vectors"
    assert strategy.choose(one, "SUM", 10**9, 50).name == "moments"
    assert strategy.choose(chain, "COUNT", 10, tokens_per_tuple=50).name == "kernel"
    assert strategy.choose(chain, "COUNT", 10, tokens_per_tuple=10**6).name == "bounds"
    assert strategy.choose(chain, "COUNT", 10, all_certain=True).name == "plain"


def test_nested_without_match(spark):
    outer = AnnotatedFrame.independent(rows(spark, [(1, 5, 0.5, 1), (2, 0, 0.5, 2)], "k long, a long, p double, tid long"))
    sub = AnnotatedFrame.independent(rows(spark, [(1, 5, 0.5, 11)], "k long, b long, p double, tid long")).select("k", "b")
    got = {x.k: x.confidence for x in nested(outer.select("k", "a"), sub, ["k"], "SUM", "b", "=", F.col("a")).select("k").confidence().collect()}
    assert got == {1: 0.25, 2: 0.5}


def test_generator_is_the_same_everywhere(spark):
    shape = generator.Shape(12, left=5)
    df = generator.generated(spark, variables=12, left=5, runs=2)
    e, _ = generator.expression(1, shape)
    assert {x.var_id for x in df.where("seed = 1").collect()} == set(E.free(e))
    assert df.repartition(3).count() == 2 * 5 * 4


def test_expressions_survive_parquet(spark, r, tmp_path):
    f = AnnotatedFrame.independent(r).select("g", "v").group_by("g").agg(x=("SUM", "v"))
    f.df.write.partitionBy("g").parquet(str(tmp_path / "t"))
    back = AnnotatedFrame(spark.read.parquet(str(tmp_path / "t")), f.wsums)
    a, b = ({(x.g, x.val): x.prob for x in y.distribution("x").collect()} for y in (f, back))
    assert a == b


def test_tree_rows(r):
    f = AnnotatedFrame.independent(r).select("g", "v").group_by("g").agg(x=("SUM", "v"))
    kinds = {x.kind for x in f.tree("x").collect()}
    assert kinds == {"total", "act", "var"}
    assert f.df.select(F.size(ANN)).first()[0] > 0


def test_null_values_add_nothing(spark):
    z = rows(spark, [("g", None, 1.0), ("g", 2, 0.25), ("h", None, 0.5)], "g string, v long, p double")
    for kind in ("MIN", "MAX"):
        got = {(x.g, x.val): x.prob for x in closed_form.minmax_pmf(z, ["g"], "v", kind).collect()}
        assert got == {("g", 2): 0.25, ("g", None): 0.75, ("h", None): 1.0}


def test_safe_plans_refuse_what_is_not_hierarchical(spark):
    from uncertain_agg.plans.safe import NotHierarchical, safe_plan

    x, xy, y = (rows(spark, [(1,) * n + (0.5,)], f"{s}, p double") for n, s in ((1, "x long"), (2, "x long, y long"), (1, "y long")))
    with pytest.raises(NotHierarchical):
        safe_plan({"R": x, "S": xy, "T": y}, [])
    assert abs(safe_plan({"R": x, "S": xy}, []).first().p - 0.25) < 1e-12


def test_variable_tables(spark):
    from uncertain_agg.operators.variables import UnlawfulVariable, VariableTable

    laws = VariableTable(rows(spark, [(1, 0, 0.5), (1, 2, 0.5), (2, 1, 1.0)], "var_id long, val long, prob double")).validate()
    f = laws.annotate(rows(spark, [(1, 7), (2, 5)], "var_id long, v long")).select("v").agg(x=("SUM", "v"))
    assert {x.val: x.prob for x in f.distribution("x").collect()} == {5: 0.5, 19: 0.5}
    with pytest.raises(UnlawfulVariable):
        VariableTable(rows(spark, [(1, 0, 0.5)], "var_id long, val long, prob double")).validate()
