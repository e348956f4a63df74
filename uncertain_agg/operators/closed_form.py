"""Tractable distributions as DataFrame plans: independent tuples in long form, one row per term.

Rows carry a probability column and no tokens; whether tuples are independent is known by construction (one uncertain
table, each tuple its own variable), so no dependence graph is built.  MIN, MAX and existence are pure Catalyst: partial
sums of logarithms, then a window over a group's distinct values.  COUNT and integer SUM distributions are vectors:
equal terms are counted, the different ones of a large group go to parts of bounded size, each part becomes a vector, and
vectors are convolved in rounds of eight until a group has one, so that a group of any size is spread over the cluster.
"""

from __future__ import annotations

import math
from collections.abc import Callable, Iterator
from functools import reduce

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.pmf import LONG, grid_of_terms, tree_convolve, windowed
from .scratch import settled


def absence(p: Column) -> Column:
    """Aggregate: product of absences, as a sum of logarithms that does not underflow; certain tuples make it 0."""
    certain = F.sum((p >= 1).cast("long"))
    return F.when(certain > 0, F.lit(0.0)).otherwise(F.exp(F.coalesce(F.sum(F.when(p < 1, F.log1p(-p))), F.lit(0.0))))


def exists_prob(df: DataFrame, keys: list[str], p: str = "p") -> DataFrame:
    """keys, prob that some tuple of the group is there."""
    return df.groupBy(*keys).agg((1 - absence(F.col(p))).alias("prob"))


independent_project = exists_prob


def independent_join(left: DataFrame, right: DataFrame, on: list[str], p: str = "p") -> DataFrame:
    """Join of two tables with independent tuples: probabilities multiply."""
    return left.join(right.withColumnRenamed(p, "__q"), on).withColumn(p, F.col(p) * F.col("__q")).drop("__q")


def minmax_pmf(df: DataFrame, keys: list[str], value: str, kind: str = "MIN", p: str = "p") -> DataFrame:
    """keys, val, prob of MIN or MAX; val NULL is the neutral element of an absent group.

    P[MIN = v] is the product of absences below v times one minus that at v: the window runs over distinct values, and the
    last of them also gives the neutral row, so the table is read once.  A NULL value adds nothing to its group."""
    q = F.when(F.col(value).isNull(), 0.0).otherwise(F.col(p))
    per = df.groupBy(*keys, F.col(value).cast("long").alias("val")).agg(F.sum((q >= 1).cast("long")).alias("c"), F.coalesce(F.sum(F.when(q < 1, F.log1p(-q))), F.lit(0.0)).alias("s"))
    order = Window.partitionBy(*keys).orderBy(F.col("val").asc_nulls_first() if kind == "MIN" else F.col("val").desc_nulls_first())
    before = order.rowsBetween(Window.unboundedPreceding, -1)
    gone = F.when(F.coalesce(F.sum("c").over(before), F.lit(0)) > 0, 0.0).otherwise(F.exp(F.coalesce(F.sum("s").over(before), F.lit(0.0))))
    placed = per.select(*keys, "val", gone.alias("gone"), F.when(F.col("c") > 0, 0.0).otherwise(F.exp("s")).alias("absent"), F.lead(F.lit(1)).over(order).isNull().alias("last"))
    own = F.struct("val", (F.col("gone") * (1 - F.col("absent"))).alias("prob"))
    none = F.struct(F.lit(None).cast("long").alias("val"), (F.col("gone") * F.col("absent")).alias("prob"))
    rows = placed.select(*keys, F.explode(F.when(F.col("last"), F.array(own, none)).otherwise(F.array(own))).alias("x"))
    return rows.select(*keys, "x.val", "x.prob").where("prob > 0")


def min_and_max(df: DataFrame, keys: list[str], value: str, p: str = "p") -> DataFrame:
    """keys, low, high, present, prob: MIN and MAX jointly, a row per pair of distinct values of a group.

    For i < j both ends must be there, all below and above absent, whatever lies between; a NULL value adds nothing but
    presence."""
    q, v = F.col(p), F.col(value).cast("long")
    per = df.groupBy(*keys, v.alias("v")).agg(absence(q).alias("absent"))
    w = Window.partitionBy(*keys).orderBy("v")
    real = F.when(F.col("v").isNotNull() & (F.col("absent") > 0), F.log("absent"))
    never = (F.col("v").isNotNull() & (F.col("absent") <= 0)).cast("long")

    def product(frame) -> Column:
        return F.when(F.coalesce(F.sum(never).over(frame), F.lit(0)) > 0, 0.0).otherwise(F.exp(F.coalesce(F.sum(real).over(frame), F.lit(0.0))))

    before, after = w.rowsBetween(Window.unboundedPreceding, -1), w.rowsBetween(1, Window.unboundedFollowing)
    per = per.withColumns({"before": product(before), "after": product(after), "there": 1 - F.col("absent")})
    ends = F.when(F.col("v").isNotNull(), F.struct("v", (F.col("there") * F.col("before")).alias("x"), (F.col("there") * F.col("after")).alias("y"), (F.col("there") * F.col("before") * F.col("after")).alias("z")))
    group = per.groupBy(*keys).agg(
        F.array_sort(F.collect_list(ends)).alias("m"), F.max(F.when(F.col("v").isNull(), F.col("there"))).alias("bare"),
        F.when(F.sum(never) > 0, 0.0).otherwise(F.exp(F.coalesce(F.sum(real), F.lit(0.0)))).alias("none"),
    )
    row = lambda low, high, present, prob: F.struct(low.alias("low"), high.alias("high"), present.alias("present"), prob.alias("prob"))
    pairs = F.flatten(F.transform("m", lambda a: F.transform(F.filter("m", lambda b: b["v"] >= a["v"]), lambda b: row(a["v"], b["v"], F.lit(True), F.when(a["v"] == b["v"], a["z"]).otherwise(a["x"] * b["y"])))))
    null, bare = F.lit(None).cast("long"), F.coalesce("bare", F.lit(0.0))
    rest = F.array(row(null, null, F.lit(False), F.col("none") * (1 - bare)), row(null, null, F.lit(True), F.col("none") * bare))
    return group.select(*keys, F.explode(F.concat(pairs, rest)).alias("o")).select(*keys, "o.*").where("prob > 0")


def others_absent(df: DataFrame, keys: list[str], p: str = "p") -> DataFrame:
    """Adds others: the probability that no other row of the group is there."""
    w, q = Window.partitionBy(*keys), F.col(p)
    logs, certain = F.when(q < 1, F.log1p(-q)).otherwise(0.0), (q >= 1).cast("long")
    return df.withColumn("others", F.when(F.sum(certain).over(w) > certain, 0.0).otherwise(F.exp(F.sum(logs).over(w) - logs)))


def conditioned_pmf(df: DataFrame, keys: list[str], value: str, guard: str, p: str = "p") -> DataFrame:
    """keys, val, prob of SUM(value) where some row with a guard above 0 is there: of all worlds those without such a row are
    taken off, in which the other rows are as before."""
    off = F.when(F.col(guard) > 0, F.col(p))
    q = df.groupBy(*keys).agg(absence(off).alias("__none"))
    every = unpacked(sum_vectors(df, keys, value, p), keys)
    least = unpacked(sum_vectors(df.withColumn(p, F.when(F.col(guard) > 0, 0.0).otherwise(F.col(p))), keys, value, p), keys)
    on = [F.col(k).eqNullSafe(F.col(f"__k{i}")) for i, k in enumerate(keys)] or [F.lit(True)]
    named = q.select(*(F.col(k).alias(f"__k{i}") for i, k in enumerate(keys)), "__none")
    both = every.withColumn("__all", F.lit(True)).union(least.withColumn("__all", F.lit(False))).join(named, reduce(lambda x, y: x & y, on))
    some = F.when(F.col("__none") < 1, 1 - F.col("__none")).otherwise(F.raise_error(F.lit("the condition has probability 0")).cast("double"))
    part = F.when(F.col("__all"), F.col("prob")).otherwise(-F.col("__none") * F.col("prob")) / some
    return both.groupBy(*keys, "val").agg(F.greatest(F.lit(0.0), F.sum(part)).alias("prob")).where("prob > 0")


def top1_prob(df: DataFrame, keys: list[str], order: list[Column], p: str = "p") -> DataFrame:
    """Adds top1: the probability that the row is there and no row before it in the order is."""
    before = Window.partitionBy(*keys).orderBy(*order).rowsBetween(Window.unboundedPreceding, -1)
    certain = F.coalesce(F.sum((F.col(p) >= 1).cast("long")).over(before), F.lit(0))
    logs = F.coalesce(F.sum(F.when(F.col(p) < 1, F.log1p(-F.col(p)))).over(before), F.lit(0.0))
    return df.withColumn("top1", F.when(certain > 0, 0.0).otherwise(F.col(p) * F.exp(logs)))


def moments(df: DataFrame, keys: list[str], value: Column | None = None, p: str = "p") -> DataFrame:
    """keys, n, mean, variance of COUNT (no value) or SUM, by linearity."""
    v = F.lit(1.0) if value is None else value.cast("double")
    q = F.col(p)
    return df.groupBy(*keys).agg(F.count("*").alias("n"), F.sum(v * q).alias("mean"), F.sum(v * v * q * (1 - q)).alias("variance"))


def sum_pmf(df: DataFrame, keys: list[str], value: str | None, p: str = "p", part_terms: int = 4096, max_support: int = 20_000_000) -> DataFrame:
    """keys, val, prob of SUM over integer values (value None: COUNT)."""
    return unpacked(sum_vectors(df, keys, value, p, part_terms, max_support), keys)


def count_pmf(df: DataFrame, keys: list[str], p: str = "p", part_terms: int = 4096) -> DataFrame:
    return sum_pmf(df, keys, None, p, part_terms)


def aggregate_pmf(df: DataFrame, keys: list[str], monoid: str, value: str | None, p: str = "p") -> DataFrame:
    """keys, val, prob of COUNT, SUM, MIN or MAX; without keys there is always one group, of no tuples if need be."""
    v = F.lit(1).cast("long") if monoid == "COUNT" else F.col(value).cast("long")
    rows = df.select(*keys, v.alias("__val"), F.col(p).alias("__q"))
    if not keys:
        never = df.sparkSession.range(1).select(F.lit(None).cast("long").alias("__val"), F.lit(0.0).alias("__q"))
        rows = rows.union(never)
    return minmax_pmf(rows, keys, "__val", monoid, "__q") if monoid in ("MIN", "MAX") else sum_pmf(rows, keys, "__val", "__q")


def sum_vectors(df: DataFrame, keys: list[str], value: str | None, p: str = "p", part_terms: int = 4096, max_support: int = 20_000_000) -> DataFrame:
    """keys, low, masses: one vector of masses per group, of values from low on.  A NULL value adds nothing to its group."""
    v = F.lit(1).cast("long") if value is None else F.coalesce(F.col(value).cast("long"), F.lit(0).cast("long"))
    return _vectors(df.select(*keys, v.alias("__v"), F.col(p).cast("double").alias("__up"), F.lit(0.0).alias("__down")), keys, part_terms, max_support)


def signed_vector(df: DataFrame, value: str, plus: str, minus: str, part_terms: int = 4096, max_support: int = 20_000_000, keys: list[str] | None = None) -> DataFrame:
    """keys, low, masses: the sum of independent rows that add their value with probability plus, take it off with
    probability minus, else do nothing."""
    return _vectors(df.select(*(keys or []), F.col(value).cast("long").alias("__v"), F.col(plus).cast("double").alias("__up"), F.col(minus).cast("double").alias("__down")), keys or [], part_terms, max_support)


def _vectors(terms: DataFrame, keys: list[str], part_terms: int, max_support: int) -> DataFrame:
    """keys, low, masses of terms (__v, __up, __down).

    Equal terms are counted first, with partial counts before the shuffle: their sum is a binomial, and a group has no more
    rows than different terms.  A group of over ``part_terms`` of these is cut into parts by their hash, each as many as it
    needs; nothing depends on the order of rows, so a task that is run again makes the same parts."""
    law = ["__v", "__up", "__down"]
    counted = settled(terms.groupBy(*keys, *law).agg(F.count("*").alias("__n")), "terms")
    furthest = 2.0 * (counted.agg(F.max(F.abs("__v"))).first()[0] or 0)
    large = counted.groupBy(*keys).agg(F.ceil(F.count("*") / part_terms).alias("__parts")).where("__parts > 1")
    rounds = max(1, large.agg(F.max("__parts")).first()[0] or 1)
    if rounds > 1:
        named = large.select(*(F.col(k).alias(f"__k{i}") for i, k in enumerate(keys)), "__parts")
        on = [F.col(k).eqNullSafe(F.col(f"__k{i}")) for i, k in enumerate(keys)] or [F.lit(True)]
        counted = counted.join(named, reduce(lambda x, y: x & y, on), "left").withColumn("__part", F.when(F.col("__parts").isNull(), 0).otherwise(F.pmod(F.xxhash64(*law), F.col("__parts"))))
    else:
        counted = counted.withColumn("__part", F.lit(0).cast("long"))

    def vector(rows: pa.Table) -> tuple[int, np.ndarray]:
        v, up, down, n = (rows.column(c).to_numpy() for c in (*law, "__n"))
        return grid_of_terms(v, up, max_support, n if n.max() > 1 else None, down if down.any() else None)

    out = _by_runs(counted.select(*keys, "__part", *law, "__n"), keys, vector)
    while rounds > 1:
        rounds = math.ceil(rounds / 8)
        out = _by_runs(out.withColumn("__part", F.floor(F.col("__part") / 8)), keys, _merge(max_support, furthest))
    return out.drop("__part")


def _merge(max_support: int, furthest: float | None = None) -> Callable[[pa.Table], tuple[int, np.ndarray]]:
    """Vectors of one part to one.  Those too long together meet in windows, if it is known how far a term reaches at most."""

    def merge(rows: pa.Table) -> tuple[int, np.ndarray]:
        vectors = [np.asarray(x.values) for x in rows.column("masses")]
        lows = rows.column("low").to_pylist()
        size = sum(map(len, vectors))
        if size <= min(LONG, max_support) or furthest is None and size <= max_support:
            return sum(lows), tree_convolve(vectors)
        if furthest is None:
            raise ValueError("the support is too long for a vector: use moments or tail bounds")
        parts = []
        for low, x in zip(lows, vectors, strict=True):
            at = low + np.arange(len(x), dtype=np.float64)
            mean = float(at @ x)
            parts.append((low, x, mean, float(np.square(at - mean) @ x)))
        low, out = windowed(parts, furthest)
        if len(out) > max_support:
            raise ValueError("the support is too long for a vector: use moments or tail bounds")
        return low, out

    return merge


def _by_runs(rows: DataFrame, keys: list[str], make: Callable[[pa.Table], tuple[int, np.ndarray]]) -> DataFrame:
    """keys, __part, low, masses: make() of the rows of each (keys, part).  Rows are dealt out and sorted by these, and an
    Arrow batch holds as many groups as fit, so small groups cost no call each."""
    by = [*keys, "__part"]
    schema = T.StructType([*(rows.schema[k] for k in keys), T.StructField("__part", T.LongType()), T.StructField("low", T.LongType()), T.StructField("masses", T.ArrayType(T.DoubleType()))])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: pa.Table | None = None
        for b in batches:
            if not b.num_rows:
                continue
            held = pa.Table.from_batches([b]) if held is None else pa.concat_tables([held, pa.Table.from_batches([b])])
            cut = _run_starts(held, by)
            if len(cut) > 1:  # the last run may go on
                yield from done(held.slice(0, cut[-1]).combine_chunks(), cut[:-1])
                held = held.slice(cut[-1]).combine_chunks()
        if held is not None:
            yield from done(held.combine_chunks(), _run_starts(held, by))

    def done(table: pa.Table, starts: np.ndarray) -> Iterator[pa.RecordBatch]:
        ends = np.append(starts[1:], table.num_rows)
        for at in range(0, len(starts), 4096):
            made = [make(table.slice(a, z - a)) for a, z in zip(starts[at : at + 4096].tolist(), ends[at : at + 4096].tolist(), strict=True)]
            first = table.select(by).take(pa.array(starts[at : at + 4096]))
            offsets = np.concatenate(([0], np.cumsum([len(m) for _, m in made]))).astype(np.int32)
            masses = pa.ListArray.from_arrays(pa.array(offsets), pa.array(np.concatenate([m for _, m in made])))
            yield pa.RecordBatch.from_arrays([*(first.column(k).combine_chunks() if first.column(k).num_chunks != 1 else first.column(k).chunk(0) for k in keys), first.column("__part").combine_chunks().cast(pa.int64()) if first.column("__part").num_chunks != 1 else first.column("__part").chunk(0).cast(pa.int64()), pa.array([x for x, _ in made], pa.int64()), masses], [*by, "low", "masses"])

    return rows.repartition(*by).sortWithinPartitions(*by).mapInArrow(run, schema)


def _run_starts(table: pa.Table, by: list[str]) -> np.ndarray:
    """Rows at which a new run of equal values begins."""
    new = np.zeros(table.num_rows, bool)
    new[0] = True
    for k in by:
        column = table.column(k).combine_chunks()
        column = column.chunk(0) if isinstance(column, pa.ChunkedArray) else column
        codes = column.dictionary_encode(null_encoding="encode").indices.to_numpy(zero_copy_only=False)
        new[1:] |= codes[1:] != codes[:-1]
    return np.flatnonzero(new)


def unpacked(vectors: DataFrame, keys: list[str]) -> DataFrame:
    return vectors.select(*keys, "low", F.posexplode("masses").alias("at", "prob")).where("prob > 0").select(*keys, (F.col("low") + F.col("at")).alias("val"), "prob")


def sum_at_most(df: DataFrame, keys: list[str], value: str | None, c: int, p: str = "p", most_terms: int = 10_000) -> DataFrame:
    """keys, prob that SUM (value None: COUNT) is at most c >= 0, for values that are not negative, as a Catalyst fold over
    masses up to c: those above it are let go.  With a larger group or a negative value all groups go by whole vectors."""
    v = F.lit(1).cast("long") if value is None else F.coalesce(F.col(value).cast("long"), F.lit(0).cast("long"))
    rows = df.select(*keys, v.alias("__v"), F.col(p).alias("__q"))
    if rows.groupBy(*keys).agg(F.count("*").alias("n"), F.min("__v").alias("least")).where((F.col("n") > most_terms) | (F.col("least") < 0)).limit(1).count():
        return vector_holds(sum_vectors(rows, keys, "__v", "__q"), keys, "<=", c)
    near = rows.withColumn("__v", F.least("__v", F.lit(c + 1)).cast("int"))
    terms = near.groupBy(*keys).agg(F.array_sort(F.collect_list(F.struct("__v", "__q"))).alias("__t"))
    start = F.array(F.lit(1.0), *[F.lit(0.0)] * c)
    step = lambda m, t: F.transform(m, lambda x, i: x * (1 - t["__q"]) + F.coalesce(F.get(m, i - t["__v"]), F.lit(0.0)) * t["__q"])
    return terms.select(*keys, F.aggregate("__t", start, step, lambda m: F.least(F.lit(1.0), F.aggregate(m, F.lit(0.0), lambda a, x: a + x))).alias("prob"))


def vector_holds(vectors: DataFrame, keys: list[str], theta: str, constant: int) -> DataFrame:
    """keys, prob that the value compares so with a constant; vectors are read where they lie."""
    at = F.lit(constant).cast("long") - F.col("low")  # index of the constant, from 0
    upto = lambda n: F.aggregate(F.slice("masses", F.lit(1), F.greatest(F.lit(0), F.least(n, F.size("masses"))).cast("int")), F.lit(0.0), lambda a, x: a + x)
    from_ = lambda n: F.aggregate(F.slice("masses", F.greatest(F.lit(0), F.least(n, F.size("masses"))).cast("int") + 1, F.size("masses")), F.lit(0.0), lambda a, x: a + x)
    equal = F.coalesce(F.when((at >= 0) & (at < F.size("masses")), F.element_at("masses", (at + 1).cast("int"))), F.lit(0.0))
    prob = {"=": equal, "<>": upto(at) + from_(at + 1), "<": upto(at), "<=": upto(at + 1), ">": from_(at + 1), ">=": from_(at)}[theta]
    return vectors.select(*keys, F.least(F.lit(1.0), prob).alias("prob"))


def small_count_pmf(df: DataFrame, keys: list[str], p: str = "p") -> DataFrame:
    """COUNT distribution of small groups as a Catalyst fold, without Python."""
    ps = F.array_sort(F.collect_list(p))
    step = lambda acc, q: F.zip_with(F.concat(acc, F.array(F.lit(0.0))), F.concat(F.array(F.lit(0.0)), acc), lambda stay, go: stay * (1 - q) + go * q)
    fold = df.groupBy(*keys).agg(F.aggregate(ps, F.array(F.lit(1.0)), step).alias("masses"))
    return unpacked(fold.withColumn("low", F.lit(0).cast("long")), keys)


def compare_frames(left: DataFrame, theta: str, right: DataFrame, keys: list[str] | None = None) -> DataFrame:
    """keys, prob that two independent aggregates compare so; both are PMF tables (keys, val, prob) with a NULL val for plus
    infinity on the left and minus infinity on the right.  Cumulative masses meet by value: one sort, no pairs."""
    keys = keys or []
    a = left.select(*keys, F.coalesce("val", F.lit(1 << 62)).alias("v"), F.col("prob").alias("pa"), F.lit(0.0).alias("pb"))
    b = right.select(*keys, F.coalesce("val", F.lit(-(1 << 62))).alias("v"), F.lit(0.0).alias("pa"), F.col("prob").alias("pb"))
    per = a.union(b).groupBy(*keys, "v").agg(F.sum("pa").alias("pa"), F.sum("pb").alias("pb"))
    order = Window.partitionBy(*keys)  # distinct values of a group
    below = F.coalesce(F.sum("pb").over(order.orderBy("v").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0.0))
    per = per.withColumn("below", below).withColumn("above", F.sum("pb").over(order.orderBy(F.desc("v")).rowsBetween(Window.unboundedPreceding, 0)) - F.col("pb"))
    part = {"=": F.col("pb"), "<>": F.col("below") + F.col("above"), "<": F.col("above"), "<=": F.col("above") + F.col("pb"), ">": F.col("below"), ">=": F.col("below") + F.col("pb")}[theta]
    return per.groupBy(*keys).agg(F.sum(F.col("pa") * part).alias("prob"))


def compare_constants(pmf: DataFrame, keys: list[str], thetas: dict[str, str], constants: list[int]) -> DataFrame:
    """keys, name, constant, prob: many comparisons of one distribution, which is made once."""
    c = F.explode(F.array(*(F.struct(F.lit(n).alias("name"), F.lit(k).cast("long").alias("constant")) for n in thetas for k in constants))).alias("c")
    rows = pmf.select(*keys, "val", "prob", c).select(*keys, "val", "prob", "c.name", "c.constant")
    holds = reduce(lambda out, n: F.when(F.col("name") == n, F.expr(f"val {thetas[n]} constant")).otherwise(out), thetas, F.lit(False))
    return rows.groupBy(*keys, "name", "constant").agg(F.sum(F.when(holds, F.col("prob")).otherwise(0.0)).alias("prob"))


def mixture_count(outer: DataFrame, inner: DataFrame, key: str) -> DataFrame:
    """Vectors (key, low, masses) of the count of inner tuples joined to an outer tuple: absent with the outer tuple's
    complement.  outer: key, p; inner: key, p."""
    counts = sum_vectors(inner, [key], None)
    first = lambda m, p: F.transform(m, lambda x, i: F.when(i == 0, x * p + (1 - p)).otherwise(x * p))
    return counts.join(outer.select(key, F.col("p").alias("__p")), key).select(key, "low", first(F.col("masses"), F.col("__p")).alias("masses"))


def shared_count_pmf(items: DataFrame, keys: list[str], by: str, times: DataFrame, most: int) -> DataFrame:
    """keys, val, prob of COUNT over items (keys, by, p), where all items of one ``by`` count as often as its multiplicity says:
    times has by and law, the masses of 0 .. ``most``.  Given the multiplicity items are independent, and those of different
    ``by`` are so in any case.  Folds in Catalyst, without expressions; a group's work grows with the square of its items."""
    zero = F.lit(0.0)
    step = lambda acc, q: F.zip_with(F.concat(acc, F.array(zero)), F.concat(F.array(zero), acc), lambda stay, go: stay * (1 - q) + go * q)
    there = items.groupBy(*keys, by).agg(F.aggregate(F.array_sort(F.collect_list("p")), F.array(F.lit(1.0)), step).alias("k"))
    met = there.join(times.select(by, "law"), by)
    at = lambda i, n: F.when(i % n == 0, F.coalesce(F.get("k", F.floor(i / n).cast("int")), zero)).otherwise(zero)
    some = lambda i: reduce(lambda x, y: x + y, (F.get("law", F.lit(n)) * at(i, n) for n in range(1, most + 1)), F.when(i == 0, F.get("law", F.lit(0))).otherwise(zero))
    each = met.select(*keys, F.transform(F.sequence(F.lit(0), most * (F.size("k") - 1)), some).alias("m"))

    def fold(acc: Column, x: Column) -> Column:
        part = lambda i: F.aggregate(F.sequence(F.greatest(F.lit(0), i - F.size(x) + 1), F.least(i, F.size(acc) - 1)), zero, lambda a, j: a + F.get(acc, j) * F.get(x, i - j))
        return F.transform(F.sequence(F.lit(0), F.size(acc) + F.size(x) - 2), part)

    out = each.groupBy(*keys).agg(F.array_sort(F.collect_list("m")).alias("all")).select(*keys, F.lit(0).cast("long").alias("low"), F.aggregate("all", F.array(F.lit(1.0)), fold).alias("masses"))
    return unpacked(out, keys)


def convolve_all(vectors: DataFrame, keys: list[str] | None = None, fan: int = 64, max_support: int = 20_000_000) -> DataFrame:
    """keys, val, prob of the sum over a group's vectors, merged in rounds of ``fan``, in parts by the hash of a vector and
    the columns beside it."""
    keys = keys or []
    vectors = settled(vectors, "vectors")
    most = vectors.groupBy(*keys).count().agg(F.max("count")).first()[0] or 1
    parts = max(1, math.ceil(most / fan))
    out = vectors.select(*keys, F.pmod(F.xxhash64(*vectors.columns), F.lit(parts)).alias("__part"), "low", "masses")
    out = _by_runs(out, keys, _merge(max_support))
    while parts > 1:
        parts = math.ceil(parts / fan)
        out = _by_runs(out.withColumn("__part", F.floor(F.col("__part") / fan)), keys, _merge(max_support))
    return unpacked(out, keys)


def pmf_moments(pmf: DataFrame, keys: list[str]) -> DataFrame:
    """keys, mean, variance of a PMF table."""
    m = F.sum(F.col("val") * F.col("prob"))
    return pmf.groupBy(*keys).agg(m.alias("mean"), (F.sum(F.col("val") * F.col("val") * F.col("prob")) - m * m).alias("variance"))


def vector_digest(vectors: DataFrame, keys: list[str]) -> DataFrame:
    """keys, least and most value, mass, mean, variance and third central moment of vectors, read where they lie."""
    at = lambda f: F.aggregate(F.zip_with("masses", F.sequence(F.lit(0).cast("long"), F.size("masses").cast("long") - 1), f), F.lit(0.0), lambda a, x: a + x)
    one = vectors.withColumn("mass", at(lambda m, i: m)).withColumn("mean", at(lambda m, i: m * (i + F.col("low"))))
    central = lambda k: at(lambda m, i: m * F.pow(i + F.col("low") - F.col("mean"), F.lit(k)))
    return one.select(*keys, "low", (F.col("low") + F.size("masses") - 1).cast("long").alias("high"), "mass", "mean", central(2).alias("variance"), central(3).alias("third"))


def pmf_tail(pmf: DataFrame, keys: list[str], c: int) -> DataFrame:
    """keys, prob that the value is c or more."""
    return pmf.groupBy(*keys).agg(F.sum(F.when(F.col("val") >= c, F.col("prob")).otherwise(0.0)).alias("prob"))


def pmf_quantile(pmf: DataFrame, keys: list[str], q: float) -> DataFrame:
    """keys, val: the least value with at least mass q up to it."""
    upto = F.sum("prob").over(Window.partitionBy(*keys).orderBy("val"))
    return pmf.withColumn("__upto", upto).where(F.col("__upto") >= q - 1e-12).groupBy(*keys).agg(F.min("val").alias("val"))


def arrow_count_udaf():
    """Grouped-aggregate pandas UDF: probabilities of a group to the masses of its COUNT."""

    @F.pandas_udf("array<double>")
    def count_masses(p: pd.Series) -> list:
        return grid_of_terms(np.ones(len(p), np.int64), np.sort(p.to_numpy()))[1].tolist()

    return count_masses

