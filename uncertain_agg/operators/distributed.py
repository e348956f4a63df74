"""Groups too large for one cell, and expressions too hard for one task.

Long form: one row per term (keys, term, ann, val).  Terms of a group that share variables are found by label propagation
over term-variable edges, components are compiled on their own, and their distributions meet by convolution in rounds.

Hard expressions: what a task cannot compile within its budget it branches, and gives the residual expressions back as
rows with their weights; these are dealt out anew, wave after wave, and the branches' distributions are averaged at last.

Both cut lineage by tables in the cluster's shared checkpoint folder, never by copies on executors.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions import dtree as D
from ..functions import expr as E
from ..functions.algebra import CODES, MONOIDS, SEMIRINGS
from ..functions.pmf import THETAS, BudgetExceeded, Pmf, finite, many
from . import closed_form
from .frame import ANN, AnnotatedFrame
from .scratch import scratch_path, settled  # noqa: F401


def long_terms(frame: AnnotatedFrame, keys: list[str], monoid: str, value: str | None) -> DataFrame:
    """keys, term, ann, val of an aggregation, without gathering groups.  Term ids hold once the table is written, which
    components() does before it reads them twice."""
    v = F.lit(1).cast("long") if monoid == "COUNT" else F.col(value).cast("long")
    return frame.df.select(*keys, F.xxhash64(F.monotonically_increasing_id(), F.spark_partition_id()).alias("term"), F.col(ANN).alias("ann"), v.alias("val"))


def components(terms: DataFrame, keys: list[str], max_rounds: int = 64) -> DataFrame:
    """terms with comp, the least term of those that are linked by shared variables within a group."""
    terms = settled(terms, "terms")
    uses = terms.select(*keys, "term", F.explode(E.variables(F.col("ann"))).alias("x"))
    shared = uses.groupBy(*keys, "x").count().where("count > 1").drop("count")
    uses = settled(uses.join(shared, [*keys, "x"], "left_semi"), "uses")
    label = uses.select(*keys, "term").distinct().withColumn("comp", F.col("term"))
    for _ in range(max_rounds):
        by_variable = uses.join(label, [*keys, "term"]).groupBy(*keys, "x").agg(F.min("comp").alias("low"))
        lower = uses.join(by_variable, [*keys, "x"]).groupBy(*keys, "term").agg(F.min("low").alias("low"))
        new = label.join(lower, [*keys, "term"]).select(*keys, "term", F.least("comp", "low").alias("comp"), (F.col("low") < F.col("comp")).cast("long").alias("moved"))
        # a label jumps to the label of the term that it names
        named = new.select(*keys, F.col("term").alias("comp"), F.col("comp").alias("next"))
        new = settled(new.join(named, [*keys, "comp"], "left").select(*keys, "term", F.coalesce("next", "comp").alias("comp"), "moved"), "labels")
        label = new.drop("moved")
        if not new.agg(F.sum("moved")).first()[0]:
            return terms.join(label, [*keys, "term"], "left").withColumn("comp", F.coalesce("comp", "term"))
    raise RuntimeError(f"components did not settle in {max_rounds} rounds")


def component_pmf(terms: DataFrame, keys: list[str], monoid: str, semiring: str = "N", batch: int = 256) -> DataFrame:
    """keys, val, prob of the monoid sum of a group's terms: components compiled apart, then convolved in rounds."""
    found = components(terms, keys)
    kinds = T.StructType([*(terms.schema[k] for k in keys), T.StructField("part", T.LongType()), T.StructField("values", T.ArrayType(T.LongType())), T.StructField("masses", T.ArrayType(T.DoubleType()))])

    def row(rows: pa.Table, part: int, p: Pmf) -> pa.Table:
        return pa.table({**{k: rows.column(k).slice(0, 1) for k in keys}, "part": pa.array([part], pa.int64()), "values": pa.array([p.values], pa.list_(pa.int64())), "masses": pa.array([p.masses], pa.list_(pa.float64()))})

    def compile_one(group: tuple, rows: pa.Table) -> pa.Table:
        laws: dict[int, Pmf] = {}
        decoded = [e for e, _ in E.from_arrow(rows.column("ann"), [laws] * rows.num_rows)]
        e = E.msum(monoid, [("a", monoid, x, v) for x, v in zip(decoded, rows.column("val").to_pylist(), strict=True)])
        return row(rows, group[-1].as_py(), D.Compiler(laws, SEMIRINGS[semiring]).distribution(e))

    def merge(group: tuple, rows: pa.Table) -> pa.Table:
        parts = [Pmf(np.asarray(v, np.int64), np.asarray(m)) for v, m in zip(rows.column("values").to_pylist(), rows.column("masses").to_pylist(), strict=True)]
        parts.sort(key=lambda p: (len(p), p.values.tobytes(), p.masses.tobytes()))
        return row(rows, group[-1].as_py(), many(parts, MONOIDS[monoid]))

    pieces = settled(found.groupBy(*keys, "comp").applyInArrow(compile_one, kinds), "pieces")
    most = pieces.groupBy(*keys).count().agg(F.max("count")).first()[0] or 1
    parts = -(-most // batch)
    out = pieces.withColumn("part", F.pmod("part", F.lit(parts)))
    while True:
        out = out.groupBy(*keys, "part").applyInArrow(merge, kinds)
        if parts == 1:
            break
        parts = -(-parts // 8)
        out = out.withColumn("part", F.floor(F.col("part") / 8))
    pmf = out.select(*keys, F.explode(F.arrays_zip("values", "masses")).alias("x")).select(*keys, F.col("x.values").alias("val"), F.col("x.masses").alias("prob"))
    m = MONOIDS[monoid]
    return pmf.withColumn("val", F.when(F.col("val") == m.neutral, None).otherwise(F.col("val"))) if finite(m.neutral) is None else pmf


def encode(e: tuple, laws: dict[int, Pmf]) -> list[dict]:
    """Tokens of a tree, the inverse of expr.decode."""
    t = lambda op, arg=0, val=0, p=0.0: {"op": op, "arg": int(arg), "val": int(val), "p": float(p)}
    if e[0] == "c":
        return [t(E.CONST, 0, e[1])]
    if e[0] == "v":
        return [*(t(E.PT, 0, v, p) for v, p in laws[e[1]].items()), t(E.VAR, e[1], len(laws[e[1]]))]
    if e[0] in "+*":
        return [*(x for k in e[1] for x in encode(k, laws)), t(E.ADD if e[0] == "+" else E.MUL, len(e[1]))]
    if e[0] == "a":
        return [*encode(e[2], laws), t(E.ACT, CODES.index(e[1]), e[3])]
    if e[0] == "m":
        return [*(x for k in e[2] for x in encode(k, laws)), t(E.MSUM, len(e[2]), CODES.index(e[1]))]
    return [*encode(e[2], laws), *encode(e[3], laws), t(E.COND, THETAS.index(e[1]))]


_TOKENS = pa.list_(pa.struct([("op", pa.int8()), ("arg", pa.int64()), ("val", pa.int64()), ("p", pa.float64())]))


def waves(frame: AnnotatedFrame, column: str, keys: list[str], max_nodes: int = 20_000, branches: int = 32, max_waves: int = 40) -> DataFrame:
    """keys, val, prob of a column's expressions, branching over tasks: exact, for expressions beyond one task's budget."""
    plain = frame.df.select(*keys, F.lit(1.0).alias("weight"), F.col(column).alias("ann"), F.lit(None).cast("long").alias("val"))
    semiring = frame.semiring
    schema = plain.schema

    def step(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            at, weights, anns, vals = [], [], [], []
            for i, (e, laws) in enumerate(E.from_arrow(b.column("ann"))):
                w = b.column("weight")[i].as_py()
                todo = [(w, e)]
                try:
                    found = D.Compiler(laws, SEMIRINGS[semiring], max_nodes=max_nodes).distribution(e)
                    done, todo = [(w * p, v) for v, p in found.items()], []
                except BudgetExceeded:
                    done = []
                    while todo and len(todo) < branches and any(E.free(x) for _, x in todo):
                        todo.sort(key=lambda t: t[0])
                        q, x = todo.pop()
                        if not E.free(x):
                            todo.insert(0, (q, x))
                            break
                        y = D.busiest(x)
                        todo.extend((q * p, E.substitute(x, y, v)) for v, p in laws[y].items())
                for q, v in done:
                    at.append(i), weights.append(q), anns.append(None), vals.append(v)
                for q, x in todo:
                    at.append(i), weights.append(q), anns.append(encode(x, laws)), vals.append(None)
            yield pa.RecordBatch.from_arrays([*(b.column(k).take(pa.array(at, pa.int64())) for k in keys), pa.array(weights, pa.float64()), pa.array(anns, _TOKENS), pa.array(vals, pa.int64())], [*keys, "weight", "ann", "val"])

    results, still = None, plain
    for _ in range(max_waves):
        out = settled(still.mapInArrow(step, schema), "wave")
        ready = out.where("ann IS NULL")
        results = ready if results is None else results.union(ready)
        still = out.where("ann IS NOT NULL")
        if not still.limit(1).count():
            total = results.groupBy(*keys, "val").agg(F.sum("weight").alias("prob"))
            return total.withColumn("val", F.when(F.abs("val") >= 1 << 62, None).otherwise(F.col("val")))
        still = still.repartition(max(8, frame.df.sparkSession.sparkContext.defaultParallelism))
    raise BudgetExceeded(f"open branches after {max_waves} waves")


def component_waves(terms: DataFrame, keys: list[str], monoid: str, **limits: int) -> DataFrame:
    """keys, val, prob of SUM or COUNT of a group's long terms: each component is an expression of its own for the waves, so that
    no task holds a group, and the components' vectors are convolved in rounds."""
    found = components(terms, keys).groupBy(*keys, "comp").agg(F.array_sort(F.collect_list(F.struct("ann", "val"))).alias("t"))
    packed = found.select(*keys, "comp", E.msum_all(F.transform("t", lambda t: E.act(t["ann"], t["val"], monoid)), monoid).alias("x"))
    each = waves(AnnotatedFrame(packed.repartition(*keys, "comp").withColumn(ANN, E.const(1)), {"x": monoid}), "x", [*keys, "comp"], **limits)
    held = each.groupBy(*keys, "comp").agg(F.min("val").alias("low"), F.max("val").alias("high"), F.map_from_entries(F.collect_list(F.struct("val", "prob"))).alias("m"))
    dense = F.transform(F.sequence("low", "high"), lambda v: F.coalesce(F.try_element_at("m", v), F.lit(0.0)))
    return closed_form.convolve_all(held.select(*keys, "comp", "low", dense.alias("masses")), keys)
