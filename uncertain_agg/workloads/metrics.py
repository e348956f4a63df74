"""Measures: accuracy of distributions, sizes, phases of a query."""

from __future__ import annotations

import math
import time
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def accuracy(pmf: DataFrame, truth: DataFrame, keys: list[str]) -> DataFrame:
    """keys, max_error, total_variation, lost_mass of a PMF table against another."""
    a = pmf.select(*keys, F.col("val"), F.col("prob").alias("a"))
    b = truth.select(*keys, F.col("val"), F.col("prob").alias("b"))
    on = [a[k].eqNullSafe(b[k]) for k in (*keys, "val")]
    both = a.join(b, on, "full_outer").select(*(F.coalesce(a[k], b[k]).alias(k) for k in keys), F.coalesce("a", F.lit(0.0)).alias("a"), F.coalesce("b", F.lit(0.0)).alias("b"))
    gap = F.abs(F.col("a") - F.col("b"))
    return both.groupBy(*keys).agg(F.max(gap).alias("max_error"), (F.sum(gap) / 2).alias("total_variation"), F.abs(1 - F.sum("a")).alias("lost_mass"))


def growth(sizes: list[tuple[float, float]]) -> float:
    """Slope of a size over another in logarithms, by least squares: the power with which it grows."""
    xs, ys = [math.log(x) for x, _ in sizes], [math.log(y) for _, y in sizes]
    mx, my = sum(xs) / len(xs), sum(ys) / len(ys)
    return sum((x - mx) * (y - my) for x, y in zip(xs, ys, strict=True)) / sum((x - mx) ** 2 for x in xs)


def seconds(make: Callable[[], DataFrame]) -> float:
    """Wall clock of a frame written to nowhere."""
    began = time.time()
    make().write.format("noop").mode("overwrite").save()
    return time.time() - began


def phases(plain: Callable[[], DataFrame], expressions: Callable[[], DataFrame], probabilities: Callable[[DataFrame], DataFrame]) -> dict[str, float]:
    """Seconds of the plain run, of building expressions, and of the probabilities over expressions already built."""
    built = expressions().persist()
    try:
        first = seconds(expressions)
        built.count()
        return {"plain": seconds(plain), "expressions": first, "probabilities": seconds(lambda: probabilities(built))}
    finally:
        built.unpersist()
