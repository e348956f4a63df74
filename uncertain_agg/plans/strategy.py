"""Which way to a distribution: closed form, vectors, kernel, components, bounds or moments."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators import closed_form
from ..operators.frame import AnnotatedFrame
from .hierarchy import Query, tractability


@dataclass(frozen=True)
class Strategy:
    name: str
    reason: str


def choose(query: Query, monoid: str, n_terms: int, max_value: int = 1, all_certain: bool = False, tokens_per_tuple: int = 0) -> Strategy:
    if all_certain:
        return Strategy("plain", "no tuple is uncertain: a plain aggregate")
    verdict = tractability(query)
    if verdict.tractable and monoid in ("EXISTS", "MIN", "MAX"):
        return Strategy("closed form", f"{verdict.reason}; {monoid} by products of absences")
    if verdict.tractable and monoid in ("COUNT", "SUM"):
        if n_terms * max_value <= 1_000_000:
            return Strategy("vectors", f"{verdict.reason}; at most {n_terms * max_value} values")
        return Strategy("moments", f"{verdict.reason}; {n_terms * max_value} values: mean, variance and tail bounds")
    if tokens_per_tuple <= 10_000:
        return Strategy("kernel", verdict.reason)
    return Strategy("bounds", f"{verdict.reason}; {tokens_per_tuple} tokens in a tuple")


def run_independent(df: DataFrame, keys: list[str], monoid: str, value: str | None, strategy: Strategy) -> DataFrame:
    """An aggregate over one table of independent tuples (p, tid beside its columns) by the strategy chosen.

    plain, closed form, vectors and kernel give keys, val, prob (EXISTS: keys, prob); bounds gives keys, val, lower, upper,
    steps; moments gives keys, n, mean, variance."""
    if strategy.name == "closed form":
        return closed_form.exists_prob(df, keys) if monoid == "EXISTS" else closed_form.aggregate_pmf(df, keys, monoid, value)
    if strategy.name == "vectors":
        return closed_form.aggregate_pmf(df, keys, monoid, value)
    if strategy.name == "plain":
        v = F.count("*") if monoid == "COUNT" else {"SUM": F.sum, "MIN": F.min, "MAX": F.max, "PROD": F.product}[monoid](F.col(value).cast("long"))
        return df.groupBy(*keys).agg(v.cast("long").alias("val")).withColumn("prob", F.lit(1.0))
    if strategy.name == "moments":
        return closed_form.moments(df, keys, None if monoid == "COUNT" else df[value])
    if strategy.name in ("kernel", "bounds"):
        grouped = AnnotatedFrame.independent(df).group_by(*keys).agg(x=(monoid, value))
        packed = AnnotatedFrame(grouped.df, grouped.wsums)
        return packed.distribution("x") if strategy.name == "kernel" else packed.bounds("x")
    raise ValueError(f"no strategy {strategy.name!r}")
