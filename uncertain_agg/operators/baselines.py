"""What the method is compared with."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import dtree as D
from .frame import AnnotatedFrame

MOST_TERMS, AT_ONCE = 40, 12


def worldsplit_agg(df: DataFrame, keys: list[str], value: str, monoid: str, p: str = "p") -> DataFrame:
    """One row per group and subset of its tuples (exponential): keys, world, val, prob.  Groups of at most 40 tuples; worlds are
    made 4,096 at once."""
    packed = df.groupBy(*keys).agg(F.array_sort(F.collect_list(F.struct(F.col(value).cast("long").alias("v"), F.col(p).alias("p")))).alias("t"))
    guard = F.when(F.size("t") <= MOST_TERMS, F.col("t")).otherwise(F.raise_error(F.lit(f"a group has over {MOST_TERMS} tuples")).cast(packed.schema["t"].dataType))
    high = packed.withColumn("t", guard).withColumn("high", F.explode(F.expr(f"sequence(0L, shiftleft(1L, greatest(size(t) - {AT_ONCE}, 0)) - 1L)")))
    worlds = high.withColumn("low", F.explode(F.expr(f"sequence(0L, shiftleft(1L, least(size(t), {AT_ONCE})) - 1L)"))).withColumn("world", F.expr(f"shiftleft(high, {AT_ONCE}) + low"))
    marked = worlds.withColumn("m", F.transform("t", lambda x, i: F.struct(x["v"].alias("v"), x["p"].alias("p"), (F.floor(F.col("world") / F.pow(F.lit(2.0), i.cast("double"))) % 2 == 1).alias("there"))))
    prob = F.aggregate("m", F.lit(1.0), lambda acc, x: acc * F.when(x["there"], x["p"]).otherwise(1 - x["p"]))
    here = F.transform(F.filter("m", lambda x: x["there"]), lambda x: x["v"])
    val = {"SUM": F.aggregate(here, F.lit(0).cast("long"), lambda a, x: a + x), "COUNT": F.size(here).cast("long"), "MIN": F.array_min(here), "MAX": F.array_max(here), "PROD": F.aggregate(here, F.lit(1).cast("long"), lambda a, x: a * x)}[monoid]
    return marked.select(*keys, "world", val.alias("val"), prob.alias("prob"))


def worldsplit_pmf(df: DataFrame, keys: list[str], value: str, monoid: str, p: str = "p") -> DataFrame:
    return worldsplit_agg(df, keys, value, monoid, p).groupBy(*keys, "val").agg(F.sum("prob").alias("prob"))


def boolean_only(df: DataFrame, keys: list[str], value: str, monoid: str, p: str = "p", tid: str = "tid") -> DataFrame:
    """Boolean presences with any monoid: two producers of one value count once."""
    frame = AnnotatedFrame.independent(df, p, tid, semiring="B", allow_unlawful=True)
    return frame.group_by(*keys).agg(val=(monoid, value)).joint()


def mutex_only_stats(frame: AnnotatedFrame, column: str) -> DataFrame:
    """The compiler without independence and factors: the same distribution from more nodes."""
    return frame.tree_stats(column, rules=frozenset())


def full_stats(frame: AnnotatedFrame, column: str) -> DataFrame:
    return frame.tree_stats(column, rules=D.ALL_RULES)
