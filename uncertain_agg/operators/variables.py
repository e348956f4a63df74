"""Variable tables: laws of variables as rows (var_id, val, prob), for laws that are not inline with their tuples."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import expr as E
from .frame import ANN, AnnotatedFrame


class UnlawfulVariable(ValueError):
    pass


class VariableTable:
    def __init__(self, df: DataFrame):
        self.df = df.select(F.col("var_id").cast("long").alias("var_id"), F.col("val").cast("long").alias("val"), F.col("prob").cast("double").alias("prob"))

    @staticmethod
    def boolean(df: DataFrame, var_id: str, p: str) -> VariableTable:
        """Two-valued variables, 1 with probability p."""
        points = F.array(F.struct(F.lit(0).alias("val"), (1 - F.col(p)).alias("prob")), F.struct(F.lit(1).alias("val"), F.col(p).alias("prob")))
        return VariableTable(df.select(F.col(var_id).alias("var_id"), F.explode(points).alias("x")).select("var_id", "x.val", "x.prob"))

    @staticmethod
    def counts(df: DataFrame, var_id: str, dist: str) -> VariableTable:
        """Variables over counts; dist is an array of structs (val, prob)."""
        return VariableTable(df.select(F.col(var_id).alias("var_id"), F.explode(dist).alias("x")).select("var_id", "x.val", "x.prob"))

    def validate(self) -> VariableTable:
        """Raise unless each variable's masses are not negative, differ in value and add up to one."""
        bad = self.df.groupBy("var_id").agg(F.sum("prob").alias("mass"), F.min("prob").alias("least"), F.count("*").alias("n"), F.countDistinct("val").alias("values")).where("abs(mass - 1) > 1e-9 OR least < 0 OR n <> values")
        if row := bad.first():
            raise UnlawfulVariable(f"variable {row.var_id}: mass {row.mass}, least {row.least}, {row.n} rows for {row['values']} values")
        return self

    def annotate(self, df: DataFrame, var_id: str | Column = "var_id") -> AnnotatedFrame:
        """Rows of df with the laws of their variables inline: one shuffle join, laws packed per variable."""
        key = F.col(var_id) if isinstance(var_id, str) else var_id
        laws = self.df.groupBy("var_id").agg(F.array_sort(F.collect_list(F.struct("val", "prob"))).alias("__law")).withColumnRenamed("var_id", "__id")
        both = df.withColumn("__key", key.cast("long")).join(laws, F.col("__key") == F.col("__id"))
        return AnnotatedFrame(both.withColumn(ANN, E.var_dist(F.col("__key"), F.col("__law"))).drop("__key", "__id", "__law"))
