"""Expressions from SQL: scalar and table functions."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf

from . import dtree as D
from . import expr as E
from .pmf import Pmf, finite, grid_convolve


def _decoded(tokens) -> tuple[tuple, dict[int, Pmf]]:
    laws: dict[int, Pmf] = {}
    cols = [np.array([t[k] for t in tokens]) for k in ("op", "arg", "val", "p")]
    return E.decode(*cols, laws), laws


@udtf(returnType="value: bigint, prob: double")
class Worlds:
    """One row per world of an expression: the expression's value there and the world's probability."""

    def eval(self, tokens):
        e, laws = _decoded(tokens)
        used = sorted(E.free(e))

        def go(i: int, at: dict, mass: float):
            if i == len(used):
                yield E.value_of(e, at), mass
                return
            for v, p in laws[used[i]].items():
                yield from go(i + 1, at | {used[i]: v}, mass * p)

        yield from go(0, {}, 1.0)


@udtf(returnType="val: bigint, prob: double")
class PmfRows:
    """One row per value of an expression, from its decomposition tree."""

    def eval(self, tokens):
        e, laws = _decoded(tokens)
        for v, p in D.Compiler(laws).distribution(e).items():
            yield finite(v), p


def _convolve(a: pd.Series, b: pd.Series) -> pd.Series:
    return pd.Series([grid_convolve(np.asarray(x, float), np.asarray(y, float)).tolist() for x, y in zip(a, b, strict=True)])


def pmf_convolve():
    """Arrow function of two mass vectors: the masses of the sum of two independent counts."""
    return F.pandas_udf(_convolve, "array<double>")


def register(spark: SparkSession) -> None:
    """worlds(tokens), pmf_rows(tokens) and pmf_convolve(a, b) in SQL."""
    spark.udtf.register("worlds", Worlds)
    spark.udtf.register("pmf_rows", PmfRows)
    spark.udf.register("pmf_convolve", pmf_convolve())
