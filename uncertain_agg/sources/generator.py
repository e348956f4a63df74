"""Random weighted sums for the sweeps, as a Spark data source and as expressions.

Choices where the experiments leave them open: a term's presence is a sum of ``summands`` products of ``factors`` distinct
variables; its value is uniform in 0..max_value; variable i has the probability of part i; all draws are arithmetic on
(seed, side, term, summand, position), so that any engine, SQL too, and any partitioning makes the same expressions.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from ..functions import expr as E
from ..functions.pmf import Pmf

SCHEMA = "seed bigint, term bigint, side string, summand bigint, factor bigint, var_id bigint, p double, val bigint"


@dataclass(frozen=True)
class Shape:
    variables: int
    left: int = 90
    right: int = 0
    summands: int = 2
    factors: int = 2
    max_value: int = 5
    monoid: str = "MIN"
    theta: str = "="
    constant: int = 3


#: The modulus of draws, factors of their five coordinates, factor and increment of a round.
MODULUS, COORDINATES, ROUND = 2_147_483_647, (1_000_003, 500_009, 7_919, 104_729, 1_299_709), (48_271, 11)


def draw(*at: int) -> int:
    """A number below MODULUS for (seed, side, term, summand, position): three rounds of a quadratic step, plain arithmetic
    on 64 bits, so that SQL draws the same."""
    x = (sum(k * c for k, c in zip(at, COORDINATES, strict=True)) + 12_345) % MODULUS
    for _ in range(3):
        x = (x * x + ROUND[0] * x + ROUND[1]) % MODULUS
    return x


def draw_sql(seed: str, side: str, term: str, summand: str, position: str) -> str:
    """The same in SQL."""
    x = f"(({' + '.join(f'{k} * {c}' for k, c in zip((seed, side, term, summand, position), COORDINATES, strict=True))} + 12345) % {MODULUS})"
    step = "list_reduce([CAST({0} AS BIGINT), 0, 0, 0], lambda x, y: (x * x + {1} * x + {2}) % {3})"
    return step.format(x, *ROUND, MODULUS)


def probability(var_id: int) -> float:
    return ((31 * var_id + 17) % 89 + 5) / 100.0


def probability_sql(var_id: str) -> str:
    return f"((31 * {var_id} + 17) % 89 + 5) / 100.0"


def terms(seed: int, shape: Shape, side: str) -> Iterator[tuple[int, list[list[int]], int]]:
    """(term, variables of each product, value).  The n-th variable of a product is drawn from those not yet chosen."""
    if shape.factors > shape.variables:
        raise ValueError("a product needs distinct variables")
    place = int(side == "right")
    for t in range(shape.left if side == "left" else shape.right):
        products = []
        for s in range(shape.summands):
            chosen: list[int] = []
            for f in range(shape.factors):
                x = draw(seed, place, t, s, f) % (shape.variables - f)
                for c in sorted(chosen):
                    x += x >= c
                chosen.append(x)
            products.append(chosen)
        yield t, products, draw(seed, place, t, shape.summands, 0) % (shape.max_value + 1)


def terms_sql(shapes: str, summands: int, factors: int) -> str:
    """(v, seed, t, val, s, a, b, c) of each product of the left side, as ``terms`` has them.  shapes: SQL of v, seed, terms,
    max_value; up to three factors, c NULL with two."""
    chosen = f"{draw_sql('seed', '0', 't', 's', '2')} % (v - 2)" if factors == 3 else "NULL"
    return f"""SELECT v, seed, t, val, s, a, b, CASE WHEN z IS NULL THEN NULL WHEN z >= least(a, b) AND z + 1 >= greatest(a, b) THEN z + 2 WHEN z >= least(a, b) THEN z + 1 ELSE z END AS c
 FROM (SELECT v, seed, t, val, s, a, CASE WHEN y >= a THEN y + 1 ELSE y END AS b, z FROM (SELECT v, seed, t, s, {draw_sql("seed", "0", "t", str(summands), "0")} % (max_value + 1) AS val,
 {draw_sql("seed", "0", "t", "s", "0")} % v AS a, {draw_sql("seed", "0", "t", "s", "1")} % (v - 1) AS y, {chosen} AS z
 FROM (SELECT *, unnest(range(CAST(0 AS BIGINT), terms)) AS t FROM ({shapes}) x) y, (SELECT unnest(range(CAST(0 AS BIGINT), {summands})) AS s) z) q) w"""


def expression(seed: int, shape: Shape, values: dict[int, int] | None = None, probabilities: dict[int, float] | None = None) -> tuple[tuple, dict[int, Pmf]]:
    """The comparison as a tree, with its variables' laws.  Values of the left side's terms and probabilities may be given, as
    ``of_items`` has them (0 for those that are not in it)."""

    def side(name: str) -> tuple:
        value = lambda t, v: 1 if shape.monoid == "COUNT" else v if values is None or name == "right" else values.get(t, 0)
        return E.msum(shape.monoid, [("a", shape.monoid, E.plus([E.product([("v", x) for x in p]) for p in products]), value(t, v)) for t, products, v in terms(seed, shape, name)])

    right = side("right") if shape.right else ("c", shape.constant)
    law = probability if probabilities is None else lambda x: probabilities.get(x, 0.0)
    return ("?", shape.theta, side("left"), right), {x: Pmf.bernoulli(law(x)) for x in range(shape.variables)}


def item_values(items: DataFrame, runs: int, terms: int, max_value: int) -> DataFrame:
    """(seed, term, val): orders are dealt out to the terms of all runs; a term's value is its items' sum of quantity times
    line number, modulo max_value + 1."""
    cell = F.pmod(F.col("l_orderkey").cast("long"), F.lit(runs * terms))
    per = items.groupBy(cell.alias("cell")).agg((F.sum(F.col("l_quantity").cast("long") * F.col("l_linenumber")) % (max_value + 1)).alias("val"))
    return per.select(F.floor(F.col("cell") / terms).alias("seed"), (F.col("cell") % terms).alias("term"), "val")


def item_values_sql(runs: int, terms: int, max_value: int) -> str:
    return f"SELECT c // {terms} AS seed, c % {terms} AS term, val FROM (SELECT CAST(l_orderkey AS BIGINT) % {runs * terms} AS c, CAST(sum(CAST(l_quantity AS BIGINT) * l_linenumber) % {max_value + 1} AS BIGINT) AS val FROM lineitem GROUP BY 1) q"


def item_probabilities(items: DataFrame, variables: int) -> DataFrame:
    """(var_id, p): the mean probability of the items (with p) whose part key has that remainder modulo the variables."""
    mean = F.sum(F.round(F.col("p") * 100, 0).cast("long")).cast("double") / (100 * F.count("*"))
    return items.groupBy(F.pmod(F.col("l_partkey").cast("long"), F.lit(variables)).alias("var_id")).agg(mean.alias("p"))


def item_probabilities_sql(p: str, variables: int) -> str:
    return f"SELECT CAST(l_partkey AS BIGINT) % {variables} AS var_id, CAST(sum(CAST(round({p} * 100) AS BIGINT)) AS DOUBLE) / (100 * count(*)) AS p FROM lineitem GROUP BY 1"


def of_items(items: DataFrame, jobs: DataFrame, variables: int, runs: int, terms: int, max_value: int) -> DataFrame:
    """jobs (with seed) with the values of their terms and the probabilities of the variables, as lists (k, x)."""
    vals = item_values(items, runs, terms, max_value).groupBy("seed").agg(F.collect_list(F.struct(F.col("term").alias("k"), F.col("val").alias("x"))).alias("vals"))
    laws = item_probabilities(items, variables).groupBy().agg(F.collect_list(F.struct(F.col("var_id").alias("k"), F.col("p").alias("x"))).alias("laws"))
    return jobs.join(vals, "seed", "left").crossJoin(laws)


def given(batch, i: int) -> tuple[dict[int, int], dict[int, float]]:
    """Values and probabilities of row i of an Arrow batch of ``of_items``."""
    vals, laws = ({r["k"]: r["x"] for r in batch.column(c)[i].as_py() or []} for c in ("vals", "laws"))
    return vals, laws


class _Part(InputPartition):
    def __init__(self, seed: int):
        self.seed = seed


class _Reader(DataSourceReader):
    def __init__(self, options):
        get = lambda k, d: int(options.get(k, d))
        self.runs = get("runs", 1)
        self.shape = Shape(get("variables", 16), get("left", 90), get("right", 0), get("summands", 2), get("factors", 2), get("maxvalue", 5))

    def partitions(self):
        return [_Part(seed) for seed in range(self.runs)]

    def read(self, partition):
        for side in ("left", "right"):
            for t, products, v in terms(partition.seed, self.shape, side):
                for s, product in enumerate(products):
                    for f, x in enumerate(product):
                        yield partition.seed, t, side, s, f, x, probability(x), v


class RandomWeightedSums(DataSource):
    """spark.read.format("random_wsum"): one row per variable occurrence; a partition per seed."""

    @classmethod
    def name(cls) -> str:
        return "random_wsum"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema) -> DataSourceReader:
        return _Reader(self.options)


def generated(spark: SparkSession, **options: int) -> DataFrame:
    spark.dataSource.register(RandomWeightedSums)
    reader = spark.read.format("random_wsum")
    for k, v in options.items():
        reader = reader.option(k.replace("_", ""), str(v))
    return reader.load()
