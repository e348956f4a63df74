"""The given tables as uncertain tables: explicit column choice, row identities, fixed probabilities.

Probabilities are integers mod 89 over 100, so that Spark and any other engine have the same doubles.  A row's variable
id hashes the table's name and the row's whole identity; lineitem's needs a duplicate counter, since its keys repeat.
Queries whose tuples are independent by construction never ask for ids, and so never pay for that counter.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

#: The linear forms whose remainder mod 89, plus 5, is a row's probability in hundredths.
FORMS = {
    "lineitem": {"l_orderkey": 31, "l_partkey": 7, "l_suppkey": 13, "l_linenumber": 17},
    "orders": {"o_orderkey": 31, "o_custkey": 17},
    "customer": {"c_custkey": 31}, "supplier": {"s_suppkey": 31}, "part": {"p_partkey": 31}, "nation": {"n_nationkey": 31}, "region": {"r_regionkey": 31},
    "partsupp": {"pk": 7, "sk": 13},
    "events": {"event_id": 31, "user_id": 17},
    "documents": {"doc_id": 31}, "conversations": {"conv_id": 31, "turn": 7}, "embeddings": {"vec_id": 31}, "pages": {"page_id": 31},
}
#: Fixed value: added to the forms of tables with one key column.
ONE_KEY_SHIFT = 17


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def probability(table: str) -> Column:
    form = FORMS[table]
    total = F.lit(ONE_KEY_SHIFT if len(form) == 1 else 0).cast("long")
    for c, k in form.items():
        total = total + F.col(c).cast("long") * k
    return ((total % 89 + 5) / F.lit(100.0)).cast("double")


def probability_sql(table: str) -> str:
    form = FORMS[table]
    terms = [f"{k}*CAST({c} AS BIGINT)" for c, k in form.items()] + (["17"] if len(form) == 1 else [])
    return f"(CAST(({' + '.join(terms)}) % 89 + 5 AS DOUBLE) / 100.0)"


def with_p(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """The table with its probability column p."""
    return read(spark, sf_dir, name).withColumn("p", probability(name))


def with_tid(df: DataFrame, table: str) -> DataFrame:
    """Add tid, unique per row: a hash of table name, identity columns and duplicate counter."""
    keys = list(FORMS[table])
    if table == "lineitem":
        rest = [c for c in df.columns if c not in keys]
        df = df.withColumn("dup", F.row_number().over(Window.partitionBy(*keys).orderBy(*rest)))
        return df.withColumn("tid", F.xxhash64(F.lit(table), *keys, "dup")).drop("dup")
    return df.withColumn("tid", F.xxhash64(F.lit(table), *keys))


def assert_unique(df: DataFrame, column: str = "tid") -> None:
    """Raise if two rows would share a variable."""
    if clash := df.groupBy(column).count().where("count > 1").first():
        raise ValueError(f"two rows share {column} {clash[column]}")


def scale_to_int(column: Column, digits: int) -> Column:
    """Decimal values as integers, so that equal sums are equal."""
    return F.round(column * 10**digits).cast("long")


def partsupp(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(pk, sk, cost in cents): the least unit price of a part from a supplier."""
    item = read(spark, sf_dir, "lineitem").select("l_partkey", "l_suppkey", "l_extendedprice", "l_quantity")
    cost = F.min(F.round(F.col("l_extendedprice") * 100 / F.col("l_quantity")).cast("long"))
    return item.groupBy(F.col("l_partkey").alias("pk"), F.col("l_suppkey").alias("sk")).agg(cost.alias("cost"))


PARTSUPP_SQL = "SELECT l_partkey AS pk, l_suppkey AS sk, MIN(CAST(round(l_extendedprice * 100 / l_quantity) AS BIGINT)) AS cost FROM lineitem GROUP BY 1, 2"


def tenure(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(nation, segment, lo, hi): one market segment per nation and year, valid from 90 days before the year to its end."""
    segments = read(spark, sf_dir, "customer").select("c_mktsegment").distinct()
    names = segments.groupBy().agg(F.array_sort(F.collect_set("c_mktsegment")).alias("names"))  # five names
    years = read(spark, sf_dir, "nation").select(F.col("n_nationkey").alias("nation"), F.explode(F.sequence(F.lit(1994), F.lit(2002))).alias("year"))
    both = years.withColumn("one", F.lit(1)).join(F.broadcast(names.withColumn("one", F.lit(1))), "one")
    first = F.make_date("year", F.lit(1), F.lit(1))
    segment = F.get("names", ((7 * F.col("nation") + F.col("year")) % F.size("names")).cast("int"))
    return both.select("nation", segment.alias("segment"), F.date_sub(first, 90).alias("lo"), F.make_date(F.col("year") + 1, F.lit(1), F.lit(1)).alias("hi"))


TENURE_SQL = """SELECT n_nationkey AS nation, seg.names[((7 * n_nationkey + y.year) % len(seg.names)) + 1] AS segment,
 CAST(make_date(y.year, 1, 1) - INTERVAL 90 DAY AS DATE) AS lo, make_date(y.year + 1, 1, 1) AS hi
 FROM nation, (SELECT unnest(range(1994, 2003)) AS year) y, (SELECT list_sort(list(DISTINCT c_mktsegment)) AS names FROM customer) seg"""
