"""Shared pieces of the training-data operators: scratch tables, words, connected components.

Scratch tables are Parquet folders below the cluster's ``spark.checkpoint.dir``.  They cut lineage (a lost executor
re-reads them), are written once (``checkpoint()`` would compute its input twice) and go at interpreter exit.
"""

from __future__ import annotations

import atexit
import os
import re
import tempfile
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: The white space that parts words, and the letters that are lower-cased.
SPACE = "[\\x20\\x09-\\x0D]+"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"

_SCRATCH: list[tuple[object, str]] = []


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def scratch_root(spark: SparkSession) -> str:
    """The shared folder; a temporary folder of its own only for a local master that names none."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        if not re.match(r"local(\[|$)", spark.sparkContext.master):
            raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
        root = os.path.join(tempfile.gettempdir(), "checkpoints", f"local-{os.getpid()}")
    return f"{root.rstrip('/')}/{spark.sparkContext.applicationId}"


def materialize(df: DataFrame, name: str) -> DataFrame:
    """Write df to a scratch table and return it as read again."""
    spark = df.sparkSession
    path = f"{scratch_root(spark)}/{name}-{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(path)
    _SCRATCH.append((spark, path))
    out = spark.read.schema(df.schema).parquet(path)
    out._scratch_path = path  # type: ignore[attr-defined]
    return out


def discard(df: DataFrame) -> None:
    """Delete a scratch table that nothing reads any more."""
    if path := getattr(df, "_scratch_path", None):
        _delete(df.sparkSession, path)
        _SCRATCH[:] = [x for x in _SCRATCH if x[1] != path]


def _delete(spark: SparkSession, path: str) -> None:
    jvm = spark.sparkContext._jvm
    at = jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(at, True)


@atexit.register
def _clear() -> None:
    for spark, path in _SCRATCH:
        try:
            if spark.sparkContext._jsc is not None:
                _delete(spark, path)
        except Exception:  # noqa: BLE001  the JVM may have ended already
            return


def ascii_lower(text: Column) -> Column:
    return F.translate(text, UPPER, LOWER)


def words(text: Column) -> Column:
    """Array of the words of a text; empty for null."""
    return F.filter(F.split(F.coalesce(text, F.lit("")), SPACE), lambda w: w != "")


def n_words(text: Column) -> Column:
    """Number of words, without building them one by one in a lambda."""
    return F.size(F.array_remove(F.split(F.coalesce(text, F.lit("")), SPACE), "")).cast("long")


def plain_docs(docs: DataFrame, *more: str) -> DataFrame:
    """doc_id and text as bytes (and columns asked for): whatever else the table has, clashing names too, stays out."""
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").cast("binary").alias("text"), *more)


def components(edges: DataFrame, max_rounds: int = 60, few: int = 1 << 20) -> DataFrame:
    """Connected components of edges (a, b: long) as (node, root); root is the smallest node of the component.

    Alternating large-star and small-star rounds.  Every round keeps at most the edges it was given, minima are
    combined before the shuffle, and a hub's rows meet it in a sort-merge join, which AQE deals out when it is skewed.
    Only a row count and a checksum reach the driver.

    Up to ``few`` edges (16 MB, counted first) are settled by one task instead: the same rows, without the plans of the
    rounds, of which the driver keeps a record each.
    """
    now = materialize(edges.where("a != b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct(), "edges")
    mark = _mark(now)
    if mark[0] <= few:
        out = materialize(now.coalesce(1).mapInArrow(_settle, "node long, root long"), "roots")
        discard(now)
        return out
    for _ in range(max_rounds):
        both = now.select(F.col("u").alias("x"), F.col("v").alias("y")).union(now.select("v", "u"))
        low = both.groupBy("x").agg(F.min("y").alias("y")).select("x", F.least("x", "y").alias("m"))
        large = both.where("y > x").join(low.hint("merge"), "x").select(F.col("y").alias("u"), F.col("m").alias("v")).where("u != v").distinct()
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(least.hint("merge"), "u").where("v != m").select(F.col("v").alias("u"), F.col("m").alias("v"))
        after = materialize(small.union(least.select("u", F.col("m").alias("v"))).distinct(), "edges")
        discard(now)
        now, before, mark = after, mark, _mark(after)
        if mark == before:
            return now.select(F.col("u").alias("node"), F.col("v").alias("root"))
    raise RuntimeError(f"components did not settle in {max_rounds} rounds")


def _settle(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(node, root) of all edges given: roots hook to the least root that they meet, then paths are halved."""
    ends = [(b.column("u").to_numpy(), b.column("v").to_numpy()) for b in batches if b.num_rows]
    if not ends:
        return
    nodes, at = np.unique(np.concatenate([x for e in zip(*ends, strict=True) for x in e]), return_inverse=True)
    a, b = np.split(at, 2)
    root = np.arange(len(nodes))
    while True:
        x, y = root[a], root[b]
        apart = x != y
        if not apart.any():
            break
        a, b, x, y = a[apart], b[apart], x[apart], y[apart]
        np.minimum.at(root, np.maximum(x, y), np.minimum(x, y))
        while (root[root] != root).any():
            root = root[root]
    other = root != np.arange(len(nodes))
    yield pa.RecordBatch.from_arrays([pa.array(nodes[other]), pa.array(nodes[root[other]])], ["node", "root"])


def _mark(edges: DataFrame) -> tuple:
    return tuple(edges.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first())


def one_of_equal(kept: DataFrame) -> DataFrame:
    """One row of each doc_id and text: the least by the other columns, so any rerun keeps the same.  Rows are only dealt out
    whole where ids repeat at all."""
    if not kept.select("doc_id").groupBy("doc_id").count().where("count > 1").limit(1).count():
        return kept
    rest = [c for c in kept.columns if c not in ("doc_id", "text")]
    if not rest:
        return kept.distinct()
    if any(isinstance(kept.schema[c].dataType, (T.MapType, T.VariantType)) for c in rest):  # have no order
        return kept.dropDuplicates(["doc_id", "text"])
    found = kept.groupBy("doc_id", "text").agg(F.min(F.struct(*rest)).alias("_rest"))
    return found.select(*(F.col(c) if c in ("doc_id", "text") else F.col(f"_rest.`{c}`").alias(c) for c in kept.columns))
