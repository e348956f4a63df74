"""Benchmark decontamination: scan every token window of the documents for windows of the benchmark.

Windows are ``width`` consecutive words of an item (a shorter item is one window).  They are kept as a hash table from
a window's rolling hash to its word numbers, which verify each hit, and to the items that have it.

The table is broadcast only up to ``block_words`` words of benchmark text: a longer benchmark is cut into blocks of
whole items that fit, every block is scanned for, and the hits of the blocks are joined per document.  So an executor
never holds more than one block's table, however long the benchmark.  One item over the bound makes a block alone.

Defined results: null and empty texts have no words and no hits; null or wordless items have no windows; items with
the same id count once; an empty benchmark hits nothing; other columns are not read.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from itertools import chain

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark import Broadcast
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import materialize, plain_docs

#: The bytes of words, [0-9a-z] and all beyond ASCII; all others part words.
_WORD_BYTES = bytes(b if 0x30 <= b <= 0x39 or 0x61 <= b <= 0x7A or b >= 0x80 else 0x20 for b in range(256))
_BASE = 0x9E3779B97F4A7C15


def item_words(text: bytes | None) -> list[bytes]:
    return (text or b"").lower().translate(_WORD_BYTES).split()


def _mixed(n: int) -> np.ndarray:
    """A 64-bit value for each word number."""
    x = np.arange(n, dtype=np.uint64) * np.uint64(0xBF58476D1CE4E5B9) + np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x * np.uint64(_BASE)


def _rolling(values: np.ndarray, width: int) -> np.ndarray:
    out = np.zeros(max(0, len(values) - width + 1), np.uint64)
    for k in range(width):
        out = out * np.uint64(_BASE) + values[k : k + len(out)]
    return out


class WindowTable:
    """The windows of some items."""

    def __init__(self, items: list[tuple[str, bytes]], width: int):
        self.numbers: dict[bytes, int] = {}
        coded = [(item, np.array([self.numbers.setdefault(w, len(self.numbers) + 1) for w in item_words(text)], np.int32)) for item, text in items]
        self.values = _mixed(len(self.numbers) + 1)
        #: by number of words: sorted hashes, and a window's word numbers as bytes to the items that have it
        self.by_width: dict[int, tuple[np.ndarray, dict[bytes, list[str]]]] = {}
        for n in {min(width, len(ids)) for _, ids in coded if len(ids)}:
            own: dict[bytes, list[str]] = {}
            hashes = []
            for item, ids in coded:
                if min(width, len(ids)) == n:
                    hashes.append(_rolling(self.values[ids], n))
                    for i in range(len(ids) - n + 1):
                        held = own.setdefault(ids[i : i + n].tobytes(), [])
                        if not held or held[-1] != item:
                            held.append(item)
            self.by_width[n] = np.unique(np.concatenate(hashes)), own

    def scan(self, text: bytes | None) -> tuple[int, list[tuple[int, int]], set[str]]:
        """Number of words, merged hit intervals [from, to) in words, items found."""
        words = item_words(text)
        ids = np.fromiter(map(self.numbers.get, words, [0] * len(words)), np.int32, len(words))
        known = np.concatenate(([0], np.cumsum(ids > 0)))
        values, hits, items = self.values[ids], [], set()
        for n, (hashes, own) in self.by_width.items():
            at = np.flatnonzero(known[n:] - known[:-n] == n) if len(ids) >= n else []
            if len(at):
                rolled = _rolling(values, n)[at]
                at = at[hashes[np.minimum(np.searchsorted(hashes, rolled), len(hashes) - 1)] == rolled]
            for i in at:
                if found := own.get(ids[i : i + n].tobytes()):
                    hits.append((int(i), int(i) + n))
                    items.update(found)
        return len(words), merged(hits), items


def merged(spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    out: list[tuple[int, int]] = []
    for a, b in sorted(spans):
        if out and a <= out[-1][1]:
            out[-1] = out[-1][0], max(b, out[-1][1])
        else:
            out.append((a, b))
    return out


def blocks(benchmark: DataFrame, block_words: int) -> Iterator[list[tuple[str, bytes]]]:
    """Items in blocks of a bounded number of words; items stream to the driver, which holds one block at a time."""
    block: list[tuple[str, bytes]] = []
    size = 0
    rows = benchmark.select(F.col("item_id").cast("string").alias("item"), F.col("text").cast("string").cast("binary").alias("text")).where("item IS NOT NULL AND text IS NOT NULL")
    for item, text in rows.toLocalIterator():
        n = len(item_words(bytes(text)))
        if block and size + n > block_words:
            yield block
            block, size = [], 0
        if n:
            block.append((item, bytes(text)))
            size += n
    yield block


_SPANS = pa.list_(pa.struct([("a", pa.int64()), ("b", pa.int64())]))
_HITS = "doc_id long, n_words long, spans array<struct<a: long, b: long>>, items array<string>"


def hit_spans(docs: DataFrame, benchmark: DataFrame, width: int = 13, block_words: int = 1_000_000) -> DataFrame:
    """doc_id, n_words, merged hit spans in words, items found: one row per document."""
    first, rest = _first(blocks(benchmark, block_words))
    if rest is None:
        return _scan(plain_docs(docs), first, width)[0]
    each = _by_blocks(docs, chain([first], rest), width)
    return each.select("doc_id", "n_words", "spans", "items", F.explode(F.sequence(F.lit(1).cast("long"), "copies")).alias("copy")).drop("copy")


def _own() -> Column:
    return F.xxhash64(F.col("text").cast("string"))


def _first(parts: Iterator[list[tuple[str, bytes]]]) -> tuple[list[tuple[str, bytes]], Iterator[list[tuple[str, bytes]]] | None]:
    """The first block, and the others if there are any."""
    first, second = next(parts), next(parts, None)
    return first, None if second is None else chain([second], parts)


def _by_blocks(docs: DataFrame, parts: Iterator[list[tuple[str, bytes]]], width: int) -> DataFrame:
    """One row per distinct (doc_id, text) with its number of copies, the hits of all blocks joined.  A block's hits are
    written before the next block is read, so driver and executors hold one block's table at a time."""
    keyed = plain_docs(docs, _own().alias("own"))
    every = None
    for i, p in enumerate(parts):
        scanned, table = _scan(keyed, p, width, "own")
        hits = materialize(scanned.withColumn("part", F.lit(i)), "hits")
        table.destroy()
        every = hits if every is None else every.union(hits)
    each = every.groupBy("doc_id", "own").agg(F.first("n_words").alias("n_words"), F.flatten(F.collect_set("spans")).alias("spans"), F.array_distinct(F.flatten(F.collect_set("items"))).alias("items"), F.sum((F.col("part") == 0).cast("long")).alias("copies"))

    def join(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            spans = [[{"a": x, "b": y} for x, y in merged([(s["a"], s["b"]) for s in row])] for row in b.column("spans").to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), b.column("n_words"), pa.array(spans, _SPANS), b.column("items"), b.column("own"), b.column("copies")], ["doc_id", "n_words", "spans", "items", "own", "copies"])

    return each.select("doc_id", "n_words", "spans", "items", "own", "copies").mapInArrow(join, _HITS + ", own long, copies long")


def _scan(docs: DataFrame, items: list[tuple[str, bytes]], width: int, *more: str) -> tuple[DataFrame, Broadcast]:
    """The hits of one block, and its table."""
    spark = docs.sparkSession
    table = spark.sparkContext.broadcast(WindowTable(items, width))  # of at most block_words words of text

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            rows = [table.value.scan(t.as_py()) for t in b.column("text")]
            cols = [b.column("doc_id"), pa.array([r[0] for r in rows], pa.int64()), pa.array([[{"a": x, "b": y} for x, y in r[1]] for r in rows], _SPANS), pa.array([sorted(r[2]) for r in rows], pa.list_(pa.string()))]
            yield pa.RecordBatch.from_arrays([*cols, *(b.column(c) for c in more)], ["doc_id", "n_words", "spans", "items", *more])

    return docs.select("doc_id", "text", *more).mapInArrow(run, _HITS + "".join(f", {c} long" for c in more)), table


def decontaminate(docs: DataFrame, benchmark: DataFrame, width: int = 13, block_words: int = 1_000_000) -> DataFrame:
    """doc_id, n_words, n_hit, n_items, items_sha256, contaminated: a twentieth of the words hit, or more."""
    return _judged(hit_spans(docs, benchmark, width, block_words))


def _judged(found: DataFrame, *more: str) -> DataFrame:
    n_hit = F.aggregate("spans", F.lit(0).cast("long"), lambda n, x: n + x["b"] - x["a"])
    return found.select("doc_id", "n_words", n_hit.alias("n_hit"), F.size("items").cast("long").alias("n_items"), F.sha2(F.array_join(F.array_sort("items"), ","), 256).alias("items_sha256"), *more).withColumn("contaminated", (F.col("n_hit") > 0) & (20 * F.col("n_hit") >= F.col("n_words")))


def clean_docs(docs: DataFrame, benchmark: DataFrame, width: int = 13, block_words: int = 1_000_000) -> DataFrame:
    """The rows of docs, all columns, without the contaminated ones; each row is judged where it is read."""
    first, rest = _first(blocks(benchmark, block_words))
    if rest is None:
        table = docs.sparkSession.sparkContext.broadcast(WindowTable(first, width))  # of at most block_words words

        @F.pandas_udf("boolean")
        def bad(texts: pd.Series) -> pd.Series:
            def judge(t: bytes | None) -> bool:
                n, spans, _ = table.value.scan(t)
                hit = sum(b - a for a, b in spans)
                return hit > 0 and 20 * hit >= n

            return texts.map(judge, na_action=None).astype(bool)

        return docs.where(~bad(F.col("text").cast("string").cast("binary")))
    bad_rows = _judged(_by_blocks(docs, chain([first], rest), width), "own").where("contaminated")
    return docs.join(bad_rows, docs["doc_id"].cast("long").eqNullSafe(bad_rows["doc_id"]) & (F.xxhash64(docs["text"].cast("string")) == bad_rows["own"]), "left_anti")


def cut_spans(text: bytes | None, spans: list[tuple[int, int]]) -> bytes | None:
    """The text without its hit words and what stands between them; the rest stays byte for byte."""
    if not spans:
        return text
    mask = np.frombuffer((text or b"").lower().translate(_WORD_BYTES), np.uint8) != 0x20
    edge = np.flatnonzero(np.diff(np.concatenate(([0], mask.view(np.int8), [0]))))
    starts, ends, out, at = edge[::2], edge[1::2], [], 0
    for a, b in spans:
        out.append((text or b"")[at : starts[a]])
        at = ends[b - 1]
    return b"".join([*out, (text or b"")[at:]])


def without_hits(docs: DataFrame, benchmark: DataFrame, width: int = 13, block_words: int = 1_000_000) -> DataFrame:
    """The rows of docs, all columns, with the hit words cut out of text (see cut_spans); n_chars, if there, follows.  Every
    row stays, whatever its share of hits."""
    first, rest = _first(blocks(benchmark, block_words))
    if rest is None:
        table = docs.sparkSession.sparkContext.broadcast(WindowTable(first, width))  # of at most block_words words

        @F.pandas_udf("string")
        def cut(texts: pd.Series) -> pd.Series:
            return texts.map(lambda t: None if t is None else (cut_spans(bytes(t), table.value.scan(bytes(t))[1]) or b"").decode())

        new, joined = cut(F.col("text").cast("string").cast("binary")), docs
    else:

        @F.pandas_udf("string")
        def cut_there(texts: pd.Series, spans: pd.Series) -> pd.Series:
            return pd.Series([None if t is None else (cut_spans(bytes(t), [(s["a"], s["b"]) for s in x] if x is not None else []) or b"").decode() for t, x in zip(texts, spans, strict=True)], dtype=object)

        found = _by_blocks(docs, chain([first], rest), width).where(F.size("spans") > 0).select(F.col("doc_id").alias("__doc"), F.col("own").alias("__own"), F.col("spans").alias("__spans"))
        joined = docs.join(found, docs["doc_id"].cast("long").eqNullSafe(found["__doc"]) & (F.xxhash64(docs["text"].cast("string")) == found["__own"]), "left")
        new = cut_there(docs["text"].cast("string").cast("binary"), F.col("__spans"))
    done = joined.select(*(docs[c] for c in docs.columns if c != "text"), new.alias("text"))
    if "n_chars" in docs.columns:
        done = done.withColumn("n_chars", F.coalesce(F.length("text"), F.col("n_chars")).cast(docs.schema["n_chars"].dataType))
    return done.select(*docs.columns)
